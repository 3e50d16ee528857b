"""Containers to functions, blocks and edges.

BLOCKS: fn_id, block_id, pos, line, raw, form. EDGES: fn_id, src, dst (distinct block ids).
A block id is fn_id * 1,000,000 + pos, so any engine computes the same one.
"""

from __future__ import annotations

from html.parser import HTMLParser

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import text as T

ID_BASE = 1_000_000


def block_id(fn: Column, pos: Column) -> Column:
    """Fails aloud, rather than give an id twice, for a function of a million blocks or an id that does not fit."""
    return F.when(pos < ID_BASE, fn.cast("long") * ID_BASE + pos).otherwise(F.raise_error(F.lit("a function has a million blocks or more"))).cast("long")


def text_blocks(df: DataFrame, id_col: str, text_col: str = "text", unit: str = "sentence") -> DataFrame:
    """Sentences (or lines) of each text as blocks; narrow, no shuffle. Null and empty texts have none."""
    lines = F.split(F.coalesce(F.col(text_col), F.lit("")), "\n")
    cut = (lambda l: F.split(l, r"\. ")) if unit == "sentence" else F.array
    parts = F.flatten(F.transform(lines, lambda l, i: F.transform(F.filter(cut(l), lambda s: F.trim(s) != ""), lambda s: F.struct((i + 1).cast("long").alias("line"), s.alias("raw")))))
    rows = df.select(F.col(id_col).cast("long").alias("fn_id"), F.posexplode(parts).alias("p", "b"))
    pos = (F.col("p") + 1).cast("long")
    return rows.select("fn_id", block_id(F.col("fn_id"), pos).alias("block_id"), pos.alias("pos"), "b.line", "b.raw", T.form(F.col("b.raw")).alias("form"))


def from_documents(df: DataFrame, unit: str = "sentence") -> DataFrame:
    return text_blocks(df, "doc_id", unit=unit)


def from_benchmark(df: DataFrame, unit: str = "sentence") -> DataFrame:
    return text_blocks(df, "item_id", unit=unit)


def text_edges(blocks: DataFrame) -> DataFrame:
    """Fall-through, first-of-line to first of the next line, and a repeated block back to its first occurrence.

    One shuffle by function: all windows share it, and the three kinds of a block's edges are told apart within its row.
    """
    by_fn, back = Window.partitionBy("fn_id").orderBy("pos"), Window.partitionBy("fn_id").orderBy(F.desc("pos"))
    lines = blocks.select("fn_id", "block_id", "pos", "line", "form").repartition("fn_id")
    lines = lines.withColumn("fall", F.lead("block_id").over(by_fn)).withColumn("head", F.when(F.lag("line").over(by_fn).eqNullSafe(F.col("line")), None).otherwise(F.col("block_id")))
    lines = lines.withColumn("header", F.when(F.col("head").isNotNull(), F.last("head", ignorenulls=True).over(back.rowsBetween(Window.unboundedPreceding, -1))))
    lines = lines.withColumn("loop", F.min("block_id").over(Window.partitionBy("fn_id", "form")))
    kinds = F.array(
        F.struct(F.col("fall").alias("dst"), F.lit("fall").alias("kind")),
        F.struct(F.when(~F.col("header").eqNullSafe(F.col("fall")), F.col("header")).alias("dst"), F.lit("header").alias("kind")),
        F.struct(F.when(F.col("loop") < F.col("block_id"), F.col("loop")).alias("dst"), F.lit("loop").alias("kind")),
    )
    return lines.select("fn_id", F.col("block_id").alias("src"), F.explode(kinds).alias("e")).where("e.dst is not null").select("fn_id", "src", "e.dst", "e.kind")


def functions(blocks: DataFrame, edges: DataFrame) -> DataFrame:
    """fn_id, n_blocks, n_edges."""
    b = blocks.groupBy("fn_id").agg(F.count("*").alias("n_blocks"))
    e = edges.groupBy("fn_id").agg(F.count("*").alias("n_edges"))
    return b.join(e, "fn_id", "left").select("fn_id", "n_blocks", F.coalesce("n_edges", F.lit(0)).cast("long").alias("n_edges"))


def ordered_graph(rows: DataFrame, fn: str, order: list[str], again: str) -> tuple[DataFrame, DataFrame]:
    """Blocks numbered by a total order within a function; edges to the next block and to the next of equal ``again``."""
    numbered = rows.withColumn("pos", F.row_number().over(Window.partitionBy(fn).orderBy(*order)).cast("long"))
    numbered = numbered.withColumn("fn_id", F.col(fn).cast("long")).withColumn("block_id", block_id(F.col("fn_id"), F.col("pos")))
    step = lambda *by: F.lead("block_id").over(Window.partitionBy("fn_id", *by).orderBy("pos"))
    one = numbered.select("fn_id", F.col("block_id").alias("src"), step().alias("dst"))
    two = numbered.select("fn_id", F.col("block_id").alias("src"), step(again).alias("dst"))
    return numbered, one.unionByName(two).where("dst is not null").distinct()


LINE_ORDER = ["l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"]


def from_conversations(df: DataFrame) -> tuple[DataFrame, DataFrame]:
    return ordered_graph(df, "conv_id", ["turn"], "role")


def from_orders(lines: DataFrame) -> tuple[DataFrame, DataFrame]:
    return ordered_graph(lines, "l_orderkey", LINE_ORDER, "l_returnflag")


def from_events(df: DataFrame) -> tuple[DataFrame, DataFrame]:
    """A function is a user's day; its id is user_id * 100,000 + days since 1970."""
    keyed = df.withColumn("session", F.col("user_id") * 100000 + F.datediff(F.col("ts").cast("date"), F.lit("1970-01-01").cast("date")))
    return ordered_graph(keyed, "session", ["ts", "event_id"], "event_type")


VOID = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "source", "track", "wbr"}


class Elements(HTMLParser):
    """Elements of a page in document order: tag, parent's place, attribute names and own words."""

    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.rows: list[list] = []
        self.open: list[int] = []

    def handle_starttag(self, tag, attrs):
        self.rows.append([tag, self.open[-1] if self.open else None, sorted({a for a, _ in attrs}), []])
        if tag not in VOID:
            self.open.append(len(self.rows) - 1)

    def handle_endtag(self, tag):
        for i in range(len(self.open) - 1, -1, -1):
            if self.rows[self.open[i]][0] == tag:
                del self.open[i:]
                return

    def handle_data(self, data):
        if self.open and self.rows[self.open[-1]][0] not in ("script", "style"):
            self.rows[self.open[-1]][3] += data.split()


def from_pages(df: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Elements as blocks; edges from parent to child and to the next sibling."""

    def run(batches):
        import pyarrow as pa

        kind = pa.schema([("fn_id", pa.int64()), ("pos", pa.int64()), ("parent", pa.int64()), ("tokens", pa.list_(pa.string()))])
        for b in batches:
            out = []
            for page, html in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                parser = Elements()
                parser.feed(html or "")
                out += [{"fn_id": page, "pos": i + 1, "parent": None if p is None else p + 1, "tokens": [tag, *attrs, *words]} for i, (tag, p, attrs, words) in enumerate(parser.rows)]
            yield pa.RecordBatch.from_pylist(out, kind)

    rows = df.select(F.col("page_id").cast("long"), "html").mapInArrow(run, "fn_id long, pos long, parent long, tokens array<string>")
    blocks = rows.withColumn("block_id", block_id(F.col("fn_id"), F.col("pos")))
    child = blocks.where("parent is not null").select("fn_id", block_id(F.col("fn_id"), F.col("parent")).alias("src"), F.col("block_id").alias("dst"))
    sibling = F.lead("block_id").over(Window.partitionBy("fn_id", "parent").orderBy("pos"))
    beside = blocks.select("fn_id", F.col("block_id").alias("src"), sibling.alias("dst")).where("dst is not null")
    return blocks, child.unionByName(beside).distinct()
