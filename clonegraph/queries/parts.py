"""What many queries share: graphs and clone pairs on the tables, and the same as SQL common tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import text as T
from ..functions.schedule import build
from ..operators import clones, graphs, subgraph
from ..plans.storage import materialize
from ..sources.tables import read

LEVELS = build(1000, k_root=4, k0_max=32)
TREES, CAP, TAU = 2, 4, 0.8


def doc_blocks(spark: SparkSession, d: str) -> DataFrame:
    return graphs.from_documents(read(spark, d, "documents"))


def item_blocks(spark: SparkSession, d: str) -> DataFrame:
    return graphs.from_benchmark(read(spark, d, "benchmark"))


def form_pairs(spark: SparkSession, d: str) -> DataFrame:
    """Pairs of benchmark and document blocks with equal comparison forms."""
    return clones.equal_pairs(item_blocks(spark, d), doc_blocks(spark, d), "form")


def blocks_of(spark: SparkSession, d: str, functions: DataFrame) -> DataFrame:
    """Blocks of some documents (fn_id): texts of the others are not cut."""
    docs = read(spark, d, "documents").join(functions.select(F.col("fn_id").alias("doc_id")).distinct(), "doc_id", "left_semi")
    return graphs.from_documents(docs)


def graph(spark: SparkSession, d: str):
    """Clone pairs by form, links, and both edge tables; edges only of documents that have a pair. Pairs and links are written once."""
    pairs = materialize(form_pairs(spark, d))
    some = blocks_of(spark, d, pairs.select(F.col("fs").alias("fn_id")))
    et, es = graphs.text_edges(item_blocks(spark, d)), graphs.text_edges(some)
    return pairs, materialize(subgraph.pair_links(pairs, et, es)), et, es


def normed(blocks: DataFrame, level: str = "specific") -> DataFrame:
    return clones.normal_form(blocks, level)


def tokens_sql(raw: str) -> str:
    return rf"regexp_extract_all({raw}, '{T.TOKEN}')"


SPECIFIC = "regexp_replace(lower(t), '[0-9]', '0', 'g')"
TYPE = "(CASE WHEN regexp_matches(s, '^0+$') THEN '#' || CAST(least(length(s), 9) AS VARCHAR) ELSE substr(s, 1, 1) || (CASE WHEN length(s) <= 3 THEN 's' WHEN length(s) <= 6 THEN 'm' ELSE 'l' END) END)"
ROOT = f"(CASE WHEN {TYPE} LIKE '#%' THEN 'NUM' WHEN {TYPE} LIKE '0%' THEN 'OTHER' ELSE 'WORD' END)"


def norm_sql(raw: str, level: str) -> str:
    """A list of normalised tokens."""
    fine = f"list_transform({tokens_sql(raw)}, lambda t: {SPECIFIC})"
    if level == "none":
        return tokens_sql(raw)
    if level == "specific":
        return fine
    return f"list_transform({fine}, lambda s, i: CASE WHEN i = 1 THEN s ELSE {TYPE if level == 'type' else ROOT} END)"


def blocks_sql(table: str, key: str) -> str:
    return f"""SELECT fn_id, CAST(fn_id * 1000000 + pos AS BIGINT) AS block_id, pos, line, raw, form FROM (
        SELECT fn_id, row_number() OVER (PARTITION BY fn_id ORDER BY line, piece) AS pos, line, raw, regexp_replace(lower(trim(raw, ' ')), '\\.+$', '') AS form FROM (
        SELECT fn_id, line, unnest(string_split(l, '. ')) AS raw, generate_subscripts(string_split(l, '. '), 1) AS piece FROM (
        SELECT {key} AS fn_id, unnest(string_split(text, chr(10))) AS l, generate_subscripts(string_split(text, chr(10)), 1) AS line FROM {table}))
        WHERE trim(raw, ' ') <> '')"""


def edges_sql(blocks: str) -> str:
    return f"""SELECT fn_id, src, dst, min(kind) AS kind FROM (
        SELECT fn_id, block_id AS src, lead(block_id) OVER (PARTITION BY fn_id ORDER BY pos) AS dst, 'fall' AS kind FROM {blocks}
        UNION ALL SELECT fn_id, src, lead(src) OVER (PARTITION BY fn_id ORDER BY line), 'header' FROM (SELECT fn_id, line, min(block_id) AS src FROM {blocks} GROUP BY ALL)
        UNION ALL SELECT fn_id, block_id, first, 'loop' FROM (SELECT *, min(block_id) OVER (PARTITION BY fn_id, form) AS first FROM {blocks}) WHERE first < block_id)
        WHERE dst IS NOT NULL GROUP BY fn_id, src, dst"""


DB = f"db AS MATERIALIZED ({blocks_sql('documents', 'doc_id')})"
TB = f"tb AS MATERIALIZED ({blocks_sql('benchmark', 'item_id')})"
DE = f"de AS MATERIALIZED ({edges_sql('db')})"
TE = f"te AS MATERIALIZED ({edges_sql('tb')})"
PAIRS = "pairs AS MATERIALIZED (SELECT t.fn_id AS ft, t.block_id AS bt, s.fn_id AS fs, s.block_id AS bs FROM tb t JOIN db s ON t.form = s.form WHERE s.form <> '')"
LINKS = """links AS MATERIALIZED (SELECT DISTINCT p.ft, p.fs, p.bt, p.bs, q.bt AS ct, q.bs AS cs FROM pairs p JOIN te ON te.src = p.bt JOIN de ON de.src = p.bs
        JOIN pairs q ON q.ft = p.ft AND q.fs = p.fs AND q.bt = te.dst AND q.bs = de.dst)"""
GRAPH = f"{DB}, {TB}, {DE}, {TE}, {PAIRS}, {LINKS}"
BOTH = "both_ways AS (SELECT ft, fs, bt, bs, ct, cs FROM links UNION SELECT ft, fs, ct, cs, bt, bs FROM links)"
REACH = """reach AS (SELECT ft, fs, bt, bs, bt AS tt, bs AS ts FROM pairs
        UNION SELECT r.ft, r.fs, l.ct, l.cs, r.tt, r.ts FROM reach r JOIN both_ways l ON l.ft = r.ft AND l.fs = r.fs AND l.bt = r.bt AND l.bs = r.bs)"""
PIECES = "pieces AS (SELECT ft, fs, bt, bs, min((tt, ts))[1] AS top_bt, min((tt, ts))[2] AS top_bs FROM reach GROUP BY ft, fs, bt, bs)"
SIZE = "fsize AS (SELECT b.fn_id, b.n_blocks + coalesce(e.n_edges, 0) AS size FROM (SELECT fn_id, count(*) AS n_blocks FROM tb GROUP BY 1) b LEFT JOIN (SELECT fn_id, count(*) AS n_edges FROM te GROUP BY 1) e USING (fn_id))"
SIMS = """sims AS (SELECT n.ft, n.fs, n_nodes, coalesce(n_edges, 0) AS n_edges, round((n_nodes + coalesce(n_edges, 0)) / size, 6) AS sim
        FROM (SELECT ft, fs, count(DISTINCT bt) AS n_nodes FROM pairs GROUP BY 1, 2) n LEFT JOIN (SELECT ft, fs, count(DISTINCT (bt, ct)) AS n_edges FROM links GROUP BY 1, 2) e USING (ft, fs) JOIN fsize ON fn_id = n.ft)"""


def features_sql(source: str, level: str = "specific", families=T.FAMILIES) -> str:
    """(block_id, feature, w) of blocks."""
    parts = []
    if "mnemonic" in families:
        parts.append("SELECT block_id, 'm:' || unnest(k) AS feature FROM n")
    if "operand" in families:
        parts.append("SELECT block_id, 'o:' || k[1] || '|' || unnest(k[2:]) AS feature FROM n")
    if "ngram" in families:
        parts.append("SELECT block_id, 'g:' || unnest(list_transform(range(1, len(k)), lambda i: k[i] || ' ' || k[i + 1])) AS feature FROM n")
    return f"SELECT block_id, feature, count(*) AS w FROM (WITH n AS (SELECT block_id, {norm_sql('raw', level)} AS k FROM {source}) {' UNION ALL '.join(parts)}) GROUP BY ALL"


def bits_sql(features: str, k: int = 32, trees: int = 1) -> str:
    """(block_id, tree, sig) from (block_id, feature, w)."""
    return f"""SELECT block_id, tree, string_agg(CASE WHEN s >= 0 THEN '1' ELSE '0' END, '' ORDER BY i) AS sig FROM (
        SELECT block_id, tree, i, sum(w * sgn) AS s FROM {features} JOIN (
            SELECT feature, tree, i, 2 * (((strpos('0123456789abcdef', substr(h, CAST(i // 4 AS BIGINT) + 1, 1)) - 1) >> (3 - i % 4)) & 1) - 1 AS sgn
            FROM (SELECT feature, tree, md5(feature || ':1:' || tree) AS h FROM (SELECT DISTINCT feature FROM {features}), range({trees}) x(tree)), range({k}) y(i)) USING (feature) GROUP BY ALL) GROUP BY block_id, tree"""


def reps(spark: SparkSession, d: str) -> DataFrame:
    """Representatives of document blocks with a feature bag, by specific normal form."""
    return clones.representatives(normed(doc_blocks(spark, d)))[0]


REPS = f"reps AS MATERIALIZED (SELECT min(block_id) AS block_id, norm FROM (SELECT block_id, array_to_string({norm_sql('raw', 'specific')}, ' ') AS norm FROM db) WHERE norm <> '' GROUP BY norm)"


def points(df: DataFrame, trees: int = TREES, k: int = 32) -> DataFrame:
    """(tree, id, sig) of blocks with tokens."""
    from ..functions import hyperplanes

    some = df.where(F.size("tokens") > 0).select(F.col("block_id").alias("id"), hyperplanes.text_signatures(F.array_join("tokens", " "), k, trees).alias("s"))
    return some.select("id", hyperplanes.by_tree(F.col("s"), k, trees)).select("tree", "id", "sig")
