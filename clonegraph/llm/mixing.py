"""Mixing sources to target weights by Efraimidis-Spirakis sampling.

Sources share a budget of words by weight; none may pass ``epochs`` times its own size, and what
it cannot use is shared out again. Within a source, documents are ordered by exponential keys
(-ln u / quality, u from a hash of the id), so better documents tend to come first. A source whose
target passes its size is first taken whole as often as it fits (complete epochs); the rest is a
prefix of the key order, the document at the border cut to the words that are left.

The order is never sorted in one task: the words in ``CELLS`` cells of the key's range are summed, and the
cell that holds a source's border is cut into cells again until it has few enough documents to sort.
What reaches the driver is one row for each source, the border among them; whether a document is
taken follows from its own key and its source's border, without a join back. Sizes and keys are read off
the texts once and kept, unless the mixed texts themselves are asked for.

Null or empty texts have size 0 and take 0 words; a null source is a source of its own and comes last.
Rows with a null id, and rows that share an id, are documents of their own, ordered by key, id and size;
rows equal in all three at the border share what is left there. Very long texts are documents like others;
columns of any name come back as they are. An empty table gives an empty result.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .runtime import discard, materialize, small_table

# The pattern of a word, source weights in turn, share of all words, most epochs.
WORD = r"[^\x20\x09-\x0D]+"
WEIGHTS, SHARE, EPOCHS = (5, 2, 1), 1.5, 2
CELLS, SORTED = 4096, 100000
NO_ID = -(1 << 63)


def targets(sizes: list[float], weights: list[float], budget: float, epochs: float) -> list[float]:
    """Shares of ``budget`` by weight, none above ``epochs`` times its size; excess goes to the others by weight."""
    out, open_ = [0.0] * len(sizes), set(range(len(sizes)))
    left = float(budget)
    while open_:
        total = sum(weights[i] for i in open_)
        over = [i for i in sorted(open_) if left * weights[i] / total >= epochs * sizes[i]]
        if not over:
            for i in open_:
                out[i] = left * weights[i] / total
            break
        for i in over:
            out[i] = float(epochs * sizes[i])
            open_.discard(i)
        left -= sum(out[i] for i in over)
    return out


def quality(text: Column, size: Column) -> Column:
    """A weight from 0.25 to 2: higher the nearer the mean word length is to five letters, the more of the text is letters and
    digits, and the less its words repeat (all read off the text itself)."""
    mean = F.length(text) / F.greatest(size, F.lit(1))
    plain = F.regexp_count(text, F.lit(r"[\p{L}\p{N}]")) / F.greatest(F.length(text) - size, F.lit(1))
    fresh = F.size(F.array_distinct(F.split(text, r"[\x20\x09-\x0D]+"))) / F.greatest(size, F.lit(1))
    score = 0.5 / (1 + F.abs(mean - 6) / 2) + 0.3 * F.least(F.lit(1.0), plain) + 0.2 * F.least(F.lit(1.0), fresh)
    return F.when(size == 0, 0.25).otherwise(0.25 + 1.75 * F.least(F.lit(1.0), score))


def keyed(docs: DataFrame, weight: Column | None, seed: int) -> DataFrame:
    """``docs`` with __source, __size, __id and __key."""
    text = F.col("text").cast("string")
    out = docs.withColumn("__source", F.col("source").cast("string")).withColumn("__size", F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long"))
    out = out.withColumn("__id", F.coalesce(F.col("doc_id").cast("long"), F.lit(NO_ID)))
    u = (F.pmod(F.xxhash64("__id", F.lit(seed)), F.lit(1 << 52)) + 0.5) / float(1 << 52)
    return out.withColumn("__key", -F.log(u) / F.coalesce(weight if weight is not None else quality(text, F.col("__size")), F.lit(1.0)))


def borders(sized: DataFrame, plan: DataFrame, open_: dict[int, int]) -> dict[int, tuple]:
    """For each source number with a part to take (its words): key, id and size of the documents at the border, how many there
    are of them, and the words left for them."""
    spark = sized.sparkSession
    place = F.exp(-F.col("__key"))  # from 1 down to 0 in key order
    rows = sized.join(plan.select("__source", F.col("__sid").alias("sid")), sized["__source"].eqNullSafe(plan["__source"])).select("sid", "__key", "__id", "__size", place.alias("v"))
    at = {i: (0.0, 1.0, 0, SORTED + 1) for i in open_}  # range of v that holds the border, words before it, documents in it
    while True:
        table = [(i, lo, hi, before, rest, n > SORTED) for (i, (lo, hi, before, n)), rest in ((x, open_[x[0]]) for x in at.items())]
        state = F.broadcast(small_table(spark, table, "sid int, lo double, hi double, before long, rest long, wide boolean"))
        near = rows.join(state, "sid").where("v > lo and v <= hi")
        if not any(r[5] for r in table):
            break
        cell = F.least(F.lit(CELLS - 1), F.floor((F.col("hi") - F.col("v")) / (F.col("hi") - F.col("lo")) * CELLS)).cast("int")
        cells = near.where("wide").groupBy("sid", cell.alias("cell")).agg(F.sum("__size").alias("w"), F.count("*").alias("n"), F.first("rest").alias("rest"), F.first("before").alias("before"), F.min("v").alias("low"), F.max("v").alias("high"))
        up = F.col("before") + F.sum("w").over(Window.partitionBy("sid").orderBy("cell"))
        first = cells.withColumn("up", up).where("up > rest").groupBy("sid").agg(F.min_by(F.struct("low", "high", "up", "w", "n"), "cell").alias("c"))
        for r in first.collect():  # one row for each source
            c = r["c"]
            at[r["sid"]] = (math.nextafter(c["low"], -1.0), c["high"], c["up"] - c["w"], 0 if c["low"] == c["high"] else c["n"])  # equal keys: nothing finer parts them
    alike = near.groupBy("sid", "__key", "__id", "__size").agg(F.count("*").alias("n"), F.first("before").alias("before"), F.first("rest").alias("rest"))
    up = F.col("before") + F.sum(F.col("__size") * F.col("n")).over(Window.partitionBy("sid").orderBy("__key", "__id", "__size"))
    found = alike.withColumn("up", up).where("up > rest").groupBy("sid").agg(F.min_by(F.struct("__key", "__id", "__size", "n", (F.col("rest") - F.col("up") + F.col("__size") * F.col("n")).alias("left")), "up").alias("b"))
    return {r["sid"]: tuple(r["b"]) for r in found.collect()}  # one row for each source


def planned(docs: DataFrame, weight: Column | None, weights, share: float, epochs: int, seed: int, texts: bool = True) -> DataFrame:
    """``docs`` with __size, __s (its source's size), __goal (its source's target) and __taken (words, repeats counted).

    Without ``texts``, doc_id alone is left of the columns of ``docs``, and no text is read a second time.
    """
    spark = docs.sparkSession
    rows = keyed(docs, weight, seed)
    sized = materialize(rows.select(*([] if texts else [F.col("doc_id").cast("long").alias("doc_id")]), "__source", "__size", "__id", "__key"))
    totals = sized.groupBy("__source").agg(F.sum("__size").alias("s")).collect()  # one row for each source
    totals.sort(key=lambda r: (r["__source"] is None, (r["__source"] or "").encode()))
    goals = targets([r["s"] for r in totals], [weights[i % len(weights)] for i in range(len(totals))], share * sum(r["s"] for r in totals), epochs)
    plan, open_ = [], {}
    for i, (r, goal) in enumerate(zip(totals, goals)):
        whole = int(min(epochs, goal // r["s"])) if r["s"] else 0
        rest = int(round(goal - whole * r["s"]))
        plan.append((r["__source"], i, int(r["s"]), float(goal), whole, rest))
        if 0 < rest < r["s"]:
            open_[i] = rest
    kind = "__source string, __sid int, __s long, __goal double, __whole int, __rest long"
    at = borders(sized, F.broadcast(small_table(spark, plan, kind)), open_) if open_ else {}
    if texts:
        discard(sized)
    else:
        rows = sized
    full = [(*p, *at.get(p[1], (None, None, None, None, None))) for p in plan]
    table = F.broadcast(small_table(spark, full, kind + ", __bk double, __bi long, __bs long, __bn long, __bl long"))
    out = rows.join(table.withColumnRenamed("__source", "__of"), F.col("__source").eqNullSafe(F.col("__of")))
    mine, edge = F.struct("__key", "__id", "__size"), F.struct(F.col("__bk").alias("__key"), F.col("__bi").alias("__id"), F.col("__bs").alias("__size"))
    part = F.when(F.col("__rest") <= 0, 0).when(F.col("__bk").isNull() | (mine < edge), F.col("__size")).when(mine == edge, F.floor(F.col("__bl") / F.col("__bn"))).otherwise(0)
    return out.withColumn("__taken", (F.col("__whole") * F.col("__size") + part).cast("long"))


def take(docs: DataFrame, weight: Column | None = None, weights=WEIGHTS, share: float = SHARE, epochs: int = EPOCHS, seed: int = 1) -> DataFrame:
    """Per row of ``docs``: doc_id, source, size, source_size, target, taken (words, repeats counted)."""
    rows = planned(docs.select("doc_id", "source", "text") if weight is None else docs, weight, weights, share, epochs, seed, texts=False)
    return rows.select("doc_id", F.col("__source").alias("source"), F.col("__size").alias("size"), F.col("__s").alias("source_size"), F.col("__goal").alias("target"), F.col("__taken").alias("taken"))


def mix(docs: DataFrame, weight: Column | None = None, weights=WEIGHTS, share: float = SHARE, epochs: int = EPOCHS, seed: int = 1) -> DataFrame:
    """The mixed documents: each row as often as it was taken, the last copy cut to its words; the columns of ``docs``."""
    out = planned(docs, weight, weights, share, epochs, seed).where("__taken > 0")
    pieces = F.sequence(F.lit(0), ((F.col("__taken") - 1) / F.col("__size")).cast("int"))
    out = out.withColumn("__i", F.explode(pieces)).withColumn("__words", F.least(F.col("__size"), F.col("__taken") - F.col("__i") * F.col("__size")))
    words = F.regexp_extract_all("text", F.lit(r"([\x20\x09-\x0D]*[^\x20\x09-\x0D]+)"), F.lit(1))
    cut = F.array_join(F.slice(words, F.lit(1), F.col("__words").cast("int")), "")
    out = out.withColumn("text", F.when(F.col("__words") < F.col("__size"), cut).otherwise(F.col("text")))
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.when(F.col("__words") < F.col("__size"), F.length("text").cast(docs.schema["n_chars"].dataType)).otherwise(F.col("n_chars")))
    return out.select(*docs.columns)


def digest(docs: DataFrame) -> DataFrame:
    return take(docs).select("doc_id", "size", "source_size", "target", "taken")
