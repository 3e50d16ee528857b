"""Ranking measures over scored (ft, fs) pairs and a truth, by group (a library).

ALIGNED: lib, ft, fs, score, rel, for every retrieved or true pair; unretrieved true pairs have
score 0. The rest of the universe (target and repository pairs neither retrieved nor true) has score 0
and is counted, never built.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def align(scored: DataFrame, truth: DataFrame, lib: DataFrame) -> DataFrame:
    """``lib``: (ft, lib). Outer join of scores and truth; absent scores are 0."""
    both = scored.select("ft", "fs", "score").join(truth.select("ft", "fs", F.lit(1).alias("t")), ["ft", "fs"], "full")
    return both.join(lib, "ft").select("lib", "ft", "fs", F.coalesce("score", F.lit(0.0)).alias("score"), F.coalesce("t", F.lit(0)).cast("long").alias("rel"))


def curve(aligned: DataFrame, universe: DataFrame) -> DataFrame:
    """Per group and distinct score: positives p and negatives n with it. ``universe``: (lib, total pairs)."""
    steps = aligned.groupBy("lib", "score").agg(F.sum("rel").alias("p"), F.sum(1 - F.col("rel")).alias("n"))
    seen = steps.groupBy("lib").agg(F.sum(F.col("p") + F.col("n")).alias("seen"))
    rest = universe.join(seen, "lib").select("lib", F.lit(0.0).alias("score"), F.lit(0).cast("long").alias("p"), (F.col("total") - F.col("seen")).alias("n"))
    return steps.unionByName(rest).groupBy("lib", "score").agg(F.sum("p").alias("p"), F.sum("n").alias("n"))


def _below(c: str) -> Column:
    w = Window.partitionBy("lib").orderBy("score").rowsBetween(Window.unboundedPreceding, -1)
    return F.coalesce(F.sum(c).over(w), F.lit(0))


def auroc(steps: DataFrame) -> DataFrame:
    """Chance that a true pair outranks a false one; ties count half."""
    won = F.col("p") * (_below("n") + F.col("n") / 2)
    return steps.withColumn("won", won).groupBy("lib").agg(F.round(F.sum("won") / F.nullif(F.sum("p") * F.sum("n"), F.lit(0)), 6).alias("auroc"))


def aupr(steps: DataFrame, method: str = "step") -> DataFrame:
    """Area under precision over recall, over all thresholds."""
    w = Window.partitionBy("lib").orderBy(F.desc("score"))
    run = w.rowsBetween(Window.unboundedPreceding, 0)
    c = steps.withColumn("tp", F.sum("p").over(run)).withColumn("all", F.sum(F.col("p") + F.col("n")).over(run))
    c = c.withColumn("precision", F.col("tp") / F.nullif("all", F.lit(0)))
    height = F.col("precision") if method == "step" else (F.col("precision") + F.coalesce(F.lag("precision").over(w), F.lit(1.0))) / 2
    return c.withColumn("area", F.col("p") * height).groupBy("lib").agg(F.round(F.sum("area") / F.nullif(F.sum("p"), F.lit(0)), 6).alias("aupr"))


def map_at(aligned: DataFrame, k: int = 10) -> DataFrame:
    """Mean over targets with a true pair of the average precision in the first k; the divisor is min(k, true pairs)."""
    hits = aligned.where("score > 0").withColumn("r", F.row_number().over(Window.partitionBy("ft").orderBy(F.desc("score"), "fs"))).where(F.col("r") <= k)
    run = F.sum("rel").over(Window.partitionBy("ft").orderBy("r"))
    ap = hits.withColumn("g", F.col("rel") * run / F.col("r")).groupBy("ft").agg(F.sum("g").alias("g"))
    true = aligned.groupBy("lib", "ft").agg(F.sum("rel").alias("m")).where("m > 0")
    each = true.join(ap, "ft", "left").select("lib", "ft", (F.coalesce("g", F.lit(0.0)) / F.least(F.lit(k), F.col("m"))).alias("ap"))
    return each.groupBy("lib").agg(F.round(F.avg("ap"), 6).alias(f"map{k}"))


def prf(aligned: DataFrame, theta: float, beta: float = 1.0) -> DataFrame:
    """Precision, recall and F-beta of the pairs at or above a threshold."""
    got = (F.col("score") >= theta) & (F.col("score") > 0)
    s = aligned.groupBy("lib").agg(F.sum(F.when(got, F.col("rel")).otherwise(0)).alias("tp"), F.count_if(got).alias("got"), F.sum("rel").alias("true"))
    p, r, b = F.col("tp") / F.nullif("got", F.lit(0)), F.col("tp") / F.nullif("true", F.lit(0)), beta * beta
    f = (1 + b) * F.col("tp") / F.nullif(b * F.col("true") + F.col("got"), F.lit(0.0))
    return s.select("lib", "tp", "got", "true", F.round(p, 6).alias("precision"), F.round(r, 6).alias("recall"), F.round(f, 6).alias("f"))


def sweep(aligned: DataFrame, thetas: list[float]) -> DataFrame:
    """``prf`` at consecutive thresholds: pairs are binned to the thresholds they reach, then summed from above."""
    at = F.array(*[F.lit(float(t)) for t in thetas])
    reached = F.size(F.filter(at, lambda t: t <= F.col("score")))
    bins = aligned.where("score > 0").groupBy("lib", reached.alias("i")).agg(F.sum("rel").alias("tp"), F.count("*").alias("got"))
    steps = aligned.groupBy("lib").agg(F.sum("rel").alias("true")).withColumn("i", F.explode(F.sequence(F.lit(1), F.lit(len(thetas)))))
    full = steps.join(bins, ["lib", "i"], "left").select("lib", "i", "true", F.coalesce("tp", F.lit(0)).alias("tp"), F.coalesce("got", F.lit(0)).alias("got"))
    w = Window.partitionBy("lib").orderBy(F.desc("i"))
    full = full.withColumn("tp", F.sum("tp").over(w)).withColumn("got", F.sum("got").over(w))
    return full.select("lib", F.element_at(at, F.col("i")).alias("theta"), F.round(F.col("tp") / F.nullif("got", F.lit(0)), 6).alias("precision"), F.round(F.col("tp") / F.nullif("true", F.lit(0)), 6).alias("recall"))


def recall_at(found: DataFrame, exact: DataFrame) -> DataFrame:
    """Share of each query's exact neighbours (a, b) among those found."""
    hit = exact.select("a", "b").join(found.select("a", "b", F.lit(1).alias("h")), ["a", "b"], "left")
    return hit.groupBy("a").agg(F.round(F.avg(F.coalesce("h", F.lit(0))), 6).alias("recall"))
