"""Joins that Spark lacks by name: checked broadcast, band, interval overlap, as-of, salted."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def small_side(big: DataFrame, small: DataFrame, on: list[str], limit: int) -> DataFrame:
    """Broadcast of ``small`` if it has at most ``limit`` rows (counted without reading more); else the planner's choice."""
    few = small.limit(limit + 1).count() <= limit
    return big.join(F.broadcast(small) if few else small, on)


def within(a: DataFrame, b: DataFrame, x: str, y: str, width: float) -> DataFrame:
    """Rows with |x - y| <= width: an equi-join on the cell of x and the three cells around y."""
    left = a.withColumn("__cell", F.floor(F.col(x) / width))
    right = b.withColumn("__cell", F.explode(F.array(*[F.floor(F.col(y) / width) + i for i in (-1, 0, 1)])))
    return left.join(right, "__cell").where(F.abs(F.col(x) - F.col(y)) <= width).drop("__cell")


def overlapping(a: DataFrame, b: DataFrame, key: str, lo: str, hi: str, cell: int, by: list[str] = []) -> DataFrame:  # noqa: B006
    """Distinct keys (a, b) of overlapping intervals [lo, hi]; both sides are cut into cells, a pair meets in the later start's cell."""
    cut = lambda df, name: df.select(*by, F.col(key).alias(name), F.col(lo).alias(f"{name}_lo"), F.col(hi).alias(f"{name}_hi"), F.explode(F.sequence(F.floor(F.col(lo) / cell), F.floor(F.col(hi) / cell))).alias("__cell"))
    both = cut(a, "a").join(cut(b, "b"), [*by, "__cell"]).where("a_lo <= b_hi and b_lo <= a_hi")
    return both.where(F.floor(F.greatest("a_lo", "b_lo") / cell) == F.col("__cell")).select("a", "b")


def as_of(left: DataFrame, right: DataFrame, key: str, time: str) -> DataFrame:
    """``left`` with ``value_before``: the latest ``time`` of ``right`` strictly before, for the same key; one shuffle, no pairs."""
    marked = left.withColumn("__r", F.lit(None).cast(left.schema[time].dataType)).unionByName(right.withColumn("__r", F.col(time)))
    w = Window.partitionBy(key).orderBy(time).rangeBetween(Window.unboundedPreceding, -1)
    return marked.withColumn("value_before", F.last("__r", ignorenulls=True).over(w)).where("__r is null").drop("__r")


def salted(big: DataFrame, small: DataFrame, on: list[str], salts: int) -> DataFrame:
    """Equi-join whose hot keys on ``big`` are dealt over ``salts`` tasks; ``small`` is repeated for each."""
    b = big.withColumn("__salt", F.pmod(F.xxhash64(*big.columns), F.lit(salts)))
    s = small.withColumn("__salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1)).cast("array<bigint>")))
    return b.join(s, [*on, "__salt"]).drop("__salt")
