"""Connected components of links held in a table, by alternating star contraction."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.storage import discard, materialize


def components(links: DataFrame) -> DataFrame:
    """(node, root) for every node of ``links`` (a, b); root is the component's least node.

    Each round links a node's greater neighbours to its least one, then its lesser neighbours. Rounds are
    written to the shared folder; the driver sees a count and two checksums.
    """
    e = materialize(links.where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct())
    before = None
    while True:
        both = e.select(F.col("a").alias("u"), F.col("b").alias("v")).unionByName(e.select(F.col("b").alias("u"), F.col("a").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        big = both.join(low, "u").where("v > u").select(F.col("m").alias("a"), F.col("v").alias("b")).distinct()
        low = big.groupBy("b").agg(F.min("a").alias("m"))
        rest = big.join(low, "b").where("a <> m").select(F.col("m").alias("a"), F.col("a").alias("b"))
        new = materialize(rest.unionByName(low.select(F.col("m").alias("a"), "b")).distinct())
        discard(e)
        e = new
        now = e.agg(F.count("*"), F.sum(F.xxhash64("a", "b") % 1000003), F.sum(F.xxhash64("b", "a") % 998244353)).first()
        if now == before:
            return e.select(F.col("b").alias("node"), F.col("a").alias("root")).unionByName(e.select(F.col("a").alias("node"), F.col("a").alias("root")).distinct())
        before = now
