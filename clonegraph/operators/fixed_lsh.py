"""Fixed schemes: tables of compound hashes, bands, one index for each radius, bitwise ascent, median bits."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .exact import dot


def parameters(n: int, p1: float, p2: float) -> tuple[int, int]:
    """Hashes in a compound and number of tables that keep both properties for n points."""
    k = max(1, math.ceil(math.log(n) / -math.log(p2)))
    return k, math.ceil(n ** (math.log(1 / p1) / math.log(1 / p2)))


def banded(sigs: DataFrame, tables: int, k: int) -> DataFrame:
    """(id, t, key): ``tables`` keys of k bits each from one signature."""
    keys = F.array(*[F.struct(F.lit(t).alias("t"), F.substring("sig", t * k + 1, k).alias("key")) for t in range(tables)])
    return sigs.select("id", F.explode(keys).alias("k")).select("id", "k.t", "k.key")


def pairs(keyed: DataFrame) -> DataFrame:
    """Distinct pairs a < b that share a key."""
    a = keyed.select(F.col("id").alias("a"), "t", "key")
    b = keyed.select(F.col("id").alias("b"), "t", "key")
    return a.join(b, ["t", "key"]).where("a < b").select("a", "b").distinct()


def lookup(queries: DataFrame, keyed: DataFrame) -> DataFrame:
    """(q, id) of points that share a key with a query."""
    return queries.select(F.col("id").alias("q"), "t", "key").join(keyed, ["t", "key"]).where("q <> id").select("q", "id").distinct()


def multi_radius(sigs: DataFrame, is_query: str, ks: list[int]) -> DataFrame:
    """(q, id, radius): an index for every radius (prefix length, longest first); the smallest with an answer counts."""
    keys = F.array(*[F.struct(F.lit(t).alias("t"), F.substring("sig", 1, k).alias("key")) for t, k in enumerate(ks)])
    index = sigs.select("id", F.explode(keys).alias("k")).select("id", "k.t", "k.key")
    hits = index.where(is_query).select(F.col("id").alias("q"), "t", "key").join(index, ["t", "key"]).where("q <> id").groupBy("q", "id").agg(F.min("t").alias("radius"))
    first = hits.groupBy("q").agg(F.min("radius").alias("radius"))
    return hits.join(first, ["q", "radius"]).select("q", "id", "radius")


def bitwise(sigs: DataFrame, is_query: str, k: int, wanted: int) -> DataFrame:
    """(q, depth, found): the deepest prefix, bit by bit, that at least ``wanted`` other points share."""
    keys = F.transform(F.sequence(F.lit(1), F.lit(k)), lambda n: F.struct(n.alias("n"), F.substring(F.col("sig"), F.lit(1), n).alias("p")))
    index = sigs.select("id", F.explode(keys).alias("k")).select("id", "k.n", "k.p")
    counts = index.groupBy("n", "p").agg((F.count("*") - 1).alias("c"))
    return index.where(is_query).join(counts, ["n", "p"]).where(F.col("c") >= wanted).groupBy(F.col("id").alias("q")).agg(F.max("n").alias("depth"), F.max_by("c", "n").alias("found"))


def median_bits(vectors: DataFrame, planes: list[list[float]]) -> DataFrame:
    """Bits against the medians of all projections: one global pass, one row of medians."""
    names = [f"p{i}" for i in range(len(planes))]
    proj = vectors.select("vec_id", *[F.round(dot(F.col("embedding"), F.array(*[F.lit(float(x)) for x in p])), 9).alias(n) for n, p in zip(names, planes)])
    mids = proj.agg(*[F.median(n).alias(f"m{n}") for n in names])
    return proj.join(F.broadcast(mids)).select("vec_id", F.concat(*[F.when(F.col(n) >= F.col(f"m{n}"), "1").otherwise("0") for n in names]).alias("sig"))
