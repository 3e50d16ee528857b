"""Connected components of links held in a table, by alternating star contraction; the last links in one task, once they are few."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .runtime import discard, lean, materialize

#: Links that one task contracts in memory (16 bytes each); more go through rounds over the cluster until so few are left.
FEW = 1 << 20


def _large(e: DataFrame) -> DataFrame:
    """Every node's greater neighbours are linked to the least of its neighbours and itself."""
    both = e.select(F.col("a").alias("u"), F.col("b").alias("v")).unionByName(e.select(F.col("b").alias("u"), F.col("a").alias("v")))
    least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    return both.join(least, "u").where("v > u").select(F.col("m").alias("a"), F.col("v").alias("b")).distinct()


def _small(e: DataFrame) -> DataFrame:
    """Every node and its lesser neighbours are linked to the least of them."""
    least = e.groupBy("b").agg(F.min("a").alias("m"))
    lower = e.join(least, "b").where("a <> m").select(F.col("m").alias("a"), F.col("a").alias("b"))
    return lower.unionByName(least.select(F.col("m").alias("a"), "b")).distinct()


def _roots(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(nodes, root of each): nodes take the least label beside them and labels are followed to their ends, until all links agree."""
    nodes, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y = at[: len(a)], at[len(a) :]
    top = np.arange(len(nodes))
    while len(x):
        low, high = np.minimum(top[x], top[y]), np.maximum(top[x], top[y])
        np.minimum.at(top, high, low)
        while (top[top] != top).any():
            top = top[top]
        apart = top[x] != top[y]
        x, y = x[apart], y[apart]
    return nodes, nodes[top]


def _at_once(e: DataFrame) -> DataFrame:
    """(a, b): every node b that is no root under its root a."""

    def run(batches):
        held = [(b.column(0).to_numpy(), b.column(1).to_numpy()) for b in batches if b.num_rows]
        if held:
            nodes, roots = _roots(*(np.concatenate(c) for c in zip(*held)))
            other = nodes != roots
            yield pa.RecordBatch.from_arrays([pa.array(roots[other]), pa.array(nodes[other])], names=["a", "b"])

    return e.coalesce(1).mapInArrow(lean(run), "a long, b long")


def components(links: DataFrame) -> DataFrame:
    """(node, root) of every node in ``links`` (a, b); root is the least node of its component, and has itself as root.

    Each round is written to the shared folder; the driver sees a count and a checksum of a round only.
    """
    own = links.where("a is not null and b is not null and a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()
    e, before = materialize(own), None
    while True:
        if e.count() <= FEW:
            new = materialize(_at_once(e))
            discard(e)
            e = new
            break
        new = materialize(_small(_large(e)))
        got = new.agg(F.count("*").alias("n"), F.sum(F.xxhash64("a", "b") % 1000003).alias("s"), F.sum(F.xxhash64("b", "a") % 998244353).alias("t")).first()
        discard(e)
        e = new
        if got == before:
            break
        before = got
    return e.select(F.col("b").alias("node"), F.col("a").alias("root")).unionByName(e.select(F.col("a").alias("node"), F.col("a").alias("root")).distinct())
