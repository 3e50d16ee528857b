"""The adaptive prefix forest as tables.

An insert-only tree is a function of the set of its points: a prefix is split exactly if more than
``cap`` points share it, and counts only fall with depth. So a leaf is the shallowest level whose
prefix has at most ``cap`` points, or level 0, and a forest needs one count by (tree, level, prefix)
and one join, no recursion. Levels run from m (root, shortest prefix) to 0 (whole signature).

POINTS: tree, id, sig. NODES: tree, level, prefix, cnt. POSTINGS: tree, level, prefix, id.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.schedule import Level
from ..plans.choose import BROADCAST_ROWS
from ..plans.storage import materialize

KEY = ["tree", "level", "prefix"]


def prefixes(points: DataFrame, levels: list[Level]) -> DataFrame:
    """A row for each point and level; nested prefixes of one signature."""
    at = F.array(*[F.struct(F.lit(x.level).alias("level"), F.substring("sig", 1, x.k).alias("prefix")) for x in levels])
    return points.select("tree", "id", F.explode(at).alias("p")).select("tree", "id", "p.level", "p.prefix")


def counts(points: DataFrame, levels: list[Level]) -> DataFrame:
    """How many points share each prefix; partial counts leave the map side."""
    return prefixes(points, levels).groupBy(*KEY).agg(F.count("*").alias("cnt"))


def leaves(points: DataFrame, all_counts: DataFrame, levels: list[Level], cap: int) -> DataFrame:
    """POSTINGS: each point at its leaf, the shallowest level whose prefix fits a bucket, or else level 0.

    Only prefixes above level 0 that fit are looked up, level by level from the root; points are neither repeated for their
    levels nor grouped again. A level of few prefixes, or with few that fit, is broadcast.
    """
    out, found = points.select("tree", "id", "sig"), []
    fit = all_counts.where((F.col("cnt") <= cap) & (F.col("level") > 0))
    few = fit.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS
    for x in (x for x in levels if x.level > 0):
        name = f"p{x.level}"
        side = fit.where(F.col("level") == x.level).select("tree", F.col("prefix").alias(name), F.lit(True).alias(f"at{x.level}"))
        out = out.withColumn(name, F.substring("sig", 1, x.k)).join(F.broadcast(side) if few else side, ["tree", name], "left")
        found.append(F.when(F.col(f"at{x.level}"), F.struct(F.lit(x.level).alias("level"), F.col(name).alias("prefix"))))
    last = [F.struct(F.lit(0).alias("level"), F.substring("sig", 1, levels[-1].k).alias("prefix"))]
    return out.select("tree", "id", F.coalesce(*found, *last).alias("p")).select("tree", "p.level", "p.prefix", "id")


def nodes(all_counts: DataFrame, postings: DataFrame, cap: int) -> DataFrame:
    """Nodes that exist: internal ones (over cap, above level 0) and leaves with points."""
    inner = all_counts.where((F.col("cnt") > cap) & (F.col("level") > 0)).select(*KEY, "cnt", F.lit(False).alias("leaf"))
    return inner.unionByName(postings.groupBy(*KEY).agg(F.count("*").alias("cnt")).withColumn("leaf", F.lit(True)))


def build(points: DataFrame, levels: list[Level], cap: int) -> tuple[DataFrame, DataFrame]:
    """NODES and POSTINGS of all trees."""
    c = materialize(counts(points, [x for x in levels if x.level > 0]))  # those of level 0 are counted among the postings
    p = leaves(points, c, levels, cap)
    return nodes(c, p, cap), p


def locate(queries: DataFrame, node_table: DataFrame, levels: list[Level], on_missing: str = "empty") -> DataFrame:
    """The node each query (tree, id, sig) ends at: its leaf, or with 'ascend' the deepest existing node of its path.

    With 'empty' a query whose path leaves the tree below an internal node finds nothing.
    """
    path = prefixes(queries, levels).join(node_table.select(*KEY, "leaf"), KEY)
    last = path.groupBy("tree", "id").agg(F.min_by(F.struct("level", "prefix", "leaf"), "level").alias("p")).select("tree", "id", "p.*")
    return last if on_missing == "ascend" else last.where("leaf")


def candidates(located: DataFrame, points: DataFrame, limit: int | None = None) -> DataFrame:
    """Distinct (q, id) from the located nodes over all trees, at most the ``limit`` smallest ids for each query.

    Points under a node are those whose signature starts with its prefix; leaves are read from the
    postings of their own level, so ``points`` is POSTINGS for leaves or ``prefixes`` for any node.
    """
    found = located.select(*KEY, F.col("id").alias("q")).join(points.select(*KEY, "id"), KEY).select("q", "id").distinct()
    if limit is None:
        return found
    return found.withColumn("n", F.row_number().over(Window.partitionBy("q").orderBy("id"))).where(F.col("n") <= limit).drop("n")


def nearest(queries: DataFrame, all_counts: DataFrame, points: DataFrame, levels: list[Level], want: int) -> DataFrame:
    """(tree, q, id): for each query (tree, id, sig) the points of its deepest node that holds ``want`` or more, else of its root.

    The search starts at the leaf and widens level by level; points are read at the level where it stops only.
    """
    own = prefixes(queries, levels).join(all_counts, KEY)
    first = F.when(F.col("cnt") >= want, F.col("level")).otherwise(2 * len(levels) - F.col("level"))  # deepest that has enough, else widest
    stop = own.groupBy("tree", "id").agg(F.min_by(F.struct("level", "prefix"), first).alias("p"))
    at = stop.select("tree", F.col("id").alias("q"), "p.level", "p.prefix")
    return at.join(prefixes(points, levels), KEY).select("tree", "q", "id")


def insert(old_counts: DataFrame, old_postings: DataFrame, old_points: DataFrame, batch: DataFrame, levels: list[Level], cap: int) -> tuple[DataFrame, DataFrame]:
    """Counts and postings after a batch. Old points are hashed again nowhere; only postings of buckets that passed
    the cap move, and only batch points and those are placed anew."""
    fresh = batch.join(old_points.select("tree", "id"), ["tree", "id"], "left_anti")
    new_counts = old_counts.unionByName(counts(fresh, levels)).groupBy(*KEY).agg(F.sum("cnt").alias("cnt"))
    split = new_counts.where((F.col("cnt") > cap) & (F.col("level") > 0)).select(*KEY)
    stay = old_postings.join(split, KEY, "left_anti")
    moved = old_postings.join(split, KEY, "left_semi").select("tree", "id").join(old_points, ["tree", "id"])
    placed = leaves(moved.unionByName(fresh), new_counts, levels, cap)
    return new_counts, stay.unionByName(placed)
