"""The full method as one operator: normal forms, clone pairs of three types, pieces, coverage, ranked functions."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import hyperplanes, schedule
from ..plans.choose import BROADCAST_ROWS
from ..plans.storage import materialize
from . import clones, forest, graphs, ranking, subgraph


@dataclass(frozen=True)
class Settings:
    """What a search can be told. ``levels`` of None are derived from the number of representatives."""

    tau: float = 0.8
    trees: int = 2
    cap: int | None = None  # bucket capacity; by default twice the trees
    growth: float = 2.0
    levels: tuple[schedule.Level, ...] | None = None
    near: str = "forest"  # how type III pairs are found: forest, exact, none
    level: str = "specific"
    min_pairs: int = 1
    top: int | None = None


def signed(blocks: DataFrame, trees: int, k: int) -> DataFrame:
    """(tree, id, sig) of blocks with tokens."""
    some = blocks.where(F.size("tokens") > 0).select(F.col("block_id").alias("id"), hyperplanes.text_signatures(F.array_join("tokens", " "), k, trees).alias("s"))
    return some.select("id", hyperplanes.by_tree(F.col("s"), k, trees)).select("tree", "id", "sig")


@dataclass
class Index:
    """A forest over the representatives of a repository's blocks."""

    points: DataFrame
    counts: DataFrame
    nodes: DataFrame
    postings: DataFrame
    levels: list[schedule.Level]


def index(reps: DataFrame, how: Settings = Settings()) -> Index:
    """Levels from the number of points: the root's prefix is as long as the radius bound asks for, then lengths grow by ``growth``."""
    levels = list(how.levels) if how.levels else schedule.build(max(2, reps.count()), how.growth, k0_max=hyperplanes.BITS)
    points = materialize(signed(reps, how.trees, levels[-1].k))
    counts = materialize(forest.counts(points, levels))
    cap = how.cap or 2 * how.trees
    postings = materialize(forest.leaves(points, counts, levels, cap))
    return Index(points, counts, forest.nodes(counts, postings, cap), postings, levels)


def near(targets: DataFrame, reps: DataFrame, how: Settings = Settings(), made: Index | None = None) -> DataFrame:
    """(a, b, cos) of target blocks and representatives with cosine of ``tau`` or more (rounded to six places)."""
    left = clones.weights(targets)
    if how.near == "exact":
        few = left.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS
        cand = clones.few_candidates(left, reps, how.tau) if few else clones.cosine_candidates(left, clones.weights(reps), how.tau)
    else:
        made = made or index(reps, how)
        queries = signed(targets, how.trees, made.levels[-1].k)
        cand = forest.nearest(queries, made.counts, made.points, made.levels, 2 * how.trees).select(F.col("q").alias("a"), F.col("id").alias("b")).distinct()
    cand = materialize(cand)
    right = clones.weights(reps.join(cand.select(F.col("b").alias("block_id")).distinct(), "block_id", "left_semi"))
    return clones.cosines(cand, left, right).withColumn("cos", F.round("cos", 6)).where(F.col("cos") >= how.tau)


def pairs(targets: DataFrame, repo: DataFrame, how: Settings = Settings()) -> DataFrame:
    """Clone pairs (ft, bt, fs, bs, clone_type) by the strongest type. Blocks: fn_id, block_id, raw.

    Near blocks are found between target blocks and representatives; members are joined last.
    """
    t, s = clones.normal_form(targets, how.level), clones.normal_form(repo, how.level)
    one = clones.equal_pairs(t, s, F.trim("raw"))
    two = clones.equal_pairs(t, s, "norm")
    three = one.limit(0)
    if how.near != "none":
        reps, members = clones.representatives(s)
        reps = materialize(reps)
        close = near(t, reps, how).select(F.col("a").alias("bt"), F.col("b").alias("rep_id"))
        whose = t.select(F.col("fn_id").alias("ft"), F.col("block_id").alias("bt"))
        three = materialize(close).join(members, "rep_id").join(whose, "bt").select("ft", "bt", F.col("fn_id").alias("fs"), F.col("block_id").alias("bs"))
    return clones.typed(one, two, three)


def ranked(found: DataFrame, targets: DataFrame, repo_edges: DataFrame, how: Settings = Settings()) -> DataFrame:
    """(ft, fs, sim, n_nodes, n_edges, n_subgraphs, rnk) of clone pairs (ft, bt, fs, bs)."""
    et = graphs.text_edges(targets)
    links = materialize(subgraph.pair_links(found, et, repo_edges))
    pieces = subgraph.merge(found, links).groupBy("ft", "fs").agg(F.countDistinct("sg").alias("n_subgraphs"), F.count("*").alias("m"))
    both = ranking.coverage(found, links, graphs.functions(targets, et)).join(pieces.where(F.col("m") >= how.min_pairs), ["ft", "fs"])
    return ranking.top(both, how.top).select("ft", "fs", "sim", "n_nodes", "n_edges", "n_subgraphs", "rnk")


def run(targets: DataFrame, repo: DataFrame, how: Settings = Settings(), blocks_of=None) -> DataFrame:
    """Every target function against the repository. ``blocks_of`` (functions to blocks) spares cutting texts that have no pair."""
    found = materialize(pairs(targets, repo, how).select("ft", "bt", "fs", "bs"))
    functions = found.select(F.col("fs").alias("fn_id")).distinct()
    mine = blocks_of(functions) if blocks_of else repo.join(functions, "fn_id", "left_semi")
    return ranked(found, targets, graphs.text_edges(mine), how)
