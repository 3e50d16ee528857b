"""Block clone pairs of types I (literal), II (equal normal form) and III (near in cosine space)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import text as T
from ..plans.choose import BROADCAST_ROWS
from ..plans.storage import materialize
from .joins import small_side


def normal_form(blocks: DataFrame, level: str = "specific") -> DataFrame:
    """``blocks`` with tokens and the normal form at a level (empty: no token)."""
    if level == "specific":  # the text is normalised whole; Spark keeps the form as one column, whatever reads it
        formed = blocks.withColumn("norm", T.specific_norm(F.col("raw")))
        return formed.select(*[c for c in blocks.columns if c not in ("tokens", "norm")], words("norm").alias("tokens"), "norm")
    return blocks.withColumn("tokens", T.normalize(T.tokenize(F.col("raw")), level)).withColumn("norm", F.array_join("tokens", " "))


def words(norm: str) -> Column:
    """The tokens of a normal form."""
    return F.array_remove(F.split(norm, " "), "")


def equal_pairs(targets: DataFrame, repo: DataFrame, key: Column | str) -> DataFrame:
    """Pairs (ft, bt, fs, bs) of blocks with equal, non-empty keys. The targets are broadcast if they are counted to be few;
    else both sides are shuffled and hot keys are left to AQE."""
    key = F.col(key) if isinstance(key, str) else key
    t = targets.select(F.col("fn_id").alias("ft"), F.col("block_id").alias("bt"), key.alias("k"))
    s = repo.select(F.col("fn_id").alias("fs"), F.col("block_id").alias("bs"), key.alias("k"))
    return small_side(s.where("k <> ''"), t, ["k"], BROADCAST_ROWS).select("ft", "bt", "fs", "bs")


def weights(blocks: DataFrame, families=T.FAMILIES, n=(2,)) -> DataFrame:
    """FEATURES in long form: block_id, feature, w. Needs ``tokens``."""
    return blocks.select("block_id", F.explode(T.features(F.col("tokens"), families, n)).alias("feature")).groupBy("block_id", "feature").agg(F.count("*").alias("w"))


def norms(features: DataFrame) -> DataFrame:
    return features.groupBy("block_id").agg(F.sum(F.col("w") * F.col("w")).alias("n2"))


def cosines(pairs: DataFrame, left: DataFrame, right: DataFrame) -> DataFrame:
    """``pairs`` (a, b, ...) of block ids with their cosine; pairs without a shared feature have 0.

    Dot products are sums over shared features, found from the pairs outwards, so nothing but the
    candidates' features is joined.
    """
    ids = pairs.select("a", "b").distinct()
    la = left.select(F.col("block_id").alias("a"), "feature", F.col("w").alias("wa"))
    rb = right.select(F.col("block_id").alias("b"), "feature", F.col("w").alias("wb"))
    dot = ids.join(la, "a").join(rb, ["b", "feature"]).groupBy("a", "b").agg(F.sum(F.col("wa") * F.col("wb")).alias("dot"))
    na = norms(left).select(F.col("block_id").alias("a"), F.col("n2").alias("na"))
    nb = norms(right).select(F.col("block_id").alias("b"), F.col("n2").alias("nb"))
    cos = dot.join(na, "a").join(nb, "b").select("a", "b", (F.col("dot") / F.sqrt(F.col("na").cast("double") * F.col("nb"))).alias("cos"))
    return pairs.join(cos, ["a", "b"], "left").withColumn("cos", F.coalesce("cos", F.lit(0.0)))


def cosine_candidates(left: DataFrame, right: DataFrame, tau: float) -> DataFrame:
    """(a, b) of all bags (block_id, feature, w) that can reach the cosine: an equi-join on prefixes, none is lost.

    Features have one order, rarest first. What follows a bag's prefix has less than ``tau`` of its norm, so two bags that
    share nothing in both prefixes stay below ``tau``; common features are in few prefixes.
    """
    df = right.groupBy("feature").agg(F.count("*").alias("df"))

    def prefix(bags: DataFrame, name: str) -> DataFrame:
        w = Window.partitionBy("block_id").orderBy(F.desc("df"), F.desc("feature")).rowsBetween(Window.unboundedPreceding, 0)
        placed = bags.join(df, "feature").withColumn("tail", F.sum(F.col("w") * F.col("w")).over(w))
        whole = norms(bags)
        return placed.join(whole, "block_id").where(F.col("tail") >= tau * tau * F.col("n2") * (1 - 1e-5)).select(F.col("block_id").alias(name), "feature")

    return prefix(left, "a").join(prefix(right, "b"), "feature").select("a", "b").distinct()


def few_candidates(left: DataFrame, blocks: DataFrame, tau: float) -> DataFrame:
    """The same for few bags against ``blocks`` with tokens: only features of ``left`` are counted, and of its prefixes looked up.

    What follows a prefix has less than ``tau`` of the bag's norm, so whoever reaches ``tau`` has a feature of the prefix; no
    order among the features of the other side is needed, and nothing of it but counts and candidates is shuffled.
    """
    own = materialize(left)
    met = blocks.select("block_id", F.explode(F.array_distinct(T.features(F.col("tokens")))).alias("feature"))
    df = met.join(F.broadcast(own.select("feature").distinct()), "feature").groupBy("feature").agg(F.count("*").alias("df"))
    w = Window.partitionBy("block_id").orderBy(F.desc("df"), F.desc("feature")).rowsBetween(Window.unboundedPreceding, 0)
    placed = own.join(df, "feature", "left").withColumn("df", F.coalesce("df", F.lit(0))).withColumn("tail", F.sum(F.col("w") * F.col("w")).over(w))
    prefix = placed.join(norms(own), "block_id").where((F.col("tail") >= tau * tau * F.col("n2") * (1 - 1e-5)) & (F.col("df") > 0)).select(F.col("block_id").alias("a"), "feature")
    return met.join(F.broadcast(materialize(prefix)), "feature").select("a", F.col("block_id").alias("b")).distinct()


def angle(cos: Column) -> Column:
    return F.acos(F.least(F.lit(1.0), F.greatest(F.lit(-1.0), cos)))


def representatives(blocks: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Blocks with equal normal forms share a representative (least id): REPS (block_id, fn_id, norm, tokens, n_members), MEMBERS."""
    # a filter below the grouping would make the form once more for each block; its length is asked above it
    members = blocks.groupBy("norm").agg(F.min("block_id").alias("rep_id"), F.count("*").alias("n_members"), F.max(F.length("norm")).alias("len")).where("len > 0")
    reps = members.select(F.col("rep_id").alias("block_id"), "norm", words("norm").alias("tokens"), "n_members")
    return reps, blocks.where("norm <> ''").join(members.select("norm", "rep_id"), "norm").select("rep_id", "block_id", "fn_id")


def typed(one: DataFrame, two: DataFrame, three: DataFrame) -> DataFrame:
    """Pairs with their strongest type (1 before 2 before 3)."""
    cols = ["ft", "bt", "fs", "bs"]
    parts = [p.select(*cols, F.lit(i).alias("clone_type")) for i, p in ((1, one), (2, two), (3, three))]
    both = parts[0].unionByName(parts[1]).unionByName(parts[2])
    return both.groupBy(*cols).agg(F.min("clone_type").alias("clone_type"))
