"""Labelled clone sets: near copies among documents, and passages planted in them.

Documents with the same set of distinct tokens are one class. Classes are compared, not documents, so copies cost one row each;
``build`` alone expands them into pairs, ``degrees`` counts them where they meet. Tokens are known by a 64-bit hash, sets by md5.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import text as T
from ..plans.choose import BROADCAST_ROWS
from ..plans.storage import materialize
from . import overlap
from .joins import small_side

#: Likenesses are rounded to six places before they are held against the threshold.
SLACK = 5e-7


@dataclass
class Classes:
    """MEMBERS (fn_id, c): the class of each document with a token; PAIRS (a, b, sim) of different classes, once each."""

    members: DataFrame
    sizes: DataFrame
    pairs: DataFrame

    def both_ways(self) -> DataFrame:
        """(a, b, sim) in both directions, and each class with itself."""
        return self.pairs.unionByName(self.pairs.select(F.col("b").alias("a"), F.col("a").alias("b"), "sim")).unionByName(self.sizes.select(F.col("c").alias("a"), F.col("c").alias("b"), F.lit(1.0).alias("sim")))


def token_sets(docs: DataFrame) -> tuple[DataFrame, DataFrame]:
    """MEMBERS (fn_id, c) and SETS (k, c, n, m, common, rare): the classes with the number of their documents and their packed tokens."""
    tokens = F.array_distinct(T.tokenize(F.lower("text")))
    own = docs.select(F.col("doc_id").alias("fn_id"), tokens.alias("s")).where(F.size("s") > 0)
    own = own.select("fn_id", F.md5(F.array_join(F.array_sort("s"), " ")).alias("k"), F.size("s").alias("m"), F.transform("s", lambda t: F.xxhash64(t)).alias("s"))
    own = materialize(overlap.packed(own))
    sets = materialize(own.groupBy("k").agg(F.min("fn_id").alias("c"), F.count("*").alias("n"), *[F.any_value(x).alias(x) for x in ("m", "common", "rare")]))
    members = materialize(own.select("fn_id", "k").join(sets.select("k", "c"), "k").select("fn_id", "c"))
    return members, sets


def classes(docs: DataFrame, threshold: float = 0.4) -> Classes:
    members, sets = token_sets(docs)
    return Classes(members, sets.select("c", "n"), materialize(overlap.alike(sets, threshold, SLACK)))


def build(docs: DataFrame, threshold: float = 0.4) -> DataFrame:
    """One-to-many truth (ft, fs, sim) by Jaccard of distinct tokens, both directions."""
    k = classes(docs, threshold)
    side = lambda i, c: k.members.select(F.col("fn_id").alias(i), F.col("c").alias(c))
    return k.both_ways().join(side("ft", "a"), "a").join(side("fs", "b"), "b").where("ft <> fs").select("ft", "fs", "sim")


def degrees(docs: DataFrame, threshold: float = 0.4) -> DataFrame:
    """(ft, c): how many near copies each document has that has any; no pair of copies is made."""
    members, sets = token_sets(docs)
    others = overlap.degrees(sets, threshold, SLACK).select(F.col("c").alias("of"), F.col("n").alias("others"))
    n = sets.select("c", "n").join(others, F.col("c") == F.col("of"), "left").select("c", (F.col("n") - 1 + F.coalesce("others", F.lit(0))).alias("n"))
    return members.join(n, "c").where("n > 0").select(F.col("fn_id").alias("ft"), F.col("n").alias("c"))


def planted(items: DataFrame, docs: DataFrame) -> DataFrame:
    """Items that occur verbatim in a document.

    A text that holds an item holds its second to fifth word one after another, whole; documents meet items by that run
    and are then read once for each item they met. Items of fewer than six words are looked for in every document.
    """
    words = lambda c: F.split(F.trim(c), r"[\x20\x09-\x0D]+")
    run = lambda w, i: F.xxhash64(F.array_join(F.slice(w, i, F.lit(4)), " "))
    q = items.select(F.col("item_id").alias("ft"), F.col("text").alias("q"), words(F.col("text")).alias("w")).where("length(q) > 0")
    some = q.where(F.size("w") >= 6).select("ft", "q", run(F.col("w"), F.lit(2)).alias("k"))
    d = docs.select(F.col("doc_id").alias("fs"), "text", words(F.col("text")).alias("w"))
    runs = F.array_distinct(F.transform(F.sequence(F.lit(1), F.size("w") - 3), lambda i: run(F.col("w"), i)))
    met = small_side(d.where(F.size("w") >= 4).select("fs", F.explode(runs).alias("k")), some.select("ft", "k"), ["k"], BROADCAST_ROWS).select("ft", "fs").distinct()
    found = met.join(some.select("ft", "q"), "ft").join(d.select("fs", "text"), "fs").where(F.col("text").contains(F.col("q")))
    few = q.where(F.size("w") < 6).select("ft", "q")
    if few.limit(1).count():
        found = found.select("ft", "fs").unionByName(d.join(few, F.col("text").contains(F.col("q"))).select("ft", "fs"))
    return found.select("ft", "fs", F.lit(1.0).alias("sim"))
