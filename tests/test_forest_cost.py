"""What the forest costs a point, and that cheaper ways give the same signatures and tokens."""

import re

from clonegraph.functions import hyperplanes
from clonegraph.functions import text as T
from clonegraph.functions.schedule import Level
from clonegraph.operators import clones, forest
from pyspark.sql import functions as F

TEXTS = ["Abc 12 xy9 Hello.", "", " . ", "a", "  ΟΔΟΣ'α ΣΑΣ. İx 7 -- 7", "one\tTwo\u000bthree\nfour", "é́ 𝔘x, 𝔘X", "x " * 300, "a b a b a b"]


def plan(df):
    return df._jdf.queryExecution().optimizedPlan().toString()


def blocks(spark):
    return spark.createDataFrame([(i, 1, t) for i, t in enumerate(TEXTS)] + [(99, 1, None)], "block_id long, fn_id long, raw string")


def test_normal_form_of_a_whole_text_is_that_of_its_tokens(spark):
    found = T.normalize(F.regexp_extract_all(F.coalesce("raw", F.lit("")), F.lit(T.TOKEN), F.lit(0)), "specific")
    for r in clones.normal_form(blocks(spark), "specific").withColumn("want", found).collect():
        assert r["tokens"] == r["want"] and r["norm"] == " ".join(r["want"])
        assert [] == [t for t in r["tokens"] if not re.fullmatch(T.TOKEN, t)]


def test_signatures_of_all_trees_are_those_of_the_feature_bags(spark):
    df = clones.normal_form(blocks(spark), "specific")
    for k in (12, 32, 128):
        one = [hyperplanes.signature(T.features(F.col("tokens")), k, t) for t in range(3)]
        for r in df.select(hyperplanes.text_signatures(F.col("norm"), k, 3).alias("all"), F.concat(*one).alias("want")).collect():
            assert r["all"] == r["want"] and len(r["all"]) == 3 * k


def test_signature_is_the_sign_of_the_weighted_sum(spark):
    bag = ["a", "b", "b"] + ["c"] * 700
    want = sum(hyperplanes.signs(f, 1, 0) for f in bag)[:40]
    got = spark.createDataFrame([(bag,)], "f array<string>").select(hyperplanes.signature(F.col("f"), 40)).first()[0]
    assert got == "".join("1" if x >= 0 else "0" for x in want)


def test_points_are_not_repeated_for_their_levels(spark):
    pts = spark.createDataFrame([(0, i, f"{i:04b}") for i in range(9)], "tree int, id long, sig string")
    levels = [Level(2, 1, 1.0), Level(1, 2, 0.7), Level(0, 4, 0.5)]
    post = forest.leaves(pts, forest.counts(pts, levels), levels, 2)
    assert "explode" not in plan(post).split("Join")[0] and "Aggregate" not in plan(post).split("Join")[0] and "max_by" not in plan(post)
    assert {r["id"]: r["prefix"] for r in post.collect()} == {**{i: f"{i:04b}" for i in range(8)}, 8: "1"}


def test_tokens_do_not_travel_with_normal_forms(spark):
    assert "min_by" not in plan(clones.representatives(clones.normal_form(blocks(spark)))[0])
