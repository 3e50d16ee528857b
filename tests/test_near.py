"""Near pairs: the route for few bags loses none, and only blocks that are candidates are cut into features."""

import random

from clonegraph.functions import text as T
from clonegraph.operators import clones, search
from pyspark.sql import functions as F


def test_few_bags_lose_no_pair(spark):
    r = random.Random(7)
    words = [f"w{i}" for i in range(30)]
    base = [[r.choice(words) for _ in range(r.randrange(1, 12))] for _ in range(12)]
    rows = []
    for i in range(90):
        t = list(base[i % 12])
        if i >= 12 and len(t) > 1:
            t[r.randrange(len(t))] = r.choice(words)
        rows.append((i, t))
    b = spark.createDataFrame(rows, "block_id long, tokens array<string>")
    few = b.where("block_id < 20")
    cand = clones.few_candidates(clones.weights(few), b, 0.8)
    got = {(x["a"], x["b"]) for x in clones.cosines(cand, clones.weights(few), clones.weights(b)).where("round(cos, 6) >= 0.8").collect()}
    every = few.select(F.col("block_id").alias("a")).crossJoin(b.select(F.col("block_id").alias("b")))
    want = {(x["a"], x["b"]) for x in clones.cosines(every, clones.weights(few), clones.weights(b)).where("round(cos, 6) >= 0.8").collect()}
    assert got == want and len(want) > 20
    assert got == {(x["a"], x["b"]) for x in search.near(few, b, search.Settings(near="exact")).collect()}


def test_bags_of_other_blocks_are_not_built(spark, monkeypatch):
    b = spark.createDataFrame([(i, [f"x{i}", f"y{i}"]) for i in range(50)], "block_id long, tokens array<string>")
    built, weights = [], clones.weights
    monkeypatch.setattr(clones, "weights", lambda blocks, *a: built.append(blocks.count()) or weights(blocks, *a))
    assert search.near(b.where("block_id < 3"), b, search.Settings(near="exact")).count() == 3
    assert max(built) == 3
