"""Band, overlap, as-of, salted and checked-broadcast joins against loops over small tables."""

import itertools

from clonegraph.operators import joins


def rows(df):
    return sorted(map(tuple, df.collect()), key=str)


def test_within(spark):
    a, b = [(0.0,), (1.0,), (2.5,), (-0.4,), (1.0,)], [(0.9,), (2.0,), (-1.4,), (7.0,)]
    got = joins.within(spark.createDataFrame(a, "x double"), spark.createDataFrame(b, "y double"), "x", "y", 1.0)
    assert rows(got) == sorted(((x, y) for (x,), (y,) in itertools.product(a, b) if abs(x - y) <= 1.0), key=str)


def test_overlapping_pairs_come_once(spark):
    a, b = [(1, 0, 25), (2, 9, 9), (3, 40, 41), (4, -5, -1)], [(7, 20, 60), (8, -30, 0), (9, 9, 12)]
    mk = lambda r: spark.createDataFrame(r, "id long, lo long, hi long")
    got = joins.overlapping(mk(a), mk(b), "id", "lo", "hi", 10)
    assert rows(got) == sorted(((x[0], y[0]) for x, y in itertools.product(a, b) if x[1] <= y[2] and y[1] <= x[2]), key=str)


def test_as_of_is_strictly_before(spark):
    left = spark.createDataFrame([(1, 5), (1, 3), (2, 4), (3, 1)], "k long, t long")
    right = spark.createDataFrame([(1, 3), (1, 4), (2, 4), (2, 1)], "k long, t long")
    assert rows(joins.as_of(left, right, "k", "t")) == sorted([(1, 5, 4), (1, 3, None), (2, 4, 1), (3, 1, None)], key=str)


def test_salted_and_small_side_equal_the_plain_join(spark):
    big = spark.createDataFrame([(i % 3, i) for i in range(40)] + [(0, 1), (0, 1), (None, 2)], "k long, v long")
    small = spark.createDataFrame([(0, "a"), (1, "b"), (1, "c"), (9, "d")], "k long, w string")
    plain = rows(big.join(small, "k").select("k", "v", "w"))
    assert rows(joins.salted(big, small, ["k"], 4).select("k", "v", "w")) == plain
    for limit in (2, 100):
        assert rows(joins.small_side(big, small, ["k"], limit).select("k", "v", "w")) == plain
