"""Windows over a function's tokens: rows hold their own tokens only, and feature pairs are met without being counted."""

import random

from clonegraph.operators import baselines as BL


def graphs(spark, functions):
    rows = [(i, 1, t.split()) for i, t in enumerate(functions)]
    return BL.Graphs(spark.createDataFrame(rows, "fn_id long, pos long, tokens array<string>"), None)


def test_a_window_does_not_carry_its_function(spark):
    g = graphs(spark, [" ".join(f"t{i}" for i in range(23)), "a b", ""])
    r = BL.regions(g)
    assert {(x["fn_id"], x["region"]): x["tokens"] for x in r.collect()} == {**{(0, i): [f"t{j}" for j in range(5 * i, 5 * i + 10)] for i in range(3)}, (1, 0): ["a", "b"]}
    made = next(x for x in r._jdf.queryExecution().optimizedPlan().toString().split("\n") if "Generate posexplode" in x)
    assert "slice" in made


def test_feature_pairs_against_all_pairs(spark):
    from statistics import median

    r = random.Random(3)
    texts = [" ".join(r.choice("abcdefghijklmnop") for _ in range(r.randrange(1, 40))) for _ in range(14)]
    windows = {(f, o // 5): t[o : o + 10] for f, t in enumerate(x.split() for x in texts) for o in range(0, max(0, len(t) - 10) + 1, 5)}
    mid = {}
    for w in windows.values():
        for x in set(w):
            mid.setdefault(x, []).append(w.count(x))
    kept = {k: {x for x in w if w.count(x) >= median(mid[x])} for k, w in windows.items()}
    want = {}
    for f in range(14):
        mine = [k for k in kept if k[0] == f]
        for g in range(14):
            n = sum(any(len(kept[k] & kept[j]) >= 4 for j in kept if j[0] == g) for k in mine)
            if n:
                want[f, g] = round(n / len(mine), 6)
    g = graphs(spark, texts)
    assert {(x["ft"], x["fs"]): x["score"] for x in BL.feature_pairs(g, g).collect()} == want
