"""Near copies: classes of equal token sets are compared once, and pairs and counts are those of all documents."""

import random

from clonegraph.operators import truth


def test_copies_are_one_class_and_no_link_is_lost(spark):
    r = random.Random(5)
    words = [f"w{i}" for i in range(60)]
    base = [r.sample(words, r.randrange(1, 25)) for _ in range(12)]
    texts = [" ".join(b) for b in base] + [" ".join(reversed(base[0]))] * 30 + [None, "", "  "]
    for b in base:
        for _ in range(4):
            texts.append(" ".join(r.sample(words, r.randrange(0, 6)) + b[r.randrange(0, 4) :]))
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    sets = {i: frozenset((t or "").split()) for i, t in enumerate(texts)}
    want = {}
    for i, x in sets.items():
        for j, y in sets.items():
            if i != j and x and y and round(len(x & y) / len(x | y), 6) >= 0.4:
                want[i, j] = round(len(x & y) / len(x | y), 6)
    got = {(x["ft"], x["fs"]): x["sim"] for x in truth.build(docs).collect()}
    assert got == want
    counts = {}
    for i, _ in want:
        counts[i] = counts.get(i, 0) + 1
    assert {x["ft"]: x["c"] for x in truth.degrees(docs).collect()} == counts
    k = truth.classes(docs)
    distinct = list({s for s in sets.values() if s})
    alike = sum(round(len(x & y) / len(x | y), 6) >= 0.4 for i, x in enumerate(distinct) for y in distinct[i + 1 :])
    assert k.sizes.count() == len(distinct) and k.pairs.count() == alike < len(want) // 10
