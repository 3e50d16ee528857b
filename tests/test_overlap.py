"""Sets that meet in cells: the same pairs and counts whatever the cells, and no row for what is not alike."""

import random

from clonegraph.operators import overlap, truth


def texts(r, n, near):
    words = [f"w{i}" for i in range(400)]
    out = [r.choices(words, [1 / (i + 1) for i in range(400)], k=r.choice((2, 8, 40, 150))) for _ in range(n)]
    out += [out[0] + [f"rare{i}", "x"] for i in range(near)]
    out += [r.sample(x, max(1, len(x) * 2 // 3)) for x in out[1:40]] + [[f"u{i}" for i in range(900)], [f"u{i}" for i in range(300, 1100)]]
    return [" ".join(x) for x in out] + [" ".join(out[3])] * 5 + [None, "", ". ."]


def test_cells_give_the_pairs_and_counts_of_all(spark, monkeypatch):
    all_texts = texts(random.Random(3), 120, 60)
    docs = spark.createDataFrame(list(enumerate(all_texts)), "doc_id long, text string")
    sets = {i: frozenset(t.replace(".", " ").split()) for i, t in enumerate(all_texts) if t}
    want = {(i, j): round(len(x & y) / len(x | y), 6) for i, x in sets.items() for j, y in sets.items() if i != j and x and y}
    want = {k: v for k, v in want.items() if v >= 0.4}
    counts = {}
    for i, _ in want:
        counts[i] = counts.get(i, 0) + 1
    many = []
    deal = overlap.plan
    monkeypatch.setattr(overlap, "plan", lambda *a: many.append(deal(*a)) or many[-1])
    for cell, share, codes in ((1 << 22, 8, 1 << 16), (300, 1, 50)):  # one cell; many cells and shares, most tokens without a code
        monkeypatch.setattr(overlap, "CELL", cell)
        monkeypatch.setattr(overlap, "SHARE", share)
        monkeypatch.setattr(overlap, "CODES", codes)
        assert {(x["ft"], x["fs"]): x["sim"] for x in truth.build(docs).collect()} == want
        assert {x["ft"]: x["c"] for x in truth.degrees(docs).collect()} == counts
    assert len(many[0]) == 1 and len(many[-1]) > 5 and max(x[5] for x in many[-1]) > 1 and max(x[6] for x in many[-1]) > 1


def test_counts_are_made_without_rows_for_pairs(spark):
    """Near copies: rows that the cells give grow with the documents, not with their pairs."""
    base = [f"w{i}" for i in range(50)]
    docs = spark.createDataFrame([(i, " ".join([*base, f"own{i}"])) for i in range(300)], "doc_id long, text string")
    _, sets = truth.token_sets(docs)
    assert sets.count() == 300 and overlap.alike(sets, 0.4, truth.SLACK).count() == 300 * 299 // 2
    found = overlap.degrees(sets, 0.4, truth.SLACK)
    assert {x["n"] for x in found.collect()} == {299} and {x["c"] for x in truth.degrees(docs).collect()} == {299}


def test_precision_counts_classes_and_no_pair_of_documents(spark, monkeypatch):
    """Shared blocks and true clones of all documents, against all pairs of them; some are copies, some share one block only."""
    from clonegraph.operators import clones, graphs
    from clonegraph.queries import measures

    r = random.Random(8)
    lines = [" ".join(r.choices("abcdefgh", k=r.randrange(2, 7))) for _ in range(25)]
    rows = ["\n".join(r.sample(lines, r.randrange(1, 5))) for _ in range(60)]
    rows += rows[:10] * 4 + ["\n".join(reversed(x.split("\n"))) for x in rows[:10]] + [f"only here{i}" for i in range(5)] + [None, "", "...\n,"]
    docs = spark.createDataFrame(list(enumerate(rows)), "doc_id long, text string")
    sets = {i: set((t or "").replace(".", " ").replace(",", " ").split()) for i, t in enumerate(rows)}
    blocks = {i: {" ".join(x.replace(".", " ").replace(",", " ").split()) for x in (t or "").split("\n") if x} for i, t in enumerate(rows)}
    want = {}
    for i in sets:
        met = [j for j in sets if j != i and blocks[i] & blocks[j]]
        if met:
            good = [j for j in met if sets[i] and sets[j] and round(len(sets[i] & sets[j]) / len(sets[i] | sets[j]), 6) >= 0.4]
            want[i] = (len(met), len(good))
    for cell, codes in ((1 << 22, 1 << 16), (60, 4)):  # few codes: the other hashes are kept, shared or not
        monkeypatch.setattr(overlap, "CELL", cell)
        monkeypatch.setattr(overlap, "CODES", codes)
        got = measures.hash_hits(clones.normal_form(graphs.from_documents(docs), "none"), truth.classes(docs))
        assert {x["ft"]: (x["n"], x["good"]) for x in got.collect()} == want
