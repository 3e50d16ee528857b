"""The search operator, near blocks by the exact route and by the forest, and the isomorphism search, against brute force."""

import math
import random
from collections import Counter
from itertools import combinations, permutations

from pyspark.sql import functions as F

from clonegraph.functions import schedule
from clonegraph.operators import baselines, clones, forest, graphs, isomorphism, search, subgraph
from clonegraph.plans.storage import clear, materialize, shared_dir

WORDS = [f"w{i}" for i in range(40)]


def sentences(seed, n):
    r = random.Random(seed)
    return [" ".join(r.choice(WORDS) for _ in range(r.randrange(6, 14))) for _ in range(n)]


def edit(r, s):
    w = s.split()
    w[r.randrange(len(w))] = "zz"
    return " ".join(w)


def corpus(spark):
    r, base = random.Random(7), sentences(1, 60)
    docs = [(i, ". ".join(r.sample(base, 6) + [edit(r, r.choice(base)) for _ in range(3)])) for i in range(30)]
    items = [(i, ". ".join([edit(r, x) for x in r.sample(base, 4)] + r.sample(base, 2))) for i in range(8)]
    t = graphs.from_benchmark(spark.createDataFrame([*items, (90, None), (91, "")], "item_id long, text string"))
    return t, graphs.from_documents(spark.createDataFrame([*docs, (95, None)], "doc_id long, text string"))


def bag(text):
    k = text.split()
    return Counter([f"m:{x}" for x in k] + [f"o:{k[0]}|{x}" for x in k[1:]] + [f"g:{a} {b}" for a, b in zip(k, k[1:])])


def cos(x, y):
    return sum(v * y[f] for f, v in x.items()) / math.sqrt(sum(v * v for v in x.values()) * sum(v * v for v in y.values()))


def test_exact_route_finds_all_near_blocks(spark):
    t, s = (clones.normal_form(b) for b in corpus(spark))
    reps, _ = clones.representatives(s)
    left, right = ([(r["block_id"], bag(r["norm"])) for r in x.select("block_id", "norm").collect()] for x in (t, reps))
    for tau in (0.6, 0.8):
        want = {(a, b) for a, x in left for b, y in right if round(cos(x, y), 6) >= tau}
        got = {(r["a"], r["b"]): r["cos"] for r in search.near(t, reps, search.Settings(tau=tau, near="exact")).collect()}
        assert set(got) == want and len(want) > 20
        assert any(0.8 <= c < 1 for c in got.values())


def test_forest_widens_until_enough(spark):
    levels = [schedule.Level(2, 1, 1.0), schedule.Level(1, 2, 0.7), schedule.Level(0, 4, 0.5)]
    pts = spark.createDataFrame([(0, i, s) for i, s in enumerate(["0000", "0001", "0010", "0100", "1100"])], "tree int, id long, sig string")
    q = spark.createDataFrame([(0, 70, "0000"), (0, 71, "0111"), (0, 72, "1000")], "tree int, id long, sig string")
    got = {}
    for r in forest.nearest(q, forest.counts(pts, levels), pts, levels, 2).collect():
        got.setdefault(r["q"], set()).add(r["id"])
    assert got == {70: {0, 1, 2}, 71: {0, 1, 2, 3}, 72: {4}}


def test_search_by_forest_is_within_the_exact_one(spark):
    t, s = corpus(spark)
    cols = ["ft", "bt", "fs", "bs"]
    all_of = {tuple(r) for r in search.pairs(t, s, search.Settings(tau=0.7, near="exact")).select(*cols).collect()}
    some = {tuple(r) for r in search.pairs(t, s, search.Settings(tau=0.7, trees=4)).select(*cols).collect()}
    equal = {tuple(r) for r in search.pairs(t, s, search.Settings(near="none")).select(*cols).collect()}
    assert equal < some <= all_of
    ranked = search.run(t, s, search.Settings(tau=0.7, near="exact", top=3)).collect()
    assert {r["ft"] for r in ranked} == set(range(8)) and all(r["rnk"] <= 3 and 0 < r["sim"] <= 1 for r in ranked)
    sub = search.run(t, s, search.Settings(near="none", min_pairs=2))
    assert all(r["n_nodes"] >= 1 for r in sub.collect())


def test_merge_of_linked_and_lone_pairs(spark, monkeypatch):
    r = random.Random(3)
    pairs = sorted({(r.randrange(3), 10 + r.randrange(8), r.randrange(3), 50 + r.randrange(8)) for _ in range(70)})
    p = spark.createDataFrame(pairs, "ft long, bt long, fs long, bs long")
    links = [(a[0], a[2], a[1], a[3], b[1], b[3]) for a, b in combinations(pairs, 2) if a[0] == b[0] and a[2] == b[2] and r.random() < 0.2]
    l = spark.createDataFrame(links, "ft long, fs long, bt long, bs long, ct long, cs long")
    top = {(a[0], a[2], a[1], a[3]): (a[1], a[3]) for a in pairs}
    for _ in pairs:
        for ft, fs, a, b, c, d in links:
            x, y = (ft, fs, a, b), (ft, fs, c, d)
            top[x] = top[y] = min(top[x], top[y])
    for limit in (20000, 3):  # the second sends groups to the cluster's contraction
        monkeypatch.setattr(subgraph, "GROUP_LIMIT", limit)
        assert {(x["ft"], x["fs"], x["bt"], x["bs"]): tuple(x["sg"]) for x in subgraph.merge(p, l).collect()} == top


def test_text_edges_by_definition(spark):
    text = "A. B. A.\n\nC\nB. B\n \nA"
    b = graphs.from_documents(spark.createDataFrame([(1, text), (2, "X")], "doc_id long, text string"))
    rows = sorted((r["fn_id"], r["block_id"], r["line"], r["form"]) for r in b.collect())
    want = {}
    for fn in (1, 2):
        mine = [x for x in rows if x[0] == fn]
        heads = [min(x[1] for x in mine if x[2] == l) for l in sorted({x[2] for x in mine})]
        found = [(x[1], y[1], "fall") for x, y in zip(mine, mine[1:])] + [(x, y, "header") for x, y in zip(heads, heads[1:])]
        found += [(x[1], min(y[1] for y in mine if y[3] == x[3]), "loop") for x in mine if min(y[1] for y in mine if y[3] == x[3]) < x[1]]
        for src, dst, kind in sorted(found, key=lambda e: e[2], reverse=True):
            want[fn, src, dst] = kind
    assert {(r["fn_id"], r["src"], r["dst"]): r["kind"] for r in graphs.text_edges(b).collect()} == want


def test_ids_never_repeat_silently(spark):
    import pytest

    with pytest.raises(Exception, match="million blocks"):
        spark.range(1).select(graphs.block_id(F.col("id"), F.lit(1_000_000))).collect()


def random_graph(r, fn, n, forms):
    nodes = [fn * 100 + i for i in range(n)]
    edges = {(r.choice(nodes), r.choice(nodes)) for _ in range(2 * n)}
    return [(fn, v, r.choice(forms)) for v in nodes], [(fn, *e) for e in edges]


def test_embeddings_of_any_small_graph(spark):
    r = random.Random(11)
    tb, te, sb, se = [], [], [], []
    for fn in range(3):
        b, e = random_graph(r, fn, 4 + fn, "abc")
        tb, te = tb + b, te + e
    for fn in range(10, 14):
        b, e = random_graph(r, fn, 6, "abc")
        sb, se = sb + b, se + e
    blocks, edges = "fn_id long, block_id long, form string", "fn_id long, src long, dst long"
    frames = [spark.createDataFrame(x, s) for x, s in ((tb, blocks), (te, edges), (sb, blocks), (se, edges))]
    wanted = materialize(isomorphism.patterns(frames[0], frames[1]))
    form, links = {v: f for _, v, f in tb + sb}, {(u, v) for _, u, v in te + se}
    want = set()
    for p in wanted.collect():
        inner = [(i, j) for i, u in enumerate(p["vs"]) for j, v in enumerate(p["vs"]) if u != v and (u, v) in links]
        for fs in range(10, 14):
            mine = [v for f, v, _ in sb if f == fs]
            for ws in permutations(mine, len(p["vs"])):
                if all(form[v] == form[w] for v, w in zip(p["vs"], ws)) and all((ws[i], ws[j]) in links for i, j in inner):
                    want.add((p["ft"], p["pid"], fs, tuple(ws)))
    got = {(x["ft"], x["pid"], x["fs"], tuple(x["ws"])) for x in isomorphism.embeddings(wanted, *frames).collect()}
    assert got == want and any(len(w[3]) >= 3 for w in want)
    reduced = {(x["ft"], x["fs"]): (x["largest"], x["n_subgraphs"]) for x in isomorphism.reduced_search(*frames).collect()}
    assert reduced == {k: (max(len(w[3]) for w in want if (w[0], w[2]) == k), len({w[1] for w in want if (w[0], w[2]) == k})) for k in {(w[0], w[2]) for w in want}}


def test_graphlets_of_four_and_five(spark):
    r = random.Random(5)
    b, e = random_graph(r, 1, 9, "a")
    g = baselines.Graphs(spark.createDataFrame([(1, v, 0, ["x"]) for _, v, _ in b], "fn_id long, block_id long, pos int, tokens array<string>"), spark.createDataFrame(e, "fn_id long, src long, dst long"))
    links = {(u, v) for _, u, v in e if u != v}
    for k in (3, 4, 5):
        want = Counter()
        for some in combinations(sorted(v for _, v, _ in b), k):
            if some in isomorphism.connected_subsets(list(some), links):
                code = sum(1 << (i * k + j) for i in range(k) for j in range(k) if i != j and (some[i], some[j]) in links)
                want[f"t{k}:{baselines.canonical_of(code, k)}"] += 1
        assert {x["feature"]: x["w"] for x in baselines.graphlet_of(g, k).collect()} == dict(want)
    three = sorted(x["w"] for x in baselines.graphlet(g).collect())
    assert three == sorted(x["w"] for x in baselines.graphlet_of(g, 3).collect())


def test_scratch_tables_go(spark):
    import os

    t = materialize(spark.range(3))
    assert os.path.isdir(t._scratch.removeprefix("file:"))
    clear(spark)
    assert not os.path.isdir(t._scratch.removeprefix("file:")) and shared_dir(spark)


def test_plans(spark, sf):
    """What the flagship's parts rely on: partial aggregation, pruned columns, pushed filters, one shuffle for all edges."""
    import contextlib
    import io

    from clonegraph.sources.tables import read

    def plan(df):
        out = io.StringIO()
        with contextlib.redirect_stdout(out):
            df.explain("formatted")
        return out.getvalue()

    docs = read(spark, sf, "documents")
    p = plan(docs.where("doc_id > 5").groupBy("lang").agg(F.count("*")))
    assert "PushedFilters: [IsNotNull(doc_id), GreaterThan(doc_id,5)]" in p and "partial_count" in p and "ReadSchema: struct<doc_id:bigint,lang:string>" in p
    edges = plan(graphs.text_edges(graphs.from_documents(docs)))
    assert edges.count("hashpartitioning") == 1
    pts = spark.createDataFrame([], "tree int, id long, sig string")
    assert "partial_count" in plan(forest.counts(pts, [schedule.Level(0, 4, 0.5)]))
