"""Worked graphs, invariants and measures of the core engine."""

import math

import pytest
from pyspark.sql import functions as F

from clonegraph.functions import hyperplanes, schedule
from clonegraph.functions import text as T
from clonegraph.operators import forest, graphs, metrics, ranking, stats, subgraph
from clonegraph.operators.baselines import CANONICAL
from clonegraph.sources import listing


def graph(spark, pairs, te, se):
    p = spark.createDataFrame([(1, t, 2, s) for t, s in pairs], "ft long, bt long, fs long, bs long")
    mk = lambda fn, e: spark.createDataFrame([(fn, a, b) for a, b in e], "fn_id long, src long, dst long")
    return p, mk(1, te), mk(2, se)


def pieces(df):
    out = {}
    for r in df.collect():
        out.setdefault(tuple(r["sg"]), set()).add((r["bt"], r["bs"]))
    return sorted(map(sorted, out.values()))


CHAIN = [(11, 12), (12, 13)]


def test_chain_is_one_piece_and_covers_all(spark):
    p, te, se = graph(spark, [(11, 21), (12, 22), (13, 23)], CHAIN, [(21, 22), (22, 23)])
    links = subgraph.pair_links(p, te, se)
    assert pieces(subgraph.merge(p, links)) == [[(11, 21), (12, 22), (13, 23)]]
    fn = spark.createDataFrame([(1, 3, 2)], "fn_id long, n_blocks long, n_edges long")
    assert ranking.coverage(p, links, fn).first()["sim"] == 1.0
    large = subgraph.merge_large(p, links).select("ft", "fs", "bt", "bs", F.struct("top_bt", "top_bs").alias("sg"))
    assert pieces(large) == pieces(subgraph.merge(p, links))


def test_reversed_edge_counts_only_for_any(spark):
    p, te, se = graph(spark, [(11, 21), (12, 22)], [(11, 12)], [(22, 21)])
    assert subgraph.pair_links(p, te, se).count() == 0
    assert subgraph.pair_links(p, te, se, "any").count() == 1


def test_pairwise_fold_depends_on_order():
    et, es = {(1, 2), (2, 3)}, {(4, 5), (5, 6)}
    a, b, c = {(1, 4)}, {(2, 5)}, {(3, 6)}
    assert len(subgraph.pairwise_fold([[a], [b], [c]], et, es)) == 1
    assert len(subgraph.pairwise_fold([[a, c], [b]], et, es)) == 2
    assert len(subgraph.pairwise_fold([[b], [a]], et, es)) == 2


def test_two_pieces_without_the_middle_edge(spark):
    p, te, se = graph(spark, [(11, 21), (12, 22), (13, 23), (14, 24)], [(11, 12), (12, 13), (13, 14)], [(21, 22), (23, 24)])
    links = subgraph.pair_links(p, te, se)
    assert len(pieces(subgraph.merge(p, links))) == 2
    fn = spark.createDataFrame([(1, 4, 3)], "fn_id long, n_blocks long, n_edges long")
    assert ranking.coverage(p, links, fn).first()["sim"] == round(6 / 7, 6)


def test_self_loop_and_no_pairs(spark):
    p, te, se = graph(spark, [(11, 21)], [(11, 11)], [(21, 21)])
    links = subgraph.pair_links(p, te, se)
    fn = spark.createDataFrame([(1, 1, 1)], "fn_id long, n_blocks long, n_edges long")
    assert ranking.coverage(p, links, fn).first()["sim"] == 1.0
    assert subgraph.merge(p.limit(0), links.limit(0)).count() == 0


def test_schedule():
    assert [x.k for x in schedule.build(500)] == [8, 16, 32, 64, 128]
    levels = schedule.build(24772)
    assert all(a.k < b.k and a.r > b.r for a, b in zip(levels, levels[1:]))
    p, _ = schedule.theory(24772)
    for r in (0.1, 0.5, 1.0):
        k = math.log(p) / math.log(1 - r / math.pi)
        assert schedule.radius(k / 2, p) == pytest.approx(schedule.next_radius(r, 2.0), abs=1e-9)
        assert schedule.next_radius(r) > r


def points(spark, sigs):
    return spark.createDataFrame([(0, i, s) for i, s in enumerate(sigs)], "tree int, id long, sig string")


LEVELS = [schedule.Level(1, 2, 1.0), schedule.Level(0, 4, 0.5)]


def test_split_rule_and_incremental(spark):
    pts = points(spark, ["0000", "0001", "0010", "0100", "1100"])
    nodes, post = forest.build(pts, LEVELS, 2)
    got = {(r["level"], r["prefix"], r["cnt"], r["leaf"]) for r in nodes.collect()}
    assert (1, "00", 3, False) in got and (1, "01", 1, True) in got and (1, "11", 1, True) in got
    assert {(r["id"], r["level"]) for r in post.collect()} == {(0, 0), (1, 0), (2, 0), (3, 1), (4, 1)}
    first = pts.where("id < 2")
    c = forest.counts(first, LEVELS)
    _, after = forest.insert(c, forest.leaves(first, c, LEVELS, 2), first, pts.where("id >= 2"), LEVELS, 2)
    assert sorted(map(tuple, after.select("id", "level", "prefix").collect())) == sorted(map(tuple, post.select("id", "level", "prefix").collect()))


def test_missing_prefix(spark):
    pts = points(spark, ["0000", "0001", "0010"])
    nodes, _ = forest.build(pts, LEVELS, 2)
    q = spark.createDataFrame([(0, 9, "0011")], "tree int, id long, sig string")
    assert forest.locate(q, nodes, LEVELS).count() == 0
    assert forest.locate(q, nodes, LEVELS, "ascend").first()["prefix"] == "00"


def test_signature_of_scaled_bag_is_the_same(spark):
    df = spark.createDataFrame([(["a", "b", "b"],), (["a", "b", "b"] * 3,), ([],)], "f array<string>")
    s = [r[0] for r in df.select(hyperplanes.signature(F.col("f"), 64)).collect()]
    assert s[0] == s[1] and s[2] == "1" * 64


def test_levels_nest(spark):
    df = spark.createDataFrame([("Abc 12 xy9 Hello.",), ("abd 13 xz9 Holly",)], "raw string")
    for fine, coarse in zip(T.LEVELS, T.LEVELS[1:]):
        rows = df.select(F.array_join(T.normalize(T.tokenize(F.col("raw")), fine), " ").alias("f"), F.array_join(T.normalize(T.tokenize(F.col("raw")), coarse), " ").alias("c")).collect()
        assert rows[0]["f"] != rows[1]["f"] or rows[0]["c"] == rows[1]["c"]


def test_ranking_fixture(spark):
    rows = [("l", 1, 1, 0.9, 1), ("l", 1, 2, 0.8, 0), ("l", 1, 3, 0.7, 1), ("l", 1, 4, 0.7, 0), ("l", 1, 5, 0.1, 0), ("l", 1, 6, 0.0, 1)]
    a = spark.createDataFrame(rows, "lib string, ft long, fs long, score double, rel long")
    u = spark.createDataFrame([("l", 10)], "lib string, total long")
    assert metrics.auroc(metrics.curve(a, u)).first()["auroc"] == 0.690476
    assert metrics.map_at(a).first()["map10"] == 0.555556
    one, two = metrics.prf(a, 0.7).first(), metrics.prf(a, 0.7, 2).first()
    assert (one["precision"], one["f"], two["f"]) == (0.5, 0.571429, 0.625)


def test_tails():
    assert stats.t_tail(2.228139, 10) == pytest.approx(0.05, abs=1e-5)
    assert stats.f_tail(4.102821, 2, 10) == pytest.approx(0.05, abs=1e-5)
    assert stats.f_tail(0, 2, 10) == pytest.approx(1)


def test_shapes():
    assert len(set(CANONICAL)) == 16


def test_listing(spark):
    text = "f:\ncmp eax, 0x10\njz .end\n.loop:\nadd ebx, [rsi+rcx*4]\njmp .loop\n.end:\nret\n"
    blocks = listing.parse(text)
    assert [b[1] for b in blocks] == [1, 2, 3]
    assert listing.edges(blocks) == [("f", 1, 2), ("f", 1, 3), ("f", 2, 2)]
    assert listing.normalize_operand("eax", "specific") == "REG32" and listing.normalize_operand("eax", "type") == "REG"
    spark.dataSource.register(listing.ListingSource)
    assert spark.read.format("assembly_listing").option("text", text).load().count() == 3


def test_null_and_empty_texts(spark):
    df = spark.createDataFrame([(1, None), (2, ""), (3, "One. Two.\nOne")], "doc_id long, text string")
    b = graphs.from_documents(df)
    assert b.count() == 3 and graphs.text_edges(b).where("kind = 'loop'").count() == 1


def test_streamed_forest_equals_bulk(spark, tmp_path):
    from clonegraph.streaming.incremental import ForestSink, maintain

    pts = points(spark, ["0000", "0001", "0010", "0100", "1100", "0011"])
    for i in range(3):
        pts.where(f"id % 3 = {i}").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(pts.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    sink = ForestSink(spark, str(tmp_path / "index"), LEVELS, 2)
    maintain(stream, sink, str(tmp_path / "cp")).awaitTermination()
    bulk = forest.build(pts, LEVELS, 2)[1]
    key = ["tree", "level", "prefix", "id"]
    assert sorted(map(tuple, sink.postings.select(*key).collect())) == sorted(map(tuple, bulk.select(*key).collect()))


def test_entry_runs(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() > 0
    assert set(e.oracle_sql()) <= set(e.queries())
