"""Foreign formats, sinks, SQL functions, and streams."""

import math

import pytest
from pyspark.sql import functions as F

from clonegraph.functions import hyperplanes, schedule, sql
from clonegraph.operators import forest
from clonegraph.sources import formats
from clonegraph.streaming import incremental

LEVELS = [schedule.Level(1, 2, 1.0), schedule.Level(0, 4, 0.5)]


@pytest.mark.parametrize("form", ["parquet", "orc", "json", "csv"])
def test_formats_round_trip(spark, tmp_path, form):
    schema = "doc_id long, text string, score double"
    rows = [(1, 'a "quoted", word\nand a line', 0.5), (2, "", None), (3, None, 1.5), (None, "é😀", 2.0)]
    path = str(tmp_path / form)
    formats.write_as(spark.createDataFrame(rows, schema), path, form)
    assert sorted(map(repr, map(tuple, formats.read_as(spark, path, form, schema).collect()))) == sorted(map(repr, rows))


def test_text_files_and_bad_rows(spark, tmp_path):
    (tmp_path / "t").mkdir()
    (tmp_path / "t" / "a.txt").write_text("one\ntwo")
    got = formats.read_as(spark, str(tmp_path / "t"), "text").first()
    assert got["text"] == "one\ntwo" and got["path"].endswith("/t/a.txt")
    (tmp_path / "bad.json").write_text('{"doc_id": "x"}\n')
    with pytest.raises(Exception):
        formats.read_as(spark, str(tmp_path / "bad.json"), "json", "doc_id long").collect()


def test_bucketed_tables_join_without_a_shuffle(spark, monkeypatch, tmp_path):
    for name in ("cg_left", "cg_right"):
        spark.sql(f"DROP TABLE IF EXISTS {name}")
        formats.save_bucketed(spark.range(200).withColumn("x", F.col("id") * 2), name, ["id"], 4)
    try:
        both = spark.table("cg_left").hint("merge").join(spark.table("cg_right"), "id")
        assert both.count() == 200 and "Exchange" not in both._jdf.queryExecution().executedPlan().toString().split("Final Plan")[0].replace("BroadcastExchange", "Exchange")
    finally:
        for name in ("cg_left", "cg_right"):
            spark.sql(f"DROP TABLE IF EXISTS {name}")


def test_sql_functions(spark):
    assert sql.register(spark) == ["cosine_sim", "coverage_sim", "ball_radius", "hyperplane_bits"]
    r = spark.sql("SELECT cosine_sim(array(1D, 0D), array(1D, 1D)) AS c, coverage_sim(3, 2, 10) AS s, ball_radius(8, 500) AS r, hyperplane_bits(array('a', 'b'), 16) AS h, cosine_sim(array(0D), array(1D)) AS z").first()
    assert r["c"] == pytest.approx(math.sqrt(0.5)) and r["s"] == 0.5 and r["z"] is None
    assert r["r"] == pytest.approx(schedule.radius(8, schedule.theory(500)[0]))
    assert r["h"] == spark.createDataFrame([(["a", "b"],)], "f array<string>").select(hyperplanes.signature(F.col("f"), 16)).first()[0]


def points(spark, sigs):
    return spark.createDataFrame([(0, i, s) for i, s in enumerate(sigs)], "tree int, id long, sig string")


SIGS = ["0000", "0001", "0010", "0100", "1100", "0011", "0111", "0110", "1111"]


def test_sink_goes_on_after_a_restart(spark, tmp_path):
    folder, cp, index = str(tmp_path / "in"), str(tmp_path / "cp"), str(tmp_path / "index")
    pts = points(spark, SIGS)
    key = ["tree", "level", "prefix", "id"]
    for i in range(3):  # a new sink each time, over one checkpoint and folder
        pts.where(f"id % 3 = {i}").coalesce(1).write.mode("append").parquet(folder)
        sink = incremental.ForestSink(spark, index, LEVELS, 2)
        assert sink.version == i - 1
        incremental.maintain(spark.readStream.schema(pts.schema).parquet(folder), sink, cp).awaitTermination()
        have = pts.where(f"id % 3 <= {i}")
        assert sorted(map(tuple, sink.postings.select(*key).collect())) == sorted(map(tuple, forest.build(have, LEVELS, 2)[1].select(*key).collect()))
    again = incremental.ForestSink(spark, index, LEVELS, 2)
    assert again.version == 2 and again.counts.agg(F.sum("cnt")).first()[0] == 2 * len(SIGS)
    again(pts, 2)  # a batch that is known already changes nothing
    again(pts, 3)  # nor do points that are known
    assert sorted(map(tuple, again.postings.select(*key).collect())) == sorted(map(tuple, forest.build(pts, LEVELS, 2)[1].select(*key).collect()))


def test_a_batch_cut_off_is_written_again(spark, tmp_path):
    index = str(tmp_path / "index")
    pts = points(spark, SIGS)
    pts.where("id = 0").write.parquet(f"{index}/v0/points")  # no mark: not a version
    sink = incremental.ForestSink(spark, index, LEVELS, 2)
    assert sink.version == -1
    sink(pts, 0)
    assert incremental.ForestSink(spark, index, LEVELS, 2).postings.count() == len(SIGS)


def events(spark, tmp_path, batches):
    schema = "event_id long, ts timestamp, user_id long, event_type string"
    for i, rows in enumerate(batches):
        spark.createDataFrame(rows, "event_id long, ts string, user_id long, event_type string").withColumn("ts", F.to_timestamp("ts")).coalesce(1).write.parquet(str(tmp_path / "ev" / f"b={i}"))
    import glob
    import os
    import shutil
    flat = tmp_path / "flat"
    flat.mkdir()
    for i in range(len(batches)):
        for f in glob.glob(str(tmp_path / "ev" / f"b={i}" / "*.parquet")):
            shutil.copy(f, flat / f"{i}-{os.path.basename(f)}")
            os.utime(flat / f"{i}-{os.path.basename(f)}", (1_700_000_000 + i, 1_700_000_000 + i))
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(str(flat))


def drained(stream, mode, tmp_path, name):
    stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / f"cp-{name}")).trigger(availableNow=True).start().awaitTermination()


DAYS = [[(1, "2024-01-01 10:00:00", 1, "a"), (2, "2024-01-01 11:00:00", 1, "b")], [(3, "2024-01-05 10:00:00", 2, "a")], [(6, "2024-01-05 12:00:00", 2, "b")], [(4, "2024-01-01 12:00:00", 3, "a"), (5, "2024-01-05 11:00:00", 3, "a")]]


@pytest.mark.parametrize("mode", ["append", "update", "complete"])
def test_late_rows_and_output_modes(spark, tmp_path, mode):
    drained(incremental.daily_counts(events(spark, tmp_path, DAYS)), mode, tmp_path, f"daily_{mode}")
    got = [(r["window"]["start"].day, r["event_type"], r["n"]) for r in spark.table(f"daily_{mode}").collect()]
    first = {x for x in got if x[0] == 1}
    if mode == "complete":  # keeps all state, so nothing is late
        assert set(got) == {(1, "a", 2), (1, "b", 1), (5, "a", 2), (5, "b", 1)}
    else:  # the fourth event came a watermark too late
        assert first == {(1, "a", 1), (1, "b", 1)}
        assert ((5, "a", 2) in got) == (mode == "update")


def test_repeated_events_count_once(spark, tmp_path):
    rows = [[(1, "2024-01-01 10:00:00", 1, "a")], [(1, "2024-01-01 10:05:00", 1, "a"), (2, "2024-01-01 10:06:00", 1, "a")]]
    drained(incremental.once(events(spark, tmp_path, rows)), "append", tmp_path, "once_events")
    assert sorted(r["event_id"] for r in spark.table("once_events").collect()) == [1, 2]


def test_stream_joins(spark, tmp_path):
    ev = events(spark, tmp_path, DAYS)
    users = spark.createDataFrame([(1, "one")], "user_id long, name string")
    drained(incremental.enriched(ev, users, "user_id"), "append", tmp_path, "enriched_events")
    assert sorted((r["event_id"], r["name"]) for r in spark.table("enriched_events").collect()) == [(1, "one"), (2, "one"), (3, None), (4, None), (5, None), (6, None)]
    other = spark.readStream.schema(ev.schema).parquet(str(tmp_path / "flat")).select(F.col("user_id").alias("user_id2"), F.col("ts").alias("ts2"), F.col("event_type").alias("next"))
    drained(incremental.followed(ev.where("event_type = 'a'"), other.where("next = 'b'"), "user_id", "2 hours"), "append", tmp_path, "followed_events")
    assert sorted((r["event_id"], r["next"]) for r in spark.table("followed_events").collect()) == [(1, "b"), (3, "b")]


def test_stateful_bucket_counters(spark, tmp_path):
    pts = forest.prefixes(points(spark, SIGS), LEVELS[:1]).select("tree", "level", "prefix")
    for i in range(2):
        pts.coalesce(1).write.mode("append").parquet(str(tmp_path / "p"))
    stream = spark.readStream.schema(pts.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "p"))
    drained(incremental.bucket_counters(stream, 4), "update", tmp_path, "bucket_counts")
    last = {}
    for r in spark.table("bucket_counts").collect():
        last[r["prefix"]] = max(last.get(r["prefix"], (0, False)), (r["cnt"], r["full"]))
    assert last == {p: (2 * n, 2 * n > 4) for p, n in {"00": 4, "01": 3, "11": 2}.items()}


def test_rate_stream_feeds_points(spark):
    stream = incremental.load_rate(spark, 5)
    assert stream.isStreaming and [f.name for f in stream.schema] == ["tree", "id", "sig"]
