"""Streams over events and blocks; a batch id is an index version, so a replayed batch changes nothing."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from ..functions.schedule import Level
from ..operators import forest
from ..plans import storage
from ..sources.tables import SCHEMAS


def events(spark: SparkSession, folder: str, files: int = 1) -> DataFrame:
    """A file stream of events with an event-time column that can carry a watermark."""
    raw = spark.readStream.schema(SCHEMAS["events"]).option("maxFilesPerTrigger", files).parquet(folder)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def daily_counts(stream: DataFrame, late: str = "1 day") -> DataFrame:
    return stream.withWatermark("ts", late).groupBy(F.window("ts", "1 day"), "event_type").agg(F.count("*").alias("n"))


def once(stream: DataFrame, key: str = "event_id", late: str = "1 day") -> DataFrame:
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark([key])


def enriched(stream: DataFrame, table: DataFrame, key: str) -> DataFrame:
    """Stream-static join: each micro-batch meets the table as it then is."""
    return stream.join(table, key, "left")


def followed(first: DataFrame, second: DataFrame, key: str, within: str = "1 hour", late: str = "1 day") -> DataFrame:
    """Stream-stream join: rows of ``second`` (ts2) with the rows of ``first`` (ts) of the same key at most ``within`` before; both carry
    watermarks, so state that can match nothing more is dropped."""
    a, b = first.withWatermark("ts", late), second.withWatermark("ts2", late)
    return a.join(b, (a[key] == b[f"{key}2"]) & (b["ts2"] >= a["ts"]) & (b["ts2"] <= a["ts"] + F.expr(f"INTERVAL {within}")))


def bucket_counters(points: DataFrame, cap: int) -> DataFrame:
    """Stateful counters of forest buckets (tree, level, prefix): each batch gives the buckets it touched, their counts and whether
    they are over ``cap`` now."""
    import pandas as pd

    def count(key, frames, state):
        n = state.get[0] if state.exists else 0
        n += sum(len(f) for f in frames)
        state.update((n,))
        yield pd.DataFrame({"tree": [key[0]], "level": [key[1]], "prefix": [key[2]], "cnt": [n], "full": [n > cap]})

    return points.groupBy(*forest.KEY).applyInPandasWithState(count, "tree int, level int, prefix string, cnt long, full boolean", "n long", "update", "NoTimeout")


def load_rate(spark: SparkSession, rows_per_second: int) -> DataFrame:
    """Synthetic points at a given rate, for load tests of a sink."""
    raw = spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load()
    return raw.select(F.lit(0).alias("tree"), F.col("value").alias("id"), F.lpad(F.conv(F.pmod(F.xxhash64("value"), F.lit(1 << 32)).cast("string"), 10, 2), 32, "0").alias("sig"))


class ForestSink:
    """Keeps the forest under a folder as a log: each batch adds its counts, its points and the postings that it placed or moved.

    A point's posting is the one of its latest version. A version counts once its mark is written, so a batch that was cut
    off is written again, and a sink that starts anew goes on from the marks in the folder.
    """

    COUNTS, POINTS, POSTINGS = "tree int, level int, prefix string, cnt long", "tree int, id long, sig string", "tree int, level int, prefix string, id long, version long"

    def __init__(self, spark: SparkSession, folder: str, levels: list[Level], cap: int):
        self.spark, self.folder, self.levels, self.cap = spark, folder, levels, cap
        fs, at = storage.folder(spark, folder)
        names = [x.getPath().getName() for x in fs.listStatus(at)] if fs.exists(at) else []
        self.versions = sorted(int(n[1:]) for n in names if n[:1] == "v" and n[1:].isdigit() and fs.exists(storage.folder(spark, f"{folder}/{n}/_MARK")[1]))

    @property
    def version(self) -> int:
        return self.versions[-1] if self.versions else -1

    def _read(self, name: str, schema: str) -> DataFrame:
        paths = [f"{self.folder}/v{v}/{name}" for v in self.versions]
        return self.spark.read.schema(schema).parquet(*paths) if paths else self.spark.createDataFrame([], schema)

    @property
    def counts(self) -> DataFrame:
        return self._read("counts", self.COUNTS).groupBy(*forest.KEY).agg(F.sum("cnt").alias("cnt"))

    @property
    def postings(self) -> DataFrame:
        latest = self._read("postings", self.POSTINGS).groupBy("tree", "id").agg(F.max_by(F.struct("level", "prefix"), "version").alias("p"))
        return latest.select("tree", "p.level", "p.prefix", "id")

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        if batch_id <= self.version:
            return
        points = self._read("points", self.POINTS)
        fresh = storage.materialize(batch.select("tree", "id", "sig").dropDuplicates(["tree", "id"]).join(points.select("tree", "id"), ["tree", "id"], "left_anti"))
        added = storage.materialize(forest.counts(fresh, self.levels))
        old = self._read("counts", self.COUNTS)
        touched = old.join(added.select(*forest.KEY), forest.KEY, "left_semi").unionByName(added).groupBy(*forest.KEY).agg(F.sum("cnt").alias("cnt"))
        split = touched.where((F.col("cnt") > self.cap) & (F.col("level") > 0)).select(*forest.KEY)
        moved = self.postings.join(split, forest.KEY, "left_semi").select("tree", "id").join(points, ["tree", "id"])
        placing = storage.materialize(moved.unionByName(fresh))
        needed = forest.prefixes(placing, self.levels).select(*forest.KEY).distinct()
        counts = old.unionByName(added).join(needed, forest.KEY, "left_semi").groupBy(*forest.KEY).agg(F.sum("cnt").alias("cnt"))
        placed = forest.leaves(placing, counts, self.levels, self.cap).withColumn("version", F.lit(batch_id).cast("long"))
        for name, df in (("counts", added), ("points", fresh), ("postings", placed)):
            df.write.mode("overwrite").parquet(f"{self.folder}/v{batch_id}/{name}")
        fs, mark = storage.folder(self.spark, f"{self.folder}/v{batch_id}/_MARK")
        fs.create(mark, True).close()
        self.versions.append(batch_id)
        storage.discard(fresh, added, placing)


def maintain(points: DataFrame, sink: ForestSink, checkpoint: str) -> StreamingQuery:
    return points.writeStream.foreachBatch(sink).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
