"""Tables between plans: written to the folder all executors share, read back with their schema."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """``spark.checkpoint.dir`` of the session. Only on one machine, as in tests, may it be unset; then a temporary folder is set."""
    sc = spark.sparkContext
    base = spark.conf.get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if not base:
        if not sc.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir is not set: the cluster needs a folder that all executors share")
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="clonegraph-"))
        base = sc.getCheckpointDir()
    return base.rstrip("/")


_written: dict[str, list[str]] = {}


def materialize(df: DataFrame) -> DataFrame:
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/clonegraph-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    _written.setdefault(spark.sparkContext.applicationId, []).append(path)
    back = spark.read.schema(df.schema).parquet(path)
    back._scratch = path
    return back


def folder(spark: SparkSession, path: str):
    """The file system of a path, and the path, as Hadoop sees them."""
    at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), at


def discard(*tables: DataFrame) -> None:
    """Deletes what ``materialize`` wrote, once nothing reads it any more."""
    for df in tables:
        fs, at = folder(df.sparkSession, df._scratch)
        fs.delete(at, True)


def clear(spark: SparkSession) -> None:
    """Deletes all scratch tables of this application; results that were not yet read need them."""
    for path in _written.pop(spark.sparkContext.applicationId, []):
        fs, at = folder(spark, path)
        fs.delete(at, True)


def save_index(nodes: DataFrame, postings: DataFrame, path: str) -> None:
    """The forest as Parquet by tree and level, sorted by prefix so that row groups can be skipped."""
    for name, df in (("nodes", nodes), ("postings", postings)):
        df.repartition("tree", "level").sortWithinPartitions("prefix").write.partitionBy("tree", "level").mode("overwrite").parquet(f"{path}/{name}")


def load_index(spark: SparkSession, path: str) -> tuple[DataFrame, DataFrame]:
    nodes = spark.read.schema("prefix string, cnt bigint, leaf boolean, tree int, level int").parquet(f"{path}/nodes")
    postings = spark.read.schema("prefix string, id bigint, tree int, level int").parquet(f"{path}/postings")
    return nodes, postings
