"""What the operators share: shared scratch tables and Arrow batch helpers."""

from __future__ import annotations

import contextlib
import ctypes
import functools
import gc
import tempfile
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_type


def scratch_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share.

    It is read from the session (``spark.checkpoint.dir``); only where none is set and all runs on
    one machine, as in tests, a temporary folder is set as the checkpoint folder.
    """
    sc = spark.sparkContext
    base = spark.conf.get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if not base:
        if not sc.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir is not set: the cluster needs a folder that all executors share")
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="clonegraph-"))
        base = sc.getCheckpointDir()
    return base.rstrip("/")


def materialize(df: DataFrame, *by: str) -> DataFrame:
    """Writes ``df`` as Parquet in the shared folder and reads it back: lineage is cut, lost executors cost nothing."""
    spark = df.sparkSession
    path = f"{scratch_dir(spark)}/clonegraph-{uuid.uuid4().hex}"
    out = df.write.option("compression", "zstd")
    if by:
        out = out.partitionBy(*by)
    out.parquet(path)
    back = spark.read.schema(df.schema).parquet(path)
    back._scratch = path
    return back


@contextlib.contextmanager
def batches_of(spark: SparkSession, rows: int):
    """Arrow batches of at most ``rows`` rows while a table of large rows is written; the session's own value comes back."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(key)
    spark.conf.set(key, str(min(rows, int(before)) if int(before) > 0 else rows))
    try:
        yield
    finally:
        spark.conf.set(key, before)


def slices(batches, limit: int = 1 << 22):
    """The batches in slices of whole rows of about ``limit`` bytes, so that what kernels make of them stays small."""
    for b in batches:
        if not isinstance(b, pa.RecordBatch) or b.nbytes <= limit:
            yield b
        else:
            step = max(1, b.num_rows * limit // b.nbytes)
            yield from (b.slice(lo, step) for lo in range(0, b.num_rows, step))


def lean(run):
    """A kernel over slices of Arrow batches that gives freed memory back to the system when its task ends: workers stay, what they held does not."""

    @functools.wraps(run)
    def out(batches):
        try:
            yield from run(slices(batches))
        finally:
            gc.collect()
            pa.default_memory_pool().release_unused()
            with contextlib.suppress(OSError, AttributeError):
                ctypes.CDLL(None).malloc_trim(0)

    return out


def discard(*tables: DataFrame) -> None:
    """Deletes what ``materialize`` wrote, once nothing reads it any more."""
    for df in tables:
        spark, path = df.sparkSession, df._scratch
        jvm = spark.sparkContext._jvm
        at = jvm.org.apache.hadoop.fs.Path(path)
        at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)


def small_table(spark: SparkSession, rows: list[tuple], kind: str) -> DataFrame:
    """A table of a few rows, made in the JVM: no Python workers are started for it, as for a list."""
    fields = T.StructType.fromDDL(kind)
    columns = zip(*rows) if rows else [()] * len(fields)
    return spark.createDataFrame(pa.table([pa.array(list(c), to_arrow_type(f.dataType)) for f, c in zip(fields, columns)], names=fields.names), fields)


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def with_field(df: DataFrame, name: str, kind: str) -> T.StructType:
    """The schema of ``df`` and one more column."""
    return T.StructType([*df.schema.fields, T.StructField(name, T.DataType.fromDDL(kind))])


def as_text(name: str = "text"):
    """A text column as string, null read as empty."""
    return F.coalesce(F.col(name).cast("string"), F.lit(""))


def plain(column: pa.Array | pa.ChunkedArray) -> pa.Array:
    """One contiguous array with 32-bit offsets and no nulls counted as text."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    return column


def byte_view(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of a string or binary array and the offsets of its rows in them."""
    column = plain(column)
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, offsets, data = column.buffers()
    offs = np.frombuffer(offsets, dtype=np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    buf = np.frombuffer(data, dtype=np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return buf[offs[0] : offs[-1]], offs - offs[0]


def chunks(column: pa.Array, limit: int = 1 << 18):
    """Runs of whole rows of about ``limit`` bytes: (first row, end row, bytes, offsets). Kernels take some 50 bytes for each of these bytes."""
    if not len(column):
        return
    buf, offs = byte_view(column)
    lo = 0
    while lo < len(column):
        hi = max(lo + 1, int(np.searchsorted(offs, offs[lo] + limit, "right")) - 1)
        yield lo, hi, buf[offs[lo] : offs[hi]], offs[lo : hi + 1] - offs[lo]
        lo = hi
