"""Foreign formats: repositories that arrive as CSV, JSON lines, text or ORC, and sinks. Schemas are given, never inferred."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

FORMATS = ("parquet", "orc", "json", "csv", "text")


def read_as(spark: SparkSession, path: str, form: str, schema: str | None = None) -> DataFrame:
    """A table in any of ``FORMATS``. Bad CSV and JSON rows stop the read; text gives one row a file (path, text)."""
    if form == "text":
        return spark.read.text(path, wholetext=True).select(F.input_file_name().alias("path"), F.col("value").alias("text"))
    reader = spark.read.schema(schema).option("mode", "FAILFAST")
    if form == "csv":
        reader = reader.option("header", True).option("multiLine", True).option("escape", '"').option("nullValue", "\\N")
    return reader.format(form).load(path)


def write_as(df: DataFrame, path: str, form: str, mode: str = "errorifexists") -> None:
    out = df.write.mode(mode)
    if form == "csv":
        out = out.option("header", True).option("escape", '"').option("nullValue", "\\N")
    out.format(form).save(path)


def save_bucketed(df: DataFrame, name: str, keys: list[str], buckets: int) -> None:
    """A table bucketed and sorted by its join keys: joins of two such tables on them need no shuffle."""
    df.write.mode("overwrite").format("parquet").bucketBy(buckets, *keys).sortBy(*keys).saveAsTable(name)
