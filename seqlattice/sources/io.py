"""Readers and writers of event logs and results, with declared schemas."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..model import EVENT_LOG

FORMATS = ("parquet", "orc", "csv", "json")


def read_log(spark: SparkSession, path: str, fmt: str = "parquet") -> DataFrame:
    reader = spark.read.format(fmt).schema(EVENT_LOG)
    return (reader.option("header", True) if fmt == "csv" else reader).load(path)


def write_log(log: DataFrame, path: str, fmt: str = "parquet") -> None:
    writer = log.write.mode("overwrite").format(fmt)
    (writer.option("header", True) if fmt == "csv" else writer).save(path)


def read_text_words(spark: SparkSession, path: str) -> DataFrame:
    """Lines of text files as sequences of words."""
    from pyspark.sql import functions as F

    lines = spark.read.text(path).select(F.xxhash64("value").cast("string").alias("sid"), F.posexplode(F.split("value", r"\s+")))
    return lines.select("sid", F.col("pos").cast("long").alias("eid"), F.col("col").alias("item")).where("item <> ''")


def read_stream(spark: SparkSession, path: str, schema: str, fmt: str = "parquet", files: int = 1) -> DataFrame:
    return spark.readStream.format(fmt).schema(schema).option("maxFilesPerTrigger", files).load(path)


def rate_stream(spark: SparkSession, rows: int = 10) -> DataFrame:
    return spark.readStream.format("rate").option("rowsPerSecond", rows).load()


def write_patterns(patterns: DataFrame, path: str) -> None:
    """Parquet by pattern length, so that readers of one length skip the rest."""
    patterns.write.mode("overwrite").partitionBy("k").parquet(path)


def write_lists(idlists: DataFrame, table: str, buckets: int) -> None:
    """Id-lists bucketed and sorted by item: later joins on item need no shuffle."""
    idlists.write.mode("overwrite").bucketBy(buckets, "item").sortBy("item", "sid").saveAsTable(table)


def force(df: DataFrame) -> None:
    """Compute all rows and keep none, for timing."""
    df.write.format("noop").mode("overwrite").save()
