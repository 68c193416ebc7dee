"""Batch and streaming files, and the tables that outputs go to."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import DataStreamWriter

FORMATS = ("parquet", "orc", "json", "csv", "text")


def read(spark: SparkSession, path: str, kind: str = "parquet", schema: str | None = None, streaming: bool = False, files_per_batch: int | None = None, **options) -> DataFrame:
    """Files of a kind; a stream takes so many files a micro-batch."""
    if kind not in FORMATS:
        raise ValueError(f"unknown kind of file {kind!r}")
    reader = (spark.readStream if streaming else spark.read).format(kind).options(**options)
    if schema:
        reader = reader.schema(schema)
    if streaming and files_per_batch:
        reader = reader.option("maxFilesPerTrigger", files_per_batch)
    return reader.load(path)


def write_by_day(df: DataFrame, path: str, ts: str, mode: str = "append") -> None:
    """The warehouse's daily partitions, from whole seconds of event time."""
    df.withColumn("dt", F.date_from_unix_date(F.floor(F.col(ts) / 86_400).cast("int"))).write.mode(mode).partitionBy("dt").parquet(path)


def once_per_batch(df: DataFrame, path: str, checkpoint: str) -> DataStreamWriter:
    """A sink that a replayed micro-batch overwrites with the same rows, so that failures repeat nothing."""

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={number}")

    return df.writeStream.foreachBatch(put).option("checkpointLocation", checkpoint)
