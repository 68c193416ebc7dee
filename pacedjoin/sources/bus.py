"""The persistent topic: rows of one schema in log order, cut into micro-batches, with a manifest that planning reads instead of rows.

A topic is a folder of Parquet files by blocks of batches; its manifest has each batch's histogram of event times and their least and
greatest. A reader may start from any position."""

from __future__ import annotations

import json
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


#: Batches of a folder: small ones would cost a file each.
BLOCK = 64


def folder(path: str, batch: int) -> str:
    return f"{path}/rows/block={batch // BLOCK}"


def append_topic(df: DataFrame, path: str, key: tuple[str, ...], bin_seconds: int = 1) -> None:
    """More micro-batches of a topic, from columns key..., id, ts, seq and batch_id. Rows go on the wire as one JSON key, id and time; their
    batches' histograms, of bins as wide as said, go into the manifest when the rows are there, which readers see then."""
    null = F.lit(False)
    for k in key:
        null = null | F.col(k).isNull()
    wire = df.select("batch_id", "seq", F.when(~null, F.to_json(F.struct(*key))).alias("key"), F.col("id").cast("long").alias("id"), F.col("ts").cast("long").alias("ts"))
    wire.withColumn("block", F.floor(F.col("batch_id") / BLOCK)).repartition("block").sortWithinPartitions("block", "batch_id", "seq").write.mode("append").partitionBy("block").parquet(f"{path}/rows")
    time = F.col("ts").cast("long")
    hist = df.groupBy("batch_id", (F.floor(time / bin_seconds) * bin_seconds).alias("bin")).agg(F.count("*").alias("n"), F.min(time).alias("least"), F.max(time).alias("most"))
    bins = F.collect_list(F.when(F.col("bin").isNotNull(), F.struct("bin", "n")))
    manifest = hist.groupBy("batch_id").agg(F.sum("n").alias("rows"), F.min("least").alias("least"), F.max("most").alias("most"), F.map_from_entries(F.array_sort(bins)).alias("histogram"))
    manifest.select("batch_id", F.to_json(F.struct("batch_id", "rows", "least", "most", "histogram")).alias("value")).repartition(1, "batch_id").sortWithinPartitions("batch_id").select("value").write.mode("append").text(f"{path}/manifest")


def close_topic(spark: SparkSession, path: str) -> None:
    """Nothing more will come."""
    spark.createDataFrame([(json.dumps({"end": True}),)], "value string").coalesce(1).write.mode("append").text(f"{path}/manifest")


def write_topic(df: DataFrame, path: str, key: tuple[str, ...], bin_seconds: int = 1) -> None:
    """A finished topic."""
    append_topic(df, path, key, bin_seconds)
    close_topic(df.sparkSession, path)


@dataclass(frozen=True)
class Segment:
    batch_id: int
    rows: int
    least: int
    most: int
    histogram: dict[int, int]


def read_manifest(spark: SparkSession, path: str) -> list[Segment]:
    """A row per micro-batch."""
    out = []
    for r in spark.read.text(f"{path}/manifest").toLocalIterator():
        d = json.loads(r["value"])
        if "end" not in d:
            out.append(Segment(d["batch_id"], d["rows"], d.get("least"), d.get("most"), {int(k): v for k, v in d["histogram"].items()}))
    return sorted(out, key=lambda s: s.batch_id)


def read_from(spark: SparkSession, path: str, position: int = 0, since: int | None = None) -> DataFrame:
    """Rows from a micro-batch on; with ``since``, those not older, read from the segments that may hold some: the manifest's spans of
    times choose the folders, and a filter the rows."""
    df = spark.read.parquet(f"{path}/rows").where((F.col("block") >= position // BLOCK) & (F.col("batch_id") >= position))
    if since is None:
        return df.drop("block")
    may = F.from_json("value", "batch_id long, most long")
    segments = spark.read.text(f"{path}/manifest").select(may.alias("s")).where(F.col("s.most") >= since).select("s.batch_id", F.floor(F.col("s.batch_id") / BLOCK).alias("block"))
    return df.join(F.broadcast(segments), ["block", "batch_id"], "left_semi").where(F.col("ts") >= since).drop("block")  # a number a micro-batch; folders are pruned by them
