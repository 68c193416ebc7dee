"""Spark's own stream-stream join as an engineering baseline: a watermark is the newest time seen minus a fixed delay."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..service.recovery import shared_dir
from ..spec import JoinSpec


def native_join(left: DataFrame, right: DataFrame, spec: JoinSpec, delay: int, files: int = 4) -> DataFrame:
    """Both sides are written as topics in log order and streamed; (l_id, r_id) of what was emitted when the logs ended."""
    spark = left.sparkSession
    root = f"{shared_dir(spark)}/native-{uuid.uuid4().hex}"
    streams = []
    for side, df in (("l", left), ("r", right)):
        cols = [F.col(c).alias(f"{side}_{c}") for c in df.columns]
        df.select(*cols, F.timestamp_seconds("ts").alias(f"{side}_time")).repartitionByRange(files, f"{side}_id").write.parquet(f"{root}/{side}")
        source = spark.readStream.schema(spark.read.parquet(f"{root}/{side}").schema).option("maxFilesPerTrigger", 1).parquet(f"{root}/{side}")
        streams.append(source.withWatermark(f"{side}_time", f"{delay} seconds"))
    l, r = streams
    on = F.col("r_time").between(F.col("l_time") + F.expr(f"interval {spec.bounds.lower} seconds"), F.col("l_time") + F.expr(f"interval {spec.bounds.upper} seconds"))
    for k in spec.key:
        on = (F.col(f"l_{k}") == F.col(f"r_{k}")) & on
    out = l.join(r, on, "leftOuter" if spec.how == "left_outer" else "inner").select("l_id", "r_id")
    run = out.writeStream.format("parquet").option("path", f"{root}/out").option("checkpointLocation", f"{root}/checkpoint").trigger(availableNow=True).start()
    run.awaitTermination()
    return spark.read.schema("l_id long, r_id long").parquet(f"{root}/out")
