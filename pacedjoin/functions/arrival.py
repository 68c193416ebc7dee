"""Inputs derived from ``events`` with integer arithmetic only, so that any engine derives the same: two streams, the twin log,
arrival disorder, a skewed key and bad timestamps."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..spec import seconds

M = 1_000_003
DAY = 86_400


def hashed(n: Column, salt: int) -> Column:
    """0 to M - 1; not linear in n, so that salts are no shifts of each other."""
    a = n % M
    return ((a * a % M) * (2 * salt + 1) + a * (7919 + 1009 * salt)) % M


def div(a: Column, b: int) -> Column:
    """Integer division of non-negative numbers."""
    return ((a - a % b) / b).cast("long")


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/events.parquet")
    return df.withColumn("t", seconds(df, "ts"))


def natural_pair(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    e = events(spark, sf_dir).select(F.col("event_id").alias("id"), "user_id", "event_type", "value", "props", F.col("t").alias("ts"))
    return e.where(F.col("event_type").isin("view", "signup")), e.where(F.col("event_type").isin("click", "purchase", "error"))


def twin_log(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """Left: every event opens a session. Right: most sessions' other record, some hours before to minutes after, some a second one."""
    e = events(spark, sf_dir)
    left = e.select(F.col("event_id").alias("id"), F.col("event_id").alias("session_id"), F.col("t").alias("ts"), "user_id", "event_type", "value")
    h = lambda s: hashed(F.col("event_id"), s)
    square = div(h(3) * h(3), M)
    near = F.lit(1500) - div(F.lit(12000) * square, M)
    far = F.lit(-10800) - div(h(3) * 54000, M)
    first = F.struct(F.lit(0).alias("seqno"), F.when(h(2) < 978000, near).otherwise(far).alias("delta"))
    second = F.struct(F.lit(1).alias("seqno"), (F.lit(-60) - h(4) % 600).alias("delta"))
    rows = F.when(h(5) < 100000, F.array(first, second)).otherwise(F.array(first))
    right = e.where(h(1) < 945000).select("event_id", "t", "props", F.explode(rows).alias("x"))
    return left, right.select((F.col("event_id") * 2 + F.col("x.seqno")).alias("id"), F.col("event_id").alias("session_id"), (F.col("t") + F.col("x.delta")).alias("ts"), F.col("x.seqno").alias("seqno"), "props")


def delay(profile: str, event: Column, ts: Column) -> Column:
    """Seconds from event time to arrival. ``event``: the number that the disorder derives from."""
    quick = 1 + hashed(event, 12) % 6
    if profile == "ordered":
        return F.lit(0).cast("long")
    if profile == "server":
        return quick
    if profile == "client":
        w = div(hashed(event, 11) * hashed(event, 11), M)
        q = div(div(w * w, M) * 21600, M)
        hour = div(ts % DAY, 3600)
        return 60 + q * F.when(hour < 6, 2).otherwise(1)
    if profile == "drift":
        return quick + 120 * (div(ts, DAY) % 31)
    if profile == "burst":
        noon = ts % DAY
        return F.when((div(ts, DAY) == 19737) & (noon >= 12 * 3600) & (noon < 14 * 3600), 14 * 3600 - noon).otherwise(quick)
    raise ValueError(f"unknown profile {profile!r}")


def arrived(df: DataFrame, profile: str, event: str = "session_id", batch_rows: int = 100) -> DataFrame:
    """Adds arrival, the log position seq, and batch_id. Positions come from counts by hour and a rank inside the hour, so no task
    holds the whole log. Rows without event time come first."""
    a = df.withColumn("arrival", F.col("ts") + delay(profile, F.col(event), F.col("ts"))).withColumn("hour", F.coalesce(F.floor(F.col("arrival") / 3600), F.lit(0)))
    # A row an hour: ten years are 87,600.
    before = a.groupBy("hour").agg(F.count("*").alias("n")).withColumn("before", F.coalesce(F.sum("n").over(Window.orderBy("hour").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    ranked = a.withColumn("in_hour", F.row_number().over(Window.partitionBy("hour").orderBy("arrival", "id")))
    out = ranked.join(F.broadcast(before.select("hour", "before")), "hour")
    return out.withColumn("seq", (F.col("before") + F.col("in_hour")).cast("long")).withColumn("batch_id", div(F.col("seq") - 1, batch_rows)).drop("hour", "in_hour", "before")


def by_duration(df: DataFrame, length: int, start: int = 0) -> DataFrame:
    """Micro-batches of so many seconds of arrival, counted from ``start``, instead of so many rows."""
    return df.withColumn("batch_id", F.floor((F.col("arrival") - start) / length))


def skewed(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = events(spark, sf_dir)
    return e.select(F.when(hashed(F.col("event_id"), 21) < 800000, F.lit(0)).otherwise(F.col("user_id")).alias("skew_key"), F.col("event_id").alias("id"), F.col("t").alias("ts"), "event_type")


def bad_times(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One in a hundred a month ahead, one in a hundred a year back; arrival is from the true time."""
    e = events(spark, sf_dir)
    new, old = hashed(F.col("event_id"), 31) < 10000, hashed(F.col("event_id"), 32) < 10000
    ts = F.when(new, F.col("t") + 30 * DAY).when(old, F.col("t") - 365 * DAY).otherwise(F.col("t"))
    return e.select(F.col("event_id").alias("id"), F.col("event_id").alias("session_id"), "user_id", "event_type", ts.alias("ts"), F.col("t").alias("true_ts"), (F.col("t") + delay("server", F.col("event_id"), F.col("t"))).alias("arrival"))
