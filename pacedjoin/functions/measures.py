"""Accuracy, latency and cost of joins. Pairs have l_id and r_id; rates count left tuples, not pairs."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

DAY = 86_400


def match_rate(pairs: DataFrame, left: DataFrame) -> DataFrame:
    """(total, matched, pairs, rate): share of left tuples with a match."""
    hit = pairs.where("l_id is not null and r_id is not null").agg(F.count_distinct("l_id").alias("matched"), F.count("*").alias("pairs"))
    all_ = left.agg(F.count("*").alias("total"))
    return all_.join(F.broadcast(hit)).select("total", "matched", "pairs", F.round(100.0 * F.col("matched") / F.col("total"), 3).alias("rate"))  # one row each


def landing_wait(arrived: DataFrame) -> DataFrame:
    """(day, n, wait): mean seconds until a daily partition is complete."""
    day = F.floor(F.col("arrival") / DAY)
    return arrived.groupBy(day.alias("day")).agg(F.count("*").alias("n"), F.round(F.avg((day + 1) * DAY - F.col("arrival")), 3).alias("wait"))


def sweep(pairs: DataFrame, left: DataFrame, hours: list[int]) -> DataFrame:
    """(hours, matched, pairs, rate) for windows that reach back so many hours, from the pairs of the widest."""
    total = left.count()
    per = pairs.select("l_id", (F.col("r_ts") - F.col("l_ts")).alias("gap")).withColumn("hours", F.explode(F.array(*map(F.lit, hours)))).where(F.col("gap") >= -3600 * F.col("hours"))
    return per.groupBy("hours").agg(F.count_distinct("l_id").alias("matched"), F.count("*").alias("pairs"), F.round(100.0 * F.count_distinct("l_id") / F.lit(total), 3).alias("rate"))


def peak_window(right: DataFrame, hours: list[int], upper: int, size: str) -> DataFrame:
    """(hours, peak): most that right rows of these sizes take at a time, each from its arrival until the window has passed it. Per-second
    sums first, then running sums inside days that start from the days before."""
    dealt = right.select("arrival", "ts", F.col(size).cast("long").alias("size"), F.explode(F.array(*map(F.lit, hours))).alias("hours"))
    moves = dealt.select("hours", F.col("arrival").alias("at"), F.lit(1).alias("d"), "size").union(dealt.select("hours", F.col("ts") + 3600 * F.col("hours") + upper, F.lit(-1), -F.col("size")))
    # Leaving comes before arriving within a second, as in an order by (time, change).
    sums = moves.groupBy("hours", "at", "d").agg(F.sum("size").alias("change")).withColumn("day", F.floor(F.col("at") / DAY))
    days = sums.groupBy("hours", "day").agg(F.sum("change").alias("n")).withColumn("before", F.coalesce(F.sum("n").over(Window.partitionBy("hours").orderBy("day").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    w = Window.partitionBy("hours", "day").orderBy("at", "d").rowsBetween(Window.unboundedPreceding, 0)
    held = sums.join(F.broadcast(days.select("hours", "day", "before")), ["hours", "day"]).withColumn("held", F.sum("change").over(w) + F.col("before"))  # a row per day
    return held.groupBy("hours").agg(F.max("held").cast("long").alias("peak"))


def peak_window_rows(right: DataFrame, hours: list[int], upper: int) -> DataFrame:
    """(hours, peak_rows): most right rows held at a time."""
    return peak_window(right.withColumn("__one", F.lit(1)), hours, upper, "__one").withColumnRenamed("peak", "peak_rows")


def success_by_hour(out: DataFrame) -> DataFrame:
    """(hour, processed, matched) of left outer output rows, one count a left tuple."""
    per = out.groupBy("l_id", F.floor(F.col("l_ts") / 3600).alias("hour")).agg(F.max(F.col("r_id").isNotNull()).alias("hit"))
    return per.groupBy("hour").agg(F.count("*").alias("processed"), F.count_if("hit").alias("matched"))
