"""Timestamps too far from the arrival clock: they must neither move the estimate nor wait for a match."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

FUTURE, PAST = 7 * 86_400, 30 * 86_400


def classify(ts: Column, now: Column, max_past: int = PAST, max_future: int = FUTURE) -> Column:
    return F.when(ts > now + max_future, "too_new").when(ts < now - max_past, "too_old").otherwise("ok")


def exclude_from_pt(df: DataFrame, max_future: int = FUTURE) -> DataFrame:
    return df.where(F.col("ts") <= F.col("arrival") + max_future)


def split(df: DataFrame, side: str) -> DataFrame:
    """Adds verdict and fate: a bad left tuple leaves at once with a null row, a bad right one is dropped."""
    verdict = classify(F.col("ts"), F.col("arrival"))
    return df.withColumn("verdict", verdict).withColumn("fate", F.when(F.col("verdict") == "ok", "join").otherwise("emit_null" if side == "left" else "drop"))


def guarded(df: DataFrame, side: str) -> DataFrame:
    """What a paced or live join should get: a bad left tuple loses its time, so that it moves no estimate, matches nothing and leaves
    with a null row; bad right tuples go."""
    ok = classify(F.col("ts"), F.col("arrival")) == "ok"
    return df.withColumn("ts", F.when(ok, F.col("ts"))) if side == "left" else df.where(ok)


def split_counts(df: DataFrame, side: str) -> DataFrame:
    return split(df, side).groupBy("verdict", "fate").agg(F.count("*").alias("n"))
