"""Reports and settings for running joins: window advice, skew and caps, alarms, scaling."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..spec import WindowBounds


def window_advice(pairs: DataFrame, bounds: WindowBounds, near: int = 60, far: int = 3600) -> DataFrame:
    """(side, p01, p99, advice): distances of matches to both bounds. The tail near a bound (p01) decides: close calls for a wider
    window, a wide gap for a smaller one."""
    gaps = pairs.select(F.explode(F.array(F.struct(F.lit("lower").alias("side"), (F.col("r_ts") - F.col("l_ts") - bounds.lower).alias("gap")), F.struct(F.lit("upper").alias("side"), (F.col("l_ts") + bounds.upper - F.col("r_ts")).alias("gap")))).alias("x")).select("x.*")
    # Exact percentiles from a histogram of whole seconds, which is no larger than the window.
    hist = gaps.groupBy("side", "gap").agg(F.count("*").alias("n"))
    w = Window.partitionBy("side")
    seen = hist.withColumn("seen", F.sum("n").over(w.orderBy("gap"))).withColumn("all", F.sum("n").over(w))
    at = lambda q: F.min(F.when(F.col("seen") >= F.greatest(F.lit(1), F.ceil(F.col("all") * q)), F.col("gap")))
    out = seen.groupBy("side").agg(at(0.01).alias("p01"), at(0.99).alias("p99"))
    return out.withColumn("advice", F.when(F.col("p01") < near, "widen").when(F.col("p01") > far, "shrink").otherwise("keep"))


def skew_report(df: DataFrame, key: str, top: int) -> DataFrame:
    """The heaviest keys: a top-k report."""
    total = df.count()
    return df.groupBy(key).agg(F.count("*").alias("rows")).withColumn("share", F.round(100.0 * F.col("rows") / total, 3)).sort(F.desc("rows"), key).limit(top)


def capped_lookup(left: DataFrame, right: DataFrame, key: str, bounds: WindowBounds, cap: int) -> DataFrame:
    """(l_id, r_id) when a key keeps its newest ``cap`` right tuples only. Both sides are one log in id order; a running list of the key's
    newest right tuples, no longer than the cap, meets each left tuple: no pairs are made that the cap forbids."""
    both = left.select(F.col(key).alias("k"), "id", "ts", F.lit(True).alias("is_left")).union(right.select(F.col(key).alias("k"), "id", "ts", F.lit(False).alias("is_left")))
    rank = Window.partitionBy("k").orderBy("id").rowsBetween(Window.unboundedPreceding, 0)
    numbered = both.withColumn("nth", F.sum(F.when(F.col("is_left"), 0).otherwise(1)).over(rank))
    r = numbered.where("not is_left").select("k", F.col("id").alias("r_id"), F.col("ts").alias("r_ts"), "nth")
    l = numbered.where("is_left").select("k", F.col("id").alias("l_id"), F.col("ts").alias("l_ts"), F.explode(F.sequence(F.greatest(F.lit(1), F.col("nth") - cap + 1), F.col("nth"))).alias("nth")).where("nth > 0")
    return l.join(r, ["k", "nth"]).where(F.col("r_ts").between(F.col("l_ts") + bounds.lower, F.col("l_ts") + bounds.upper) & (F.col("r_id") < F.col("l_id"))).select("l_id", "r_id")


def ranked(df: DataFrame, block: int = 1 << 16) -> DataFrame:
    """Columns k, id, is_left...; adds ``nth``, how many right rows of the key come up to each row in id order, and before a left row of
    equal id none of them. Counts by blocks of ids and a rank inside the block, so no task orders a whole key."""
    rows = df.withColumn("block", F.floor(F.col("id") / block))
    one = F.when(F.col("is_left"), 0).otherwise(1)
    # A row a key and block of ids.
    so_far = Window.partitionBy("k").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    before = rows.groupBy("k", "block").agg(F.sum(one).alias("n")).withColumn("before", F.coalesce(F.sum("n").over(so_far), F.lit(0))).drop("n")
    inside = Window.partitionBy("k", "block").orderBy("id", F.desc("is_left")).rowsBetween(Window.unboundedPreceding, 0)
    return rows.withColumn("inside", F.sum(one).over(inside)).join(before, ["k", "block"]).withColumn("nth", F.col("before") + F.col("inside")).drop("block", "before", "inside")


def capped_counts(left: DataFrame, right: DataFrame, key: str, bounds: WindowBounds, caps: list[int], rows: int = 512) -> DataFrame:
    """(l_id, counts): how many pairs a left tuple has with right ones before it in id order, for each cap of :func:`capped_lookup` and,
    last, without a cap. Pairs are counted and never made.

    Keys are dealt by bins of event time as wide as the window: a left row has one, a right row the two whose left rows may see
    it. A bin's rows come in id order: the right ones that went by are a count by second and a list of the newest ones, no longer
    than the largest cap, so memory is bounded by window and caps; ``rows`` rows at a time meet each other directly."""
    w, most = max(1, bounds.width), max(caps, default=0)
    both = left.select(F.col(key).alias("k"), "id", "ts", F.lit(True).alias("is_left")).union(right.select(F.col(key).alias("k"), "id", "ts", F.lit(False).alias("is_left")))
    start = F.when(F.col("is_left"), F.col("ts") + bounds.lower).otherwise(F.col("ts"))
    bin_ = F.floor(start / w)
    dealt = ranked(both.where("k is not null and id is not null")).where("ts is not null").withColumn("bin", F.explode(F.when(F.col("is_left"), F.array(bin_)).otherwise(F.array(bin_ - 1, bin_))))
    dealt = dealt.select("k", "bin", "id", "is_left", "nth", (start - F.col("bin") * w).alias("at"))

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        last = None  # the key and bin of the row before
        seconds, none = np.zeros(2 * w, np.int64), np.zeros(0, np.int64)
        held_at, held_nth = none, none
        for f in frames:
            k, b = f["k"].to_numpy(), f["bin"].to_numpy()
            new = np.ones(len(f), bool)
            new[1:] = (k[1:] != k[:-1]) | (b[1:] != b[:-1])
            new[0] = last is None or last != (k[0], b[0])
            last = (k[-1], b[-1])
            group, is_left, ids, nths, ats = np.cumsum(new), f["is_left"].to_numpy(), f["id"].to_numpy(), f["nth"].to_numpy(), f["at"].to_numpy()
            open_, out_ids, out = 0, [], []  # the group whose right rows are held; 0: that of the frame before
            for i in range(0, len(f), rows):
                g, at, nth, l = (x[i : i + rows] for x in (group, ats, nths, is_left))
                if g[0] != open_:
                    seconds[:], held_at, held_nth, open_ = 0, none, none, g[0]
                lg, la, ln, rg, ra, rn = g[l], at[l], nth[l], g[~l], at[~l], nth[~l]
                counts = np.zeros((len(la), len(caps) + 1), np.int64)
                inside = (rg == lg[:, None]) & (rn <= ln[:, None]) & (ra >= la[:, None]) & (ra <= (la + bounds.width)[:, None])
                counts[:, -1] = inside.sum(axis=1)
                for c, cap in enumerate(caps):
                    counts[:, c] = (inside & (rn > (ln - cap)[:, None])).sum(axis=1)
                if len(held_at) and (n := np.searchsorted(lg, open_, "right")):
                    upto = np.concatenate([[0], np.cumsum(seconds)])
                    counts[:n, -1] += upto[la[:n] + bounds.width + 1] - upto[la[:n]]
                    near = (held_at >= la[:n, None]) & (held_at <= (la[:n] + bounds.width)[:, None])
                    for c, cap in enumerate(caps):
                        counts[:n, c] += (near & (held_nth > (ln[:n] - cap)[:, None])).sum(axis=1)
                if g[-1] != open_:
                    seconds[:], held_at, held_nth, open_ = 0, none, none, g[-1]
                now = rg == open_
                np.add.at(seconds, ra[now], 1)
                keep = max(most, 1)  # one also says that there are some
                held_at, held_nth = np.concatenate([held_at, ra[now]])[-keep:], np.concatenate([held_nth, rn[now]])[-keep:]
                hit = counts[:, -1] > 0
                out_ids.append(ids[i : i + rows][l][hit])
                out.extend(counts[hit].tolist())
            yield pd.DataFrame({"l_id": np.concatenate(out_ids), "counts": pd.Series(out, dtype=object)})

    return dealt.repartition("k", "bin").sortWithinPartitions("k", "bin", "id", F.desc("is_left")).mapInPandas(run, "l_id long, counts array<long>")


def forced_out(left: DataFrame, key: str, cap: int, upper: int) -> DataFrame:
    """(id, forced_by): the tuple whose entry overflowed the cap before the window of ``id`` had passed."""
    w = Window.partitionBy(key).orderBy("id")
    return left.select("id", F.when(F.lead("ts", cap).over(w) < F.col("ts") + upper, F.lead("id", cap).over(w)).alias("forced_by"))


def backlog_alerts(left: DataFrame, right: DataFrame, threshold: int) -> DataFrame:
    """(hour, lags, alarms): the join raises its own alarm only when both sides lag, as one side then waits for the other."""
    lag = lambda df, name: df.groupBy(F.floor(F.col("arrival") / 3600).alias("hour")).agg(F.max(F.col("arrival") - F.col("ts")).alias(name))
    out = lag(left, "left_lag").join(lag(right, "right_lag"), "hour")
    return out.withColumn("left_alarm", F.col("left_lag") > threshold).withColumn("right_alarm", F.col("right_lag") > threshold).withColumn("join_alarm", F.col("left_alarm") & F.col("right_alarm"))


def user_alarm(metrics: DataFrame, condition: str) -> DataFrame:
    """Rows of exported metrics that a user's condition names."""
    return metrics.where(F.expr(condition))


def mapper_tasks(df: DataFrame, rate: float) -> DataFrame:
    """(hour, n, tasks): least tasks that keep pace when one handles ``rate`` rows an hour."""
    return df.groupBy(F.floor(F.col("arrival") / 3600).alias("hour")).agg(F.count("*").alias("n")).withColumn("tasks", F.ceil(F.col("n") / rate))


def memory_reserve(df: DataFrame, headroom: float, days: int) -> DataFrame:
    """(day, n, reserve): the newest days' peak use with headroom, so that it also comes down again."""
    use = df.groupBy(F.floor(F.col("arrival") / 86_400).alias("day")).agg(F.count("*").alias("n"))
    return use.withColumn("reserve", F.round(F.lit(headroom) * F.max("n").over(Window.orderBy("day").rowsBetween(1 - days, 0)), 3))


def state_shard(session: str, buckets: int, shards: int):
    return (F.floor(F.col(session) / buckets) % shards).alias("shard")


def shard_balance(df: DataFrame, buckets: int, shards: int) -> DataFrame:
    """(bucket, shard, n): two levels of dealing by key."""
    return df.groupBy((F.col("session_id") % buckets).alias("bucket"), state_shard("session_id", buckets, shards)).agg(F.count("*").alias("n"))
