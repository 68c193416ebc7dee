"""Interval joins of two bounded inputs: the exact results that a stream join is measured against.

Null keys and null times match nothing; left outer keeps such left rows with a null right side."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..spec import JoinSpec, WindowBounds, seconds


def sided(df: DataFrame, side: str, keep: tuple[str, ...] = ()) -> DataFrame:
    """All columns under a prefix, so that equal names of both sides stay apart."""
    return df.select(*(F.col(c).alias(f"{side}_{c}") for c in df.columns))


def window_condition(left: DataFrame, right: DataFrame, spec: JoinSpec) -> Column:
    """The ON clause: equal keys, and right time inside the left tuple's window."""
    lt, rt = seconds(left, f"l_{spec.left_ts}"), seconds(right, f"r_{spec.right_ts}")
    on = rt.between(lt + spec.bounds.lower, lt + spec.bounds.upper)
    for k in spec.key:
        on = (F.col(f"l_{k}") == F.col(f"r_{k}")) & on
    return on


def interval_join(left: DataFrame, right: DataFrame, spec: JoinSpec) -> DataFrame:
    """Columns l_* and r_*. One shuffle a side on the key; Catalyst chooses the strategy."""
    if spec.how == "right_outer":
        swapped = JoinSpec(spec.key, spec.bounds.mirrored(), spec.right_ts, spec.left_ts, spec.right_id, spec.left_id, "left_outer", spec.emit, spec.pick)
        out = interval_join(right, left, swapped)
        return out.select(*(F.col(f"r_{c}").alias(f"l_{c}") for c in left.columns), *(F.col(f"l_{c}").alias(f"r_{c}") for c in right.columns))
    l, r = sided(left, "l"), sided(right, "r")
    on = window_condition(l, r, spec)
    if spec.how in ("left_semi", "left_anti"):
        return l.join(r, on, spec.how)
    if spec.emit == "all":
        return l.join(r, on, "left" if spec.how == "left_outer" else "inner")
    pairs = l.join(r, on, "inner").select(F.col(f"l_{spec.left_id}").alias("__left"), F.struct(order(l, r, spec).alias("by"), F.col(f"r_{spec.right_id}").alias("id"), F.struct(*r.columns).alias("right")).alias("__pick"))
    # The least (order, id) of each left tuple: an aggregate that combines before the shuffle, no sort of the pairs.
    one = pairs.groupBy("__left").agg(F.min_by("__pick", F.struct("__pick.by", "__pick.id")).alias("__pick"))
    out = l.join(one, F.col(f"l_{spec.left_id}") == F.col("__left"), "left" if spec.how == "left_outer" else "inner")
    return out.select(*l.columns, *(F.col(f"__pick.right.{c}").alias(c) for c in r.columns))


def order(l: DataFrame, r: DataFrame, spec: JoinSpec) -> Column:
    """What ``single`` minimises; ties go to the smallest right id."""
    lt, rt = seconds(l, f"l_{spec.left_ts}"), seconds(r, f"r_{spec.right_ts}")
    rules = {"first_arrival": F.col(f"r_{spec.right_id}"), "earliest": rt, "latest": -rt, "nearest": F.abs(rt - lt)}
    return rules[spec.pick] if isinstance(spec.pick, str) else spec.pick(lt, rt)


def binned_interval_join(left: DataFrame, right: DataFrame, spec: JoinSpec, width: int | None = None) -> DataFrame:
    """The same result with event-time bins in the join key, so that the history of a hot key is dealt over many tasks: a right
    row has one bin, a left row at most two when bins are as wide as the window."""
    w = width or max(1, spec.bounds.width)
    l, r = sided(left, "l"), sided(right, "r")
    lt, rt = seconds(l, f"l_{spec.left_ts}"), seconds(r, f"r_{spec.right_ts}")
    first, last = F.floor((lt + spec.bounds.lower) / w), F.floor((lt + spec.bounds.upper) / w)
    dealt = l.where(lt.isNotNull()).withColumn("__bin", F.explode(F.sequence(first, last)))
    on = window_condition(l, r, spec) & (F.col("__bin") == F.col("__rbin"))
    inner = dealt.join(r.withColumn("__rbin", F.floor(rt / w)), on).drop("__bin", "__rbin")
    if spec.how != "left_outer":
        return inner
    missed = l.join(inner.select(F.col(f"l_{spec.left_id}").alias("__id")).distinct(), F.col(f"l_{spec.left_id}") == F.col("__id"), "left_anti")
    return inner.unionByName(missed, allowMissingColumns=True)


def asof_join(left: DataFrame, right: DataFrame, spec: JoinSpec) -> DataFrame:
    """The nearest right row at or before each left time, within the lower bound: one union and one window sort, no pairs."""
    l, r = sided(left, "l"), sided(right, "r")
    lt, rt = seconds(l, f"l_{spec.left_ts}"), seconds(r, f"r_{spec.right_ts}")
    keys = [f"__k{i}" for i in range(len(spec.key))]
    a = l.select(*(F.col(f"l_{k}").alias(n) for k, n in zip(spec.key, keys, strict=True)), lt.alias("__t"), F.lit(1).alias("__side"), F.struct(*l.columns).alias("__l"), F.lit(None).cast(r.select(F.struct(*r.columns)).schema[0].dataType).alias("__r"))
    b = r.select(*(F.col(f"r_{k}").alias(n) for k, n in zip(spec.key, keys, strict=True)), rt.alias("__t"), F.lit(0).alias("__side"), F.lit(None).cast(a.schema["__l"].dataType).alias("__l"), F.struct(*r.columns).alias("__r"))
    before = Window.partitionBy(*keys).orderBy("__t", "__side", F.col(f"__r.r_{spec.right_id}")).rowsBetween(Window.unboundedPreceding, 0)
    met = a.union(b.where(F.col("__t").isNotNull())).withColumn("__hit", F.last(F.when(F.col("__side") == 0, F.struct("__t", "__r")), ignorenulls=True).over(before))
    null_key = F.lit(False)
    for n in keys:
        null_key = null_key | F.col(n).isNull()
    good = (F.col("__hit.__t") >= F.col("__t") + spec.bounds.lower) & ~null_key
    return met.where("__side = 1").select(F.col("__l.*"), *(F.when(good, F.col(f"__hit.__r.{c}")).alias(c) for c in r.columns))


def shard_by(df: DataFrame, key: tuple[str, ...], buckets: int) -> DataFrame:
    """Both sides dealt by the same key, so that all matching is local."""
    return df.withColumn("bucket", F.pmod(F.xxhash64(*key), F.lit(buckets)).cast("int")).repartition(buckets, "bucket")


def day_join(left: DataFrame, right: DataFrame, key: tuple[str, ...], left_ts: str, right_ts: str, days: int = 1, extra: str = "previous", bounds: WindowBounds | None = None) -> DataFrame:
    """Batch joins over daily partitions: the same day, or with ``days=2`` also the previous or next day of the right side;
    with ``bounds`` the interval holds inside the day."""
    l, r = sided(left, "l"), sided(right, "r")
    lt, rt = seconds(l, f"l_{left_ts}"), seconds(r, f"r_{right_ts}")
    day = 86_400
    l, r = l.withColumn("__ld", F.floor(lt / day)), r.withColumn("__rd", F.floor(rt / day))
    if days == 2:
        step = -1 if extra == "previous" else 1
        l = l.withColumn("__ld", F.explode(F.array(F.col("__ld"), F.col("__ld") + step)))
    on = F.col("__ld") == F.col("__rd")
    for k in key:
        on = (F.col(f"l_{k}") == F.col(f"r_{k}")) & on
    if bounds:
        on = on & rt.between(lt + bounds.lower, lt + bounds.upper)
    return l.join(r, on).drop("__ld", "__rd")


def stream_static(stream: DataFrame, dimension: DataFrame, on: list[str], limit_rows: int = 1_000_000) -> DataFrame:
    """Enrichment from a table that changes rarely. It is broadcast only if it is counted to be small."""
    small = dimension.limit(limit_rows + 1).count() <= limit_rows
    return stream.join(F.broadcast(dimension) if small else dimension, on, "left")
