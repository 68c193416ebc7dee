"""How far a stream has progressed in event time.

A micro-batch is summed up by its event times as (value, count) pairs. If the statistic of the newest N windows doesn't
ascend, windows are made of more micro-batches until it does; the statistic of the newest window is the estimate,
published as a running maximum. Sums are mergeable, so tasks make them next to the data, and only they reach the state
machine, which holds the newest N times k_max batches. As an estimate before the maximum depends on these batches alone, a
long series is cut into spans that are worked on side by side, each with that many batches before it."""

from __future__ import annotations

from collections import deque
from collections.abc import Iterator
from dataclasses import dataclass, field

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

Histogram = dict[int, int]


@dataclass(frozen=True)
class Percentile:
    """``disc``: the value of rank max(1, ceil(p n / 100)) among n, counted from the least; ``interp``: between the values around rank
    (n - 1) p / 100, counted from 0. Both are exact on the bins they are given; histograms with wider bins (``bin_seconds``)
    give the binned kind, and :func:`sketched` the approximate one."""

    p: float = 5.0
    method: str = "disc"

    def __call__(self, histogram: Histogram) -> float:
        n = sum(histogram.values())
        if not n:
            raise ValueError("no rows")
        at = (n - 1) * self.p / 100 if self.method == "interp" else max(1, -int(-(self.p * n) // 100)) - 1
        low, high, seen, found = int(at // 1), int(-(-at // 1)), 0, []
        for value in sorted(histogram):
            seen += histogram[value]
            found += [value] * ((not found and seen > low) + (len(found) < 2 and seen > high))
            if seen > high:
                break
        return found[0] + (found[-1] - found[0]) * (at - low) if self.method == "interp" else found[0]


@dataclass(frozen=True)
class Mean:
    def __call__(self, histogram: Histogram) -> float:
        return sum(v * c for v, c in histogram.items()) / sum(histogram.values())


@dataclass(frozen=True)
class PTState:
    pt: float | None
    k: int
    ascending: bool
    capped: bool = False


@dataclass
class AdaptivePT:
    """``growth``: try k = 1, 2, 3, ... (linear) or 1, 2, 4, ... (double). At ``k_max`` without ascent the least of the N
    statistics is taken and marked; before there are enough batches the last estimate stands."""

    stat: Percentile | Mean = field(default_factory=Percentile)
    n_windows: int = 5
    k_max: int = 100
    growth: str = "linear"
    strict: bool = True
    best: float | None = None

    def __post_init__(self):
        self.ring: deque[Histogram] = deque(maxlen=self.n_windows * self.k_max)
        self.known: deque[dict[int, float]] = deque(maxlen=self.n_windows * self.k_max)  # by last batch and size: windows come up again
        self.last = PTState(None, 1, False)

    @property
    def reach(self) -> int:
        """How many batches an estimate depends on."""
        return self.n_windows * self.k_max

    def ladder(self) -> Iterator[int]:
        k = 1
        while k <= self.k_max:
            yield k
            k = k + 1 if self.growth == "linear" else 2 * k

    def windows(self, k: int) -> list[float]:
        """Statistics of the newest N windows of k batches, oldest first. The newest grows by one batch at each rung of the linear ladder;
        the others have mostly been newest before."""
        batches, out, last = self.ring, [], len(self.ring)
        for end in range(last - (self.n_windows - 1) * k, last + 1, k):
            known = self.known[end - 1]
            if k not in known:
                size, merged = self.newest if end == last and self.newest[0] < k else (0, {})
                merged = dict(merged) if end != last else merged
                for i in range(end - k, end - size):
                    for v, c in batches[i].items():
                        merged[v] = merged.get(v, 0) + c
                if end == last:
                    self.newest = (k, merged)
                known[k] = self.stat(merged)
            out.append(known[k])
        return out

    def ascends(self, stats: list[float]) -> bool:
        return all(a < b if self.strict else a <= b for a, b in zip(stats, stats[1:], strict=False))

    def push(self, histogram: Histogram) -> PTState:
        self.ring.append(histogram)
        self.known.append({})
        self.newest: tuple[int, Histogram] = (0, {})
        k, stats, found = 0, [], False
        for k in self.ladder():
            if self.n_windows * k > len(self.ring):
                self.last = PTState(self.best, k, False)
                return self.last
            stats = self.windows(k)
            found = self.ascends(stats)
            if found:
                break
        value = stats[-1] if found else min(stats)
        self.best = value if self.best is None else max(self.best, value)
        self.last = PTState(self.best, k, found, not found)
        return self.last


@dataclass
class FixedPT:
    """Windows of k batches whatever their order: the manual setting."""

    k: int = 1
    stat: Percentile | Mean = field(default_factory=Percentile)
    best: float | None = None

    def __post_init__(self):
        self.ring: deque[Histogram] = deque(maxlen=self.k)

    @property
    def reach(self) -> int:
        return self.k

    def push(self, histogram: Histogram) -> PTState:
        self.ring.append(histogram)
        if len(self.ring) < self.k:
            return PTState(self.best, self.k, False)
        merged: Histogram = {}
        for h in self.ring:
            for v, c in h.items():
                merged[v] = merged.get(v, 0) + c
        value = self.stat(merged)
        self.best = value if self.best is None else max(self.best, value)
        return PTState(self.best, self.k, True)


def event_time_hist(df: DataFrame, by: list[str], bin_seconds: int = 1) -> DataFrame:
    """(by..., batch_id, bin, n): partial sums before the one small shuffle."""
    return df.groupBy(*by, "batch_id", (F.floor(F.col("ts") / bin_seconds) * bin_seconds).alias("bin")).agg(F.count("*").alias("n"))


SERIES = "batch_id long, raw double, k int, capped boolean"
#: Batches of a span; its first estimates need the batches before it, which it gets too.
SPAN = 4096


def pt_series(df: DataFrame, by: list[str], estimator=None, bin_seconds: int = 1, span: int = SPAN) -> DataFrame:
    """(by..., batch_id, pt, k, capped) of each stream or bucket. A batch is a row with its histogram; spans of batches go through state
    machines side by side, and a running maximum over one small row a batch ends it. Batch numbers follow each other without
    large gaps (a span gets twice the numbers before it that its first estimate depends on). Null times count for nothing;
    after a batch without any time the estimate stands."""
    make = estimator or AdaptivePT
    reach = 2 * make().reach
    hist = event_time_hist(df, by, bin_seconds).groupBy(*by, "batch_id").agg(F.collect_list(F.when(F.col("bin").isNotNull(), F.struct("bin", "n"))).alias("h"))
    dealt = hist.withColumn("span", F.explode(F.sequence(F.floor(F.col("batch_id") / span), F.floor((F.col("batch_id") + reach) / span))))
    dealt = dealt.select(*by, "span", "batch_id", F.col("h.bin").alias("bins"), F.col("h.n").alias("counts"))
    schema = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in hist.schema if f.name in by), SERIES])

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        key, machine, last = None, None, None
        for f in frames:
            out = []
            for row in f.itertuples(index=False):
                if row[: len(by) + 1] != key:
                    key, machine, last = row[: len(by) + 1], make(), PTState(None, 1, False)
                if len(row.bins):
                    machine.best = None  # the maximum is taken over all spans
                    last = machine.push(dict(zip(row.bins.tolist(), row.counts.tolist(), strict=True)))
                if row.batch_id // span == row.span:
                    out.append((*row[: len(by)], row.batch_id, last.pt, last.k, last.capped))
            yield pd.DataFrame(out, columns=[*by, "batch_id", "raw", "k", "capped"])

    found = dealt.repartition(*by, "span").sortWithinPartitions(*by, "span", "batch_id").mapInPandas(run, schema)
    so_far = F.max("raw").over(Window.partitionBy(*by).orderBy("batch_id"))  # a row a batch: at most MOST_BATCHES of plans.pacing
    return found.select(*by, "batch_id", so_far.alias("pt"), "k", "capped")


def sketched(df: DataFrame, by: list[str], p: float = 5.0, k: int = 200) -> DataFrame:
    """(by..., batch_id, pctl): batch percentiles from mergeable sketches of a fixed size instead of exact histograms."""
    return df.groupBy(*by, "batch_id").agg(F.expr(f"kll_sketch_get_quantile_bigint(kll_sketch_agg_bigint(ts, {k}), {p / 100}D)").alias("pctl"))


def batch_statistics(df: DataFrame, by: list[str], p: float = 5.0) -> DataFrame:
    """(by..., batch_id, n, pctl, mean) of single micro-batches, from their histograms."""
    hist = event_time_hist(df, by)
    w = Window.partitionBy(*by, "batch_id")
    ranked = hist.withColumn("seen", F.sum("n").over(w.orderBy("bin"))).withColumn("rank", F.greatest(F.lit(1), F.ceil(F.sum("n").over(w) * p / 100)))
    return ranked.groupBy(*by, "batch_id").agg(F.sum("n").alias("n"), F.min(F.when(F.col("seen") >= F.col("rank"), F.col("bin"))).alias("pctl"), (F.sum(F.col("bin") * F.col("n")) / F.sum("n")).alias("mean"))


def with_arrival(series: DataFrame, arrived: DataFrame, by: list[str]) -> DataFrame:
    """Adds when each batch had arrived: the clock that delays are measured against."""
    clock = arrived.groupBy(*by, "batch_id").agg(F.max("arrival").alias("clock"), F.count("*").alias("rows"))
    return series.join(clock, [*by, "batch_id"])


def pt_delay(series: DataFrame, arrived: DataFrame, by: list[str]) -> DataFrame:
    """(by..., hour, delay, k_max, k_mean): how far the estimate is behind the clock, and how many batches a window takes."""
    at = with_arrival(series, arrived, by).where("pt is not null")
    hour = F.floor(F.col("clock") / 3600) % 24
    return at.groupBy(*by, hour.cast("int").alias("hour")).agg(F.round(F.avg(F.col("clock") - F.col("pt")), 3).alias("delay"), F.max("k").alias("k_max"), F.round(F.avg("k"), 3).alias("k_mean"))


def pt_accuracy(arrived: DataFrame, series: DataFrame, by: list[str]) -> DataFrame:
    """(by..., hour, rows, good): tuples of a batch that are not older than the estimate known before it."""
    known = series.select(*by, (F.col("batch_id") + 1).alias("batch_id"), F.col("pt").alias("known"))
    at = arrived.join(known.where("known is not null"), [*by, "batch_id"])
    hour = F.floor(F.col("arrival") / 3600) % 24
    return at.groupBy(*by, hour.cast("int").alias("hour")).agg(F.count("*").alias("rows"), F.sum(F.when(F.col("ts") >= F.col("known"), 1).otherwise(0)).alias("good"))
