"""The live join: one state per key, fed by the paced source.

A pair is decided when its second tuple arrives, with the marks that tuple carries, by the same rule as the replay; timers on the
carrier's watermark only emit what is final and drop what can match no more. So rows equal the replay's whatever the
watermark's lag, and state is bounded by the window and the pace."""

from __future__ import annotations

import uuid
from collections.abc import Iterator
from itertools import groupby

from pyspark.sql import DataFrame, Row, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from ..service.recovery import shared_dir
from ..sources.bus import write_topic
from ..sources.paced_bus import PacedBus
from ..spec import JoinSpec

OUT = "l_id long, r_id long"
ROCKS = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"


class PacedJoinProcessor(StatefulProcessor):
    """``right``: tuples of the key that may still match; ``waiting``: left tuples whose window is open. Both are in order of arrival, and the
    work of a step is in the order that :mod:`pacedjoin.operators.fold` fixes. Each call to the state goes to the JVM and back, so
    one list holds both, and the key's one timer is known from it."""

    def __init__(self, spec: JoinSpec):
        self.lower, self.upper, self.outer, self.single = spec.bounds.lower, spec.bounds.upper, spec.how == "left_outer", spec.emit == "single"
        self.caps = spec.key_cap_left, spec.key_cap_right

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.handle = handle
        self.state = handle.getListState("held", "side int, id long, ts long, step long, hit boolean")

    def held(self) -> tuple[list, list]:
        rows = list(self.state.get())
        return [[r[1], r[2], r[3]] for r in rows if r[0] == 0], [[w[1], w[2], w[3], w[4]] for w in rows if w[0] == 1]

    def handleInputRows(self, key, rows, timerValues) -> Iterator[Row]:
        right, waiting = self.held()
        had, timer = bool(right or waiting), self.due(right, waiting)
        for step, rows in groupby(sorted(rows, key=lambda r: (r.step, r.side, r.seq)), key=lambda r: r.step):
            rows = list(rows)
            left_before, right_before = rows[0].left_before, rows[0].right_before
            # What the marks before this step trimmed and closed.
            if left_before is not None:
                right = [r for r in right if r[1] >= left_before + self.lower]
            if right_before is not None:
                yield from self.ended([w for w in waiting if w[1] + self.upper <= right_before])
                waiting = [w for w in waiting if w[1] + self.upper > right_before]
            fresh = [[r.id, r.ts, step] for r in rows if r.side == 0]
            for r in fresh:
                right.append(r)
                if self.caps[1] and len(right) > self.caps[1]:
                    right.pop(0)
            fresh = [r for r in fresh if any(r is x for x in right)] if self.caps[1] else fresh
            come = []
            for row in (r for r in rows if r.side == 1):
                hits = [i for i, ts, _ in right if row.ts + self.lower <= ts <= row.ts + self.upper]
                yield from (Row(l_id=row.id, r_id=i) for i in (hits[:1] if self.single else hits))
                if not (hits and self.single):
                    come.append([row.id, row.ts, step, bool(hits)])
            for w in list(waiting):
                hits = [i for i, ts, _ in fresh if w[1] + self.lower <= ts <= w[1] + self.upper]
                w[3] = w[3] or bool(hits)
                yield from (Row(l_id=w[0], r_id=i) for i in (hits[:1] if self.single else hits))
                if hits and self.single:
                    waiting.remove(w)
            for w in come:
                waiting.append(w)
                if self.caps[0] and len(waiting) > self.caps[0]:
                    yield from self.ended([waiting.pop(0)])
        self.keep(right, waiting, had, timer)

    def ended(self, rows: list) -> Iterator[Row]:
        if self.outer:
            yield from (Row(l_id=w[0], r_id=None) for w in rows if not w[3])

    def due(self, right: list, waiting: list) -> int | None:
        """When the timer of a key with these rows fires: the aligned horizon at which the first is done with."""
        return min([w[1] for w in waiting] + [r[1] - self.lower for r in right]) * 1000 + 1 if right or waiting else None

    def keep(self, right: list, waiting: list, had: bool, timer: int | None) -> None:
        """``had``: whether there was any state before; ``timer``: the one that still stands."""
        if right or waiting:
            self.state.put([(0, *r, False) for r in right] + [(1, *w) for w in waiting])
        elif had:
            self.state.clear()
        due = self.due(right, waiting)
        if timer is not None and timer != due:
            self.handle.deleteTimer(timer)
        if due is not None and timer != due:
            self.handle.registerTimer(due)

    def handleExpiredTimer(self, key, timerValues, expiredTimerInfo) -> Iterator[Row]:
        horizon = timerValues.getCurrentWatermarkInMs() // 1000
        right, waiting = self.held()
        yield from self.ended([w for w in waiting if w[1] <= horizon])
        self.keep([r for r in right if r[1] - self.lower > horizon], [w for w in waiting if w[1] > horizon], True, None)  # a timer that fired is gone

    def close(self) -> None:
        pass


def live_flow(spark: SparkSession, root: str, spec: JoinSpec, steps: int = 16, idle: int | None = None, rows: int | None = None) -> DataFrame:
    """The streaming join of the topics ``left`` and ``right`` under ``root``: (l_id, r_id), in append mode. Tuples without a key or time never
    reach a key's state: left outer gives their rows beside it."""
    if spec.how not in ("inner", "left_outer"):
        raise ValueError(f"a live join can't be {spec.how}")
    spark.dataSource.register(PacedBus)
    source = spark.readStream.format("paced_bus").option("left", f"{root}/left").option("right", f"{root}/right").option("upper", spec.bounds.upper).option("p", spec.percentile).option("slack", spec.slack).option("steps", steps)
    for name, value in (("idle", idle), ("rows", rows)):
        source = source.option(name, value) if value else source
    keyed = source.load().withColumn("key", F.when(F.col("ts").isNotNull(), F.col("key"))).withColumn("key", F.coalesce("key", F.lit(""))).withWatermark("carrier", "1 millisecond")
    return keyed.where("side >= 0 or key = ''").groupBy("key").transformWithState(PacedGuard(spec), OUT, "Append", "eventTime")


def started(spark: SparkSession, root: str, spec: JoinSpec, **options):
    """The running query, which writes to ``out`` under ``root`` and goes on from its checkpoint there."""
    before = spark.conf.get("spark.sql.streaming.stateStore.providerClass", None)
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", ROCKS)
    try:
        flow = live_flow(spark, root, spec, **options)
        return flow.writeStream.format("parquet").option("path", f"{root}/out").option("checkpointLocation", f"{root}/checkpoint").trigger(processingTime="0 seconds").start()
    finally:
        if before is None:
            spark.conf.unset("spark.sql.streaming.stateStore.providerClass")
        else:
            spark.conf.set("spark.sql.streaming.stateStore.providerClass", before)


#: Rows of a micro-batch where a log is read that is there already.
BACKLOG_ROWS = 200_000


def live_join(spark: SparkSession, left: DataFrame, right: DataFrame, spec: JoinSpec, steps: int = 16) -> DataFrame:
    """Both finished logs as topics, read at their pace and joined live until they end; (l_id, r_id) of what was written."""
    root = f"{shared_dir(spark)}/live-{uuid.uuid4().hex}"
    for name, df in (("left", left), ("right", right)):
        write_topic(df, f"{root}/{name}", spec.key)
    run = started(spark, root, spec, steps=steps, rows=BACKLOG_ROWS)
    run.processAllAvailable()
    run.stop()
    return spark.read.schema(OUT).parquet(f"{root}/out")


class PacedGuard(PacedJoinProcessor):
    """Rows of the reserved empty key: the end marker, and tuples without a key, which match nothing."""

    def handleInputRows(self, key, rows, timerValues) -> Iterator[Row]:
        if key[0] == "":
            for row in rows:
                if row.side == 1 and self.outer:
                    yield Row(l_id=row.id, r_id=None)
            return
        yield from super().handleInputRows(key, rows, timerValues)
