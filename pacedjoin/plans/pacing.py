"""Which stream to admit next: estimates are kept at left_pt + upper = right_pt, within some slack.

Estimates depend on each stream's own batches only, so pacing is a merge of two non-decreasing series into a ledger of steps,
a row per step, small whatever the streams hold."""

from __future__ import annotations

from collections import deque
from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..spec import JoinSpec, Marks

#: Ledgers are kept on the driver; beyond this many micro-batches a side, batches should be larger.
MOST_BATCHES = 2_000_000


@dataclass(frozen=True)
class Admission:
    left: bool
    right: bool


def misalignment(marks: Marks, upper: int) -> int:
    return marks.right_pt - marks.left_pt - upper


def decide(marks: Marks, upper: int, slack: int = 0) -> Admission:
    """Never pauses both: the right stream opens, the left one follows, then the one that is behind runs."""
    if marks.right_pt is None:
        return Admission(False, True)
    if marks.left_pt is None:
        return Admission(True, False)
    gap = misalignment(marks, upper)
    return Admission(gap >= 0, gap <= slack)


LEDGER = "step long, left_batch long, right_batch long, left_pt long, right_pt long, k_left int, k_right int, paused string"
Series = Sequence[tuple[int, int | None, int]]  # batch, estimate after it, k


class Pacer:
    """Steps one after the other as the streams' estimates come in. A step waits for data of each side that it admits and whose
    log goes on; a log that is closed and read to its end no longer holds the other back."""

    def __init__(self, upper: int, slack: int = 0, paced: bool = True):
        self.upper, self.slack, self.paced = upper, slack, paced
        self.queues: tuple[deque, deque] = (deque(), deque())
        self.closed, self.marks, self.ks, self.number = [False, False], Marks(), [0, 0], 0

    def feed(self, side: int, batch: int, pt: int | None, k: int) -> None:
        """The next micro-batch of a side (0 left, 1 right), with the estimate after it."""
        self.queues[side].append((batch, pt, k))

    def close(self, side: int) -> None:
        self.closed[side] = True

    def idle(self, side: int, pt: int) -> None:
        """A side without data has progressed all the same, by what its idle policy says."""
        left, right = self.marks.left_pt, self.marks.right_pt
        self.marks = Marks(max(left or pt, pt), right) if side == 0 else Marks(left, max(right or pt, pt))

    def admitted(self) -> Admission:
        return decide(self.marks, self.upper, self.slack) if self.paced else Admission(True, True)

    def waits(self) -> list[int]:
        """The sides whose data the next step waits for."""
        go = self.admitted()
        return [side for side, on in enumerate((go.left, go.right)) if on and not self.queues[side] and not self.closed[side]]

    def step(self) -> tuple | None:
        """A row of the ledger, or None if it waits or both logs are read."""
        has = [bool(q) for q in self.queues]
        if self.waits() or not any(has):
            return None
        go = self.admitted()
        run = [go.left and has[0], go.right and has[1]]
        if not any(run):
            if not all(x or c for x, c in zip(has, self.closed, strict=True)):
                return None
            run = has
        self.number += 1
        batches, pts = [None, None], [self.marks.left_pt, self.marks.right_pt]
        for side in (0, 1):
            if run[side]:
                batches[side], pt, self.ks[side] = self.queues[side].popleft()
                pts[side] = pt if pts[side] is None or pt is None else max(pt, pts[side])
        self.marks = Marks(*pts)
        return (self.number, *batches, *pts, *self.ks, "none" if all(run) else "right" if run[0] else "left")


def interleave(left: Series, right: Series, upper: int, slack: int = 0, paced: bool = True) -> list[tuple]:
    """All steps of two finished logs."""
    pacer, out = Pacer(upper, slack, paced), []
    for side, series in enumerate((left, right)):
        for row in series:
            pacer.feed(side, *row)
        pacer.close(side)
    while (row := pacer.step()) is not None:
        out.append(row)
    return out


def collected(series: DataFrame) -> Series:
    rows = series.select("batch_id", F.floor("pt").cast("long").alias("pt"), "k").sort("batch_id").limit(MOST_BATCHES + 1).collect()
    if len(rows) > MOST_BATCHES:
        raise ValueError("too many micro-batches for one ledger; make them larger")
    return [tuple(r) for r in rows]


def ledger(spark: SparkSession, left: DataFrame, right: DataFrame, spec: JoinSpec, paced: bool = True) -> DataFrame:
    """From the two streams' series (batch_id, pt, k)."""
    return spark.createDataFrame(interleave(collected(left), collected(right), spec.bounds.upper, spec.slack, paced), LEDGER)


def pauses(steps: DataFrame) -> DataFrame:
    return steps.groupBy("paused").agg(F.count("*").alias("steps"))


def min_success(p: float) -> float:
    """Least share of matches found when both estimates are exact p-percentiles: neither tuple late."""
    return (1 - p / 100) ** 2
