"""What running joins export: throughput, state, progress, and alarms on them; and streams that fall silent."""

from __future__ import annotations

import json
from collections import deque
from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.streaming import StreamingQueryListener

METRICS = "query string, batch long, input_rows long, rows_per_second double, state_rows long, state_bytes long, watermark string"


class MetricsListener(StreamingQueryListener):
    """Keeps the newest ``keep`` progress reports and calls alarms on each."""

    def __init__(self, keep: int = 10_000):
        self.rows: deque[tuple] = deque(maxlen=keep)
        self.alarms: list[tuple[str, Callable[[dict], bool]]] = []
        self.raised: list[tuple[str, int]] = []

    def alarm(self, name: str, condition: Callable[[dict], bool]) -> None:
        self.alarms.append((name, condition))

    def onQueryStarted(self, event) -> None:
        pass

    def onQueryIdle(self, event) -> None:
        pass

    def onQueryTerminated(self, event) -> None:
        pass

    def onQueryProgress(self, event) -> None:
        self.take(json.loads(event.progress.json))

    def take(self, p: dict) -> None:
        state = p.get("stateOperators") or []
        row = (p.get("name") or p["id"], p["batchId"], p.get("numInputRows", 0), float(p.get("processedRowsPerSecond") or 0.0), sum(s.get("numRowsTotal", 0) for s in state), sum(s.get("memoryUsedBytes", 0) for s in state), (p.get("eventTime") or {}).get("watermark"))
        self.rows.append(row)
        named = dict(zip((c.split()[0] for c in METRICS.split(", ")), row, strict=True))
        self.raised += [(name, row[1]) for name, condition in self.alarms if condition(named)]

    def table(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(list(self.rows), METRICS)


@dataclass
class IdlePolicy:
    """A log that has ended no longer holds the other back; a live one that is silent for ``timeout`` seconds counts as having
    progressed by the time since."""

    timeout: int = 60
    seen: dict = field(default_factory=dict)

    def estimate(self, side: str, pt: int | None, now: int, arrived: bool, ended: bool = False) -> float | None:
        if ended:
            return float("inf")
        if arrived or side not in self.seen:
            self.seen[side] = now
        return self.progress(pt, now - self.seen[side])

    def progress(self, pt: int | None, silent: float) -> float | None:
        """The estimate of a side that has been silent for so many seconds."""
        return pt if pt is None or silent < self.timeout else pt + silent
