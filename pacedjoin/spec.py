"""What a join of two streams is: keys, event times, window bounds, output kind, and the policies around it."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

MICRO = 1_000_000


@dataclass(frozen=True)
class WindowBounds:
    """Seconds around a left event time, closed at both ends; either may be negative."""

    lower: int
    upper: int

    def __post_init__(self):
        if self.lower > self.upper:
            raise ValueError(f"lower bound {self.lower} is above upper bound {self.upper}")

    @property
    def width(self) -> int:
        return self.upper - self.lower

    def mirrored(self) -> WindowBounds:
        return WindowBounds(-self.upper, -self.lower)


@dataclass(frozen=True)
class Marks:
    """How far each stream has progressed in event time (seconds), None before the first estimate."""

    left_pt: int | None = None
    right_pt: int | None = None


@dataclass(frozen=True)
class JoinSpec:
    """``emit``: ``all`` matches of a left tuple or a ``single`` one, chosen by ``pick``; times in columns that are timestamps or seconds."""

    key: tuple[str, ...]
    bounds: WindowBounds
    left_ts: str = "ts"
    right_ts: str = "ts"
    left_id: str = "id"
    right_id: str = "id"
    how: str = "inner"
    emit: str = "all"
    pick: str | Callable[[Column, Column], Column] = "first_arrival"
    key_cap_left: int | None = None
    key_cap_right: int | None = None
    percentile: float = 5.0
    slack: int = 0
    options: dict = field(default_factory=dict, hash=False)

    def __post_init__(self):
        if not self.key:
            raise ValueError("a join needs an equality key")
        if self.how not in ("inner", "left_outer", "right_outer", "left_semi", "left_anti"):
            raise ValueError(f"unknown kind of join {self.how!r}")
        if self.emit not in ("all", "single"):
            raise ValueError(f"emit is all or single, not {self.emit!r}")


def seconds(df: DataFrame, column: str) -> Column:
    """Event time as whole seconds, whatever the session's time zone for times without one; numbers are taken as seconds."""
    kind = df.schema[column].dataType
    if isinstance(kind, T.NumericType):
        return F.col(column).cast("long")
    if isinstance(kind, T.TimestampNTZType):
        return F.expr(f"timestampdiff(SECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', `{column}`)")
    return F.unix_seconds(F.col(column).cast("timestamp"))
