"""Streaming source that reads two topics at the pace their progress allows, for as long as they grow.

Planning happens on the driver once per micro-batch, from what has come to the manifests since: the estimates decide which side
advances. Steps follow from the segments' order alone, so a replayed batch reads the same rows and a restarted reader plans the
same steps; where an idle side was moved on, that is in the offset. Each row carries the marks that stood before its step, and
a carrier time that Spark's watermark follows: the least of both marks, aligned."""

from __future__ import annotations

import json
import time
from collections.abc import Iterator

from pyspark.sql.datasource import DataSource, DataSourceStreamReader, InputPartition

from ..functions.progress import AdaptivePT, Percentile
from ..plans.pacing import Pacer
from ..service.monitor import IdlePolicy
from .bus import folder

SCHEMA = "key string, side int, id long, ts long, seq long, step long, left_before long, right_before long, carrier timestamp"
END = 4_102_444_800  # after every event: the carrier when both logs are read


class Slice(InputPartition):
    def __init__(self, path: str, batch: int, side: int, step: int, left: int | None, right: int | None, carrier: int):
        self.path, self.batch, self.side, self.step, self.left, self.right, self.carrier = path, batch, side, step, left, right, carrier


class Pack(InputPartition):
    """Slices of one side and folder, read by one task."""

    def __init__(self, slices: list[Slice]):
        self.path, self.slices = slices[0].path, slices


class NewSegments:
    """What has come to the topics' manifests since the last look: each manifest file is read once."""

    def __init__(self, paths: tuple[str, str]):
        self.paths, self.seen, self.end = paths, (set(), set()), [False, False]

    def ended(self, side: int) -> bool:
        return self.end[side]

    def __call__(self, side: int) -> Iterator[tuple[int, dict[int, int]]]:
        import pyarrow.fs as fs

        system, path = fs.FileSystem.from_uri(f"{self.paths[side]}/manifest")
        for f in sorted(system.get_file_info(fs.FileSelector(path, allow_not_found=True)), key=lambda f: f.path):
            if f.path in self.seen[side] or not f.base_name.startswith("part-"):
                continue
            self.seen[side].add(f.path)
            with system.open_input_stream(f.path) as lines:
                for line in lines.read().decode().splitlines():
                    d = json.loads(line)
                    if "end" in d:
                        self.end[side] = True
                    else:
                        yield d["batch_id"], {int(k): v for k, v in d["histogram"].items()}


class PacedReader(DataSourceStreamReader):
    """Options: left, right (topic folders), upper, p, windows, k_max, slack, steps (how many steps a micro-batch takes), idle (seconds after
    which a side without data counts as progressing with the clock; never if not given), rows (where more steps wait, a micro-batch
    takes those that hold so many rows together; else never more than ``steps``). ``segments`` reads the manifests' new files; tests
    give their own."""

    def __init__(self, options: dict, segments=None, clock=time.monotonic):
        self.paths = (options["left"], options["right"])
        p, self.upper = float(options.get("p", 5)), int(options["upper"])
        make = lambda: AdaptivePT(Percentile(p), int(options.get("windows", 5)), int(options.get("k_max", 100)))
        self.machines, self.pacer = (make(), make()), Pacer(self.upper, int(options.get("slack", 0)))
        self.segments, self.clock = segments or NewSegments(self.paths), clock
        self.policy = IdlePolicy(int(options["idle"])) if options.get("idle") else None
        self.heard, self.moved, self.held = [clock(), clock()], [], ({}, {})
        self.ledger: list[tuple] = []
        self.rows, self.sizes = int(options.get("rows", 0)), ({}, {})
        self.stride, self.at, self.next = int(options.get("steps", 8)), 0, [None, None]

    def __getstate__(self) -> dict:
        return {}  # tasks read slices, which say all they need

    def read_on(self, upto: int) -> None:
        """Steps as far as the segments there are allow, up to a number."""
        for side in (0, 1):
            for batch, histogram in self.segments(side):
                self.held[side][batch] = histogram
                self.sizes[side][batch] = sum(histogram.values())
                self.heard[side] = self.clock()
            for batch in sorted(self.held[side]):
                if self.next[side] is not None and batch != self.next[side] and not self.segments.ended(side):
                    break  # one before it has still to come
                self.next[side] = batch + 1
                state = self.machines[side].push(h) if (h := self.held[side].pop(batch)) else self.machines[side].last
                self.pacer.feed(side, batch, None if state.pt is None else int(state.pt), state.k)
            if self.segments.ended(side) and not self.held[side]:
                self.pacer.close(side)
        while len(self.ledger) < upto:
            for step, side, pt in self.moved:
                if step == len(self.ledger):
                    self.pacer.idle(side, pt)
            row = self.pacer.step()
            if row is None:
                break
            self.ledger.append(row)

    def over(self) -> bool:
        return all(self.pacer.closed) and not any(self.pacer.queues)

    def initialOffset(self) -> dict:
        return {"step": 0, "moved": []}

    def ahead(self) -> int:
        """How far the next micro-batch goes. What is planned beyond it stays as it is: steps follow from the segments alone."""
        upto = self.at + self.stride
        self.read_on(max(upto, self.at + self.rows))  # a step counts as a row at least
        held = 0
        for i in range(self.at, min(len(self.ledger), self.at + self.rows)):
            held += max(1, sum(self.sizes[side].get(batch, 0) for side, batch in enumerate(self.ledger[i][1:3]) if batch is not None))
            if held > self.rows:
                break
            upto = max(upto, i + 1)
        return upto

    def latestOffset(self) -> dict:
        upto = self.ahead()
        if self.policy and len(self.ledger) == self.at:
            for side in self.pacer.waits():
                mark = (self.pacer.marks.left_pt, self.pacer.marks.right_pt)[side]
                on = self.policy.progress(mark, self.clock() - self.heard[side])
                if mark is not None and on > mark:
                    self.moved.append([len(self.ledger), side, int(on)])
            upto = self.ahead()
        self.at = min(max(upto, self.at + self.stride), len(self.ledger) + (self.over() and upto >= len(self.ledger)))
        return {"step": self.at, "moved": self.moved}

    def carrier(self, left: int | None, right: int | None) -> int:
        return 1 if left is None or right is None else max(1, min(left, right - self.upper))  # what is not above the first watermark, 0, would count as late

    def partitions(self, start: dict, end: dict) -> list[Slice]:
        self.at = max(self.at, end["step"])  # after a restart this comes before the next latestOffset
        self.moved = max(self.moved, end.get("moved", []), key=len)
        self.read_on(end["step"])
        out = []
        for i in range(start["step"], min(end["step"], len(self.ledger))):
            step, lb, rb, *_ = self.ledger[i]
            left, right = (None, None) if i == 0 else self.ledger[i - 1][3:5]
            for side, batch in ((1, lb), (0, rb)):
                if batch is not None:
                    out.append(Slice(folder(self.paths[1 - side], batch), batch, side, step, left, right, self.carrier(left, right)))
        if end["step"] > len(self.ledger) >= start["step"]:
            out.append(Slice("", -1, -1, len(self.ledger) + 1, None, None, END))
        if not self.rows:
            return out
        packs: dict[tuple, list[Slice]] = {}
        for s in out:
            packs.setdefault((s.side, s.path), []).append(s)
        return [Pack(slices) for slices in packs.values()]

    def read(self, part: Slice | Pack) -> Iterator:
        import datetime

        import pyarrow.dataset as ds
        import pyarrow.fs as fs

        slices = {s.batch: (s, datetime.datetime.fromtimestamp(s.carrier, datetime.UTC)) for s in (part.slices if isinstance(part, Pack) else [part])}
        if -1 in slices:
            s, carrier = slices[-1]
            yield (None, -1, None, None, None, s.step, None, None, carrier)  # lets the tail close
            return
        system, path = fs.FileSystem.from_uri(part.path)
        for b in ds.dataset(path, filesystem=system, format="parquet").to_batches(columns=["batch_id", "key", "id", "ts", "seq"], filter=ds.field("batch_id").isin(list(slices))):
            for batch, key, i, ts, seq in zip(*(c.to_pylist() for c in b.columns), strict=True):
                s, carrier = slices[batch]
                yield (key, s.side, i, ts, seq, s.step, s.left, s.right, carrier)

    def commit(self, end: dict) -> None:
        pass

    def stop(self) -> None:
        pass


class PacedBus(DataSource):
    @classmethod
    def name(cls) -> str:
        return "paced_bus"

    def schema(self) -> str:
        return SCHEMA

    def streamReader(self, schema) -> PacedReader:
        return PacedReader(dict(self.options))
