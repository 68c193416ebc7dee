"""Benchmark passages in documents, by the q-gram lemma and banded alignment.

An item is cut into overlapping probes. A region that matches a probe of m characters with at most k edits shares at least
m - q + 1 - k q of its character q-grams, on diagonals that differ by at most k. So a document is scanned once for q-grams
of any probe; only where enough of them lie together are they counted by probe in overlapping bands of diagonals, and only
bands that meet the bound are aligned, within the band. Comparison is on text with A-Z and the Latin capitals U+00C0 to
U+00DE lower-cased and each white space (space, tab to carriage return) made one space.

Probes are sent to all tasks; where the items hold more than ``most_chars`` characters, they go in parts of that size, one pass over
the documents each, whose result is written before the next part comes: so driver and tasks hold the probes of one part. Of a
passage of an item only, at least a probe's length and a half (``size`` characters, half of them apart) is always met;
shorter ones are met if they hold a whole probe. Null texts and items match nothing, items under ``least`` characters match
nothing, items with a null id are one item, rows keep their number, repeated rows get equal results, and a column named
``leaks`` is replaced."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import ASCII_LOWER, dropped, slices, texts, written

Q, BITS = 8, 22
LEAKS = "array<struct<item_id: long, start: long, edits: int, probes: int>>"
FOUND = pa.list_(pa.struct([("item_id", pa.int64()), ("start", pa.int64()), ("edits", pa.int32()), ("probes", pa.int32())]))


def normal(text: bytes | None) -> np.ndarray:
    """Code points."""
    data = b" ".join((text or b"").translate(ASCII_LOWER).split())
    points = np.frombuffer(data.decode("utf-8", "replace").encode("utf-32-le"), np.uint32)
    if b"\xc3" in data:  # Latin letters with marks, upper case: U+00C0 to U+00DE
        points = points + np.uint32(32) * (points - np.uint32(0xC0) <= np.uint32(0x1E))
    return points


def grams(points: np.ndarray) -> np.ndarray:
    """A hash for each run of Q = 8 characters, by doubling. Hashes that collide only loosen the bound; alignment decides."""
    if len(points) < Q:
        return np.zeros(0, np.uint32)
    h = points
    for step, factor in ((1, 0x9E3779B1), (2, 0x85EBCA77), (4, 0xC2B2AE3D)):
        new = h[:-step] * np.uint32(factor)
        new += h[step:]
        new ^= new >> np.uint32(15)
        h = new
    h *= np.uint32(0x27D4EB2F)
    return h


@dataclass
class Probes:
    """Probes with their q-grams in one sorted table."""

    item: np.ndarray
    points: list[np.ndarray]
    budget: np.ndarray
    gram: np.ndarray
    owner: np.ndarray
    place: np.ndarray

    @classmethod
    def of(cls, items: list[tuple[int, bytes]], size: int, share: float, least: int) -> Probes:
        item, points = [], []
        for i, text in items:
            p = normal(text)
            if len(p) < least:
                continue
            for at in sorted({*range(0, max(1, len(p) - size + 1), size // 2), max(0, len(p) - size)}):
                item.append(i)
                points.append(p[at : at + size])
        gs = [grams(p) for p in points]
        gram = np.concatenate(gs) if gs else np.zeros(0, np.uint32)
        owner = np.repeat(np.arange(len(gs)), [len(g) for g in gs]) if gs else np.zeros(0, int)
        place = np.concatenate([np.arange(len(g)) for g in gs]) if gs else np.zeros(0, int)
        order = np.argsort(gram, kind="stable")
        return cls(np.array(item, object), points, np.array([int(len(p) * share) for p in points], int), gram[order], owner[order], place[order])

    def __post_init__(self):
        self.mark = None

    def __getstate__(self):
        return {k: v for k, v in self.__dict__.items() if k not in ("need", "width", "fewest", "widest")} | {"mark": None}

    def needed(self, probe: int) -> int:
        """Shared q-grams that the budget leaves at least."""
        return max(1, len(self.points[probe]) - Q + 1 - Q * int(self.budget[probe]))

    def find(self, text: bytes | None) -> list[dict]:
        if not len(self.gram):
            return []
        if self.mark is None:
            self.mark = np.zeros(1 << BITS, bool)
            self.mark[self.gram >> np.uint32(32 - BITS)] = True
            self.need = np.array([self.needed(p) for p in range(len(self.points))])
            self.width = np.maximum(self.budget, 1).astype(np.int64)
            self.fewest = int(self.need.min())
            self.widest = max(len(p) + int(k) for p, k in zip(self.points, self.budget, strict=True))
        doc = normal(text)
        g = grams(doc)
        at = np.flatnonzero(self.mark[g >> np.uint32(32 - BITS)])
        if len(at) < self.fewest:
            return []
        # Positions that have enough others within a probe's reach, on either side.
        reach = np.searchsorted(at, at + self.widest) - np.arange(len(at))
        dense = np.zeros(len(at) + 1, int)
        k = np.flatnonzero(reach >= self.fewest)
        np.add.at(dense, k, 1)
        np.add.at(dense, k + reach[k], -1)
        at = at[np.cumsum(dense[:-1]) > 0]
        if not len(at):
            return []
        left, right = np.searchsorted(self.gram, g[at], "left"), np.searchsorted(self.gram, g[at], "right")
        best: dict[int, list[int]] = {}
        for part in range(0, len(at), 4096):  # bounded memory where frequent q-grams have many owners
            self.bands(doc, at[part : part + 4096 + self.widest], left[part : part + 4096 + self.widest], right[part : part + 4096 + self.widest], best)
        return [{"item_id": i, "start": s, "edits": e, "probes": len(n)} for i, (e, s, n) in sorted(best.items(), key=lambda x: (x[0] is not None, x[0]))]

    def bands(self, doc, at, left, right, best) -> None:
        n = right - left
        row = np.repeat(left - np.cumsum(n) + n, n) + np.arange(n.sum())
        where, probe = np.repeat(at, n), self.owner[row]
        diagonal = where - self.place[row] + 4096  # never negative
        # Bins of the budget's width: two neighbouring ones together are a band that holds any k + 1 neighbouring diagonals, and bands overlap by half.
        keys, c = np.unique(probe.astype(np.int64) << 40 | diagonal // self.width[probe], return_counts=True)
        both = c + np.append(np.where(keys[1:] == keys[:-1] + 1, c[1:], 0), 0)
        enough = both >= self.fewest
        keys, both = keys[enough], both[enough]
        keys = keys[both >= self.need[keys >> 40]]
        counted = [(int(k >> 40), int(k & ((1 << 40) - 1)) * int(self.width[k >> 40]) - 4096, int(self.width[k >> 40])) for k in keys]
        for p, start, w in counted:
            item = self.item[p]
            if item in best and p in best[item][2]:
                continue
            edits = aligned(self.points[p], doc, start - w, start + 3 * w)
            if edits <= self.budget[p]:
                old = best.setdefault(item, [edits, max(0, start), set()])
                old[2].add(p)
                if edits < old[0]:
                    old[0], old[1] = edits, max(0, start)


def aligned(probe: np.ndarray, doc: np.ndarray, low: int, high: int) -> int:
    """Fewest edits between the probe and any stretch of the document, on diagonals low to high."""
    width = high - low + 1
    far, steps = np.int64(1 << 30), np.arange(width)
    padded = np.full(len(probe) + width, 0xFFFFFFFF, np.uint32)
    begin, end = max(low, 0), min(len(doc), low + len(padded))
    if end > begin:
        padded[begin - low : end - low] = doc[begin:end]
    inside = (steps + low >= 0) & (steps + low <= len(doc))
    now = np.where(inside, 0, far)
    for i, x in enumerate(probe):
        new = now + (padded[i : i + width] != x)
        new[:-1] = np.minimum(new[:-1], now[1:] + 1)
        now = np.minimum.accumulate(new - steps) + steps
    return int(now.min())


def matches(docs: DataFrame, benchmark: DataFrame, size: int = 120, share: float = 0.08, least: int = 24, most_chars: int = 1 << 21) -> DataFrame:
    """Every row of ``docs`` (which has ``text``) with ``leaks``: a struct for each item found."""
    items = benchmark.where("text is not null").select(F.col("item_id").cast("long"), "text")
    chars = items.agg(F.coalesce(F.sum(F.length("text")), F.lit(0)).alias("n")).first()["n"]
    parts = max(1, -(-chars // most_chars))
    out = docs.drop("leaks").withColumn("leaks", F.expr(f"cast(array() as {LEAKS})"))
    before = None
    for part in range(parts):
        mine = [(r["item_id"], r["text"].encode()) for r in items.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(parts)) == part).collect()]
        out = screened(out, Probes.of(mine, size, share, least))
        if part < parts - 1:
            out = written(out, "leaks")
            if before is not None:
                dropped(before)
            before = out
    return out


def screened(docs: DataFrame, probes: Probes) -> DataFrame:
    shared = docs.sparkSession.sparkContext.broadcast(probes)
    text = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            found = [(old or []) + shared.value.find(t) for t, old in zip(texts(b.column(text)), b.column(b.num_columns - 1).to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([*b.columns[:-1], pa.array(found, FOUND)], names=b.schema.names)

    return docs.mapInArrow(run, docs.schema)
