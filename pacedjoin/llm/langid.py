"""Language identification by prediction by partial matching over bytes.

Every language has a tree of byte contexts up to a given order, learnt once and then frozen. A byte costs what its
longest known context says; a context that has not seen the byte charges its escape probability and hands on to the
next shorter one, down to 256 equal bytes. The language with the shortest code for the whole text is predicted.

At fitting time the cost of every byte string that any language has seen is resolved for all languages at once, so
that scoring is one table look-up for most bytes and goes down the orders only for the rest.

Learning uses a bounded sample: about ``rows_per_language`` labelled texts of each language, drawn by a hash of the
text, none longer than ``longest_sample`` characters. Prediction covers every whole text. A text that is null, empty or
without a letter is ``und`` with score 0, as is every text if no language could be learnt. Rows keep their number and
extra columns don't matter; repeated rows get equal results."""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import ASCII_LOWER, slices, texts

UNDETERMINED = "und"
CHUNK = 1 << 17
MIX = np.uint64(0x9E3779B97F4A7C15)


def grams(data: np.ndarray, order: int) -> np.ndarray:
    """For each position, the ``order`` bytes before it and its own, as one number."""
    out = np.zeros(len(data), np.uint64)
    for j in range(order, -1, -1):
        out <<= np.uint64(8)
        out[j:] |= data[: len(data) - j] if j else data
    return out


class Slots:
    """From numbers to rows: open addressing, so that a look-up is about one read whatever the table's size."""

    def __init__(self, keys: np.ndarray):
        self.bits = max(8, int(np.ceil(np.log2(max(1, len(keys)) * 3))))
        self.key, self.row = np.zeros(1 << self.bits, np.uint64), np.full(1 << self.bits, -1, np.int32)
        left, step = np.arange(len(keys), dtype=np.int32), 0
        while len(left):
            at = self.home(keys[left], step)
            free = self.row[at] < 0
            self.row[at[free]] = left[free]  # of several for one slot the last stays
            won = self.row[at] == left
            self.key[at[won]] = keys[left[won]]
            left, step = left[~won], step + 1

    def home(self, keys: np.ndarray, step: int) -> np.ndarray:
        return (((keys * MIX) >> np.uint64(64 - self.bits)) + np.uint64(step)).astype(np.int64) & ((1 << self.bits) - 1)

    def __call__(self, keys: np.ndarray) -> np.ndarray:
        """The row of each, or -1."""
        at = self.home(keys, 0)
        out = self.row[at]
        open_ = np.flatnonzero((out >= 0) & (self.key[at] != keys))
        step = 1
        while len(open_):
            at = self.home(keys[open_], step)
            row = self.row[at]
            done = (row < 0) | (self.key[at] == keys[open_])
            out[open_[done]] = row[done]
            open_, step = open_[~done], step + 1
        return out


@dataclass
class ContextTrees:
    """``cost[k]``: bits of each known string of k + 1 bytes by language; ``escape[k]``: what leaving a context of k bytes costs."""

    languages: list[str]
    order: int
    known: list[np.ndarray]
    cost: list[np.ndarray]
    contexts: list[np.ndarray]
    escape: list[np.ndarray]

    def __post_init__(self):
        self.slots = None

    def __getstate__(self):
        return self.__dict__ | {"slots": None}

    @classmethod
    def fit(cls, samples: dict[str, list[bytes]], order: int = 4) -> ContextTrees:
        languages = sorted(samples)
        n = len(languages)
        known, cost, contexts, escape = [], [], [], []
        data = [np.frombuffer(b"".join(b"\n" * order + t.translate(ASCII_LOWER) for t in samples[x]), np.uint8) for x in languages]
        for k in range(order + 1):
            counted = [np.unique(grams(d, k)[k:], return_counts=True) for d in data]
            keys = np.unique(np.concatenate([g for g, _ in counted]))
            if k == 0:
                keys = np.arange(256, dtype=np.uint64)
            above = np.unique(keys >> np.uint64(8))
            if k:
                shorter = np.searchsorted(known[-1], keys & np.uint64((1 << 8 * k) - 1))
                found = known[-1][np.minimum(shorter, len(known[-1]) - 1)] == keys & np.uint64((1 << 8 * k) - 1)
                base = np.where(found[:, None], cost[-1][np.minimum(shorter, len(known[-1]) - 1)], 8.0 + np.float32(8))
            else:
                base = np.full((256, n), 8.0)
            mine, out_of = base.copy(), np.zeros((len(above), n))
            for i, (g, c) in enumerate(counted):
                ctx, first, kinds = np.unique(g >> np.uint64(8), return_index=True, return_counts=True)
                total = np.add.reduceat(c, first) if len(g) else np.zeros(0)
                at = np.searchsorted(above, ctx)
                out_of[at, i] = -np.log2(kinds / (total + kinds))
                mine[:, i] += out_of[np.searchsorted(above, keys >> np.uint64(8)), i]
                mine[np.searchsorted(keys, g), i] = -np.log2(c / (total + kinds)[np.searchsorted(ctx, g >> np.uint64(8))])
            known.append(keys)
            cost.append(mine.astype(np.float32))
            contexts.append(above)
            escape.append(out_of.astype(np.float32))
        return cls(languages, order, known, cost, contexts, escape)

    def bits(self, pieces: list[bytes]) -> np.ndarray:
        """Code length of each piece by language, not counting its first ``order`` bytes, which only give context."""
        if self.slots is None:
            self.slots = [(Slots(g), Slots(c)) for g, c in zip(self.known, self.contexts, strict=True)]
        data = np.frombuffer(b"".join(pieces), np.uint8)
        sizes = np.array([len(p) for p in pieces])
        starts = np.cumsum(sizes) - sizes
        full = grams(data, self.order)
        total = np.zeros((len(data), len(self.languages)), np.float32)
        open_ = np.ones(len(data), bool)
        for j in range(self.order):
            open_[starts + j] = False
        at = np.flatnonzero(open_)
        for k in range(self.order, -1, -1):
            g = full[at] & np.uint64((1 << 8 * (k + 1)) - 1)
            row = self.slots[k][0](g)
            hit = row >= 0
            total[at[hit]] += self.cost[k][row[hit]]
            at, g = at[~hit], g[~hit]
            if not len(at):
                break
            row = self.slots[k][1](g >> np.uint64(8))
            hit = row >= 0
            total[at[hit]] += self.escape[k][row[hit]]
        return np.add.reduceat(total, starts, axis=0, dtype=np.float64)

    def code_lengths(self, batch: list[bytes | None]) -> np.ndarray:
        """Bits of whole texts, a row for each text and a column for each language."""
        out, held, owner = np.zeros((len(batch), len(self.languages))), [], []

        def settle():
            np.add.at(out, owner, self.bits(held))
            held.clear()
            owner.clear()

        size = 0
        for i, text in enumerate(batch):
            data = b"\n" * self.order + (text or b"").translate(ASCII_LOWER)
            for at in range(0, len(data) - self.order, CHUNK):
                held.append(data[at : at + CHUNK + self.order])
                owner.append(i)
                size += len(held[-1])
                if size >= CHUNK:
                    settle()
                    size = 0
        if held:
            settle()
        return out

    def predict(self, batch: list[bytes | None]) -> list[tuple[str, float]]:
        bits = self.code_lengths(batch) if self.languages else np.zeros((len(batch), 0))
        return [self.choose(b) if self.languages and has_letter(t) else (UNDETERMINED, 0.0) for t, b in zip(batch, bits, strict=True)]

    def choose(self, bits: np.ndarray) -> tuple[str, float]:
        best = int(np.argmin(bits))
        return self.languages[best], float(1 / np.exp2(np.maximum(bits[best] - bits, -1000.0)).sum())


def has_letter(text: bytes | None, ascii_letter=re.compile(rb"[A-Za-z]")) -> bool:
    return bool(text) and (bool(ascii_letter.search(text)) or any(map(str.isalpha, text.decode("utf-8", "replace"))))


def fit(labelled: DataFrame, order: int = 4, rows_per_language: int = 300, longest_sample: int = 100_000) -> ContextTrees:
    """From columns ``text`` and ``lang``: rows with either null are left out."""
    rows = labelled.where("text is not null and lang is not null and length(text) > 0").where(F.length("text") <= longest_sample)
    counts = {r["lang"]: r["n"] for r in rows.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    if not counts:
        return ContextTrees([], order, [], [], [], [])
    share = F.create_map(*[F.lit(x) for lang, n in counts.items() for x in (lang, min(1.0, rows_per_language / n))])
    drawn = rows.where(F.pmod(F.xxhash64("text"), F.lit(1 << 20)) < F.element_at(share, F.col("lang")) * (1 << 20))
    samples: dict[str, list[bytes]] = {}
    for r in drawn.select("lang", "text").sort("lang", "text").toLocalIterator():
        samples.setdefault(r["lang"], []).append(r["text"].encode())
    return ContextTrees.fit(samples, order)


def identify(docs: DataFrame, model: ContextTrees, keep: list[str]) -> DataFrame:
    """``keep`` columns of every row with ``lang_pred`` and ``score`` added (they replace columns of those names)."""
    kept = docs.select(*(c for c in keep if c not in ("lang_pred", "score")), F.col("text").alias("__text"))
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in kept.schema if f.name != "__text")
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            found = shared.value.predict(texts(b.column(b.num_columns - 1)))
            yield pa.RecordBatch.from_arrays([*b.columns[:-1], pa.array([x for x, _ in found], pa.string()), pa.array([x for _, x in found], pa.float64())], names=[*b.schema.names[:-1], "lang_pred", "score"])

    return kept.mapInArrow(run, schema + ", lang_pred string, score double")
