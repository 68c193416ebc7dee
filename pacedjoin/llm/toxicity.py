"""Toxic passages by maximum-scoring segments.

Each token scores the log-odds of toxic against other texts under Dirichlet priors: a word's prior is the background
frequency tilted by what its opening bytes say, shorter openings tilting longer ones, and all shrink towards no evidence. A
constant charge makes the expected score of ordinary text negative. One linear scan finds every maximal segment of
positive total; a segment is reported when its expected number of chance occurrences in a text of that length, by the
extreme-value law of segment scores, is at most ``expect``. The best segment's normalised score and the number of
significant ones give the text's probability through a logistic fit.

Learning uses at most about ``labelled_rows`` labelled texts drawn by a hash of the id. Every whole text is scored;
null or empty texts have no segment and get the probability of that. Repeated rows get equal results, labels without a
text and texts without a label are left out of learning, and with no label of either class nothing is toxic."""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import free, slices, texts, words, written

EDGE = b".,;:!?\"'()[]{}<>*#$%&|-_/\\"
MOST_KEPT = 300_000


@dataclass
class Lexicon:
    """Scores of words and stems, the charge per token, and how totals become probabilities."""

    word: dict[bytes, float]
    stems: dict[bytes, float]
    lengths: tuple[int, ...]
    charge: float
    rate: float = 1.0  # of the extreme-value law
    scale: float = 0.1
    weights: tuple[float, float, float] = (-4.0, 0.0, 0.0)
    kept: dict[bytes, float] = field(default_factory=dict)

    def __getstate__(self):
        return self.__dict__ | {"kept": {}}

    def score(self, raw: bytes) -> float:
        w = raw.strip(EDGE)
        s = self.word.get(w)
        if s is None:
            s = self.opening(w)
        return s - self.charge

    def opening(self, w: bytes) -> float:
        """What the longest known opening of a word says."""
        return next((self.stems[w[:n]] for n in reversed(self.lengths) if len(w) > n and w[:n] in self.stems), 0.0)

    def scores(self, text: bytes | None) -> list[float]:
        ws = words(text)
        if len(self.kept) > MOST_KEPT:
            self.kept.clear()
        kept = self.kept
        for w in set(ws).difference(kept):
            kept[w] = self.score(w)
        return list(map(kept.__getitem__, ws))

    def passages(self, text: bytes | None, expect: float) -> tuple[float, list[tuple[int, int, float, float]]]:
        """The best normalised score, and (first token, past the last, score, expected number) of the significant segments."""
        s = self.scores(text)
        found = segments(s)
        if not found:
            return 0.0, []
        base = math.log(max(self.scale * len(s), 1e-9))
        out = [(a, z, x, math.exp(min(50.0, base - self.rate * x))) for a, z, x in found]
        best = self.rate * max(x for _, _, x, _ in out) - base
        return max(0.0, best + 10.0), [p for p in out if p[3] <= expect]

    def probability(self, best: float, significant: int) -> float:
        a, b, c = self.weights
        return 1 / (1 + math.exp(-max(-50.0, min(50.0, a + b * best + c * math.log1p(significant)))))


def segments(scores: list[float]) -> list[tuple[int, int, float]]:
    """All maximal scoring segments (first, past the last, total), in order, in linear time. Only positive tokens open or
    extend one; each candidate remembers the running totals before and after it, and a new one joins back as far as
    that raises its own total."""
    s = np.asarray(scores, float)
    up = np.flatnonzero(s > 0)
    if not len(up):
        return []
    after = np.cumsum(s)
    stack: list[list] = []  # first, past, total before, total after, nearest earlier one with a smaller total before
    for i in up.tolist():
        new = [i, i + 1, after[i] - s[i], after[i], -1]
        j = len(stack) - 1
        while True:
            while j >= 0 and stack[j][2] >= new[2]:
                j = stack[j][4]
            if j < 0 or stack[j][3] >= new[3]:
                new[4] = j
                stack.append(new)
                break
            new[0], new[2] = stack[j][0], stack[j][2]
            parent = stack[j][4]
            del stack[j:]
            j = parent
    return [(a, z, float(r - l)) for a, z, l, r, _ in stack]


def law(scores: np.ndarray, counts: np.ndarray) -> float:
    """The positive root of E[exp(rate * score)] = 1 under the background's scores."""
    p = counts / counts.sum()
    if not (scores > 0).any() or (p * scores).sum() >= 0:
        return 1.0
    low, high = 1e-3, 64.0
    for _ in range(100):
        mid = (low + high) / 2
        low, high = (mid, high) if np.logaddexp.reduce(np.log(p[p > 0]) + mid * scores[p > 0]) < 0 else (low, mid)
    return low


def token_counts(rows: DataFrame) -> DataFrame:
    """From text and toxic: in how many toxic and other texts each token is, summed before the shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: Counter[tuple[bytes, int]] = Counter()

        def out():
            keys = list(held)
            yield pa.RecordBatch.from_arrays([pa.array([k for k, _ in keys], pa.binary()), pa.array([t for _, t in keys], pa.int32()), pa.array(list(held.values()), pa.int64())], names=["token", "toxic", "n"])
            held.clear()

        for b in slices(batches):
            for text, toxic in zip(texts(b.column(0)), b.column(1).to_pylist(), strict=True):
                for w in {w.strip(EDGE) for w in words(text)}:
                    held[(w, toxic)] += 1
            if len(held) > MOST_KEPT:
                yield from out()
        yield from out()

    return rows.mapInArrow(run, "token binary, toxic int, n long").groupBy("token").agg(F.sum(F.when(F.col("toxic") == 1, F.col("n")).otherwise(0)).alias("a"), F.sum(F.when(F.col("toxic") == 1, 0).otherwise(F.col("n"))).alias("b"))


def tilted(a, b, total_a, total_b, strength: float, tilt: float = 0.0, sure: float = 1.28) -> float:
    """Log-odds of a token under Dirichlet priors of the given strength around its pooled frequency, tilted; of an odds above
    even only what is left after ``sure`` standard errors counts, so that a word met once is no evidence."""
    mean = strength * (a + b) / max(1.0, total_a + total_b)
    one, other = a + mean * math.exp(tilt / 2), b + mean * math.exp(-tilt / 2)
    odds = math.log(one / (total_a + strength)) - math.log(other / (total_b + strength))
    return max(0.0, odds - sure * math.sqrt(1 / one + 1 / other))


def fit(docs: DataFrame, labels: DataFrame, labelled_rows: int = 60_000, lengths: tuple[int, ...] = (4, 6, 8), charge: float = 0.5, share: float = 0.15, expect: float = 0.01) -> Lexicon:
    """From ``docs`` (doc_id, text) and ``labels`` (doc_id, toxic). The labels are drawn before they meet the texts: they are few
    enough to be broadcast, and no text is shuffled. Every token and opening of a toxic text counts; those that say no more than what they
    open with says need no entry, so that the lexicon is as small as the evidence. ``share``: the prior's weight as a share of
    all counts."""
    rows = labels.where("doc_id is not null and toxic in (0, 1)").select("doc_id", "toxic")
    n = rows.count()
    few = rows.where(F.pmod(F.xxhash64("doc_id", F.lit(8)), F.lit(1 << 20)) < int(min(1.0, labelled_rows / max(1, n)) * (1 << 20)))
    drawn = docs.select("doc_id", "text").where("text is not null").join(F.broadcast(few), "doc_id")
    later = F.pmod(F.xxhash64("doc_id", F.lit(9)), F.lit(3)) == 0  # a third, held back from the lexicon, fits the probabilities
    counts = written(token_counts(drawn.where(~later).select("text", F.col("toxic").cast("int"))), "tokens")
    sums = counts.agg(F.sum("a").alias("a"), F.sum("b").alias("b")).first()
    lexicon = Lexicon({}, {}, lengths, charge)
    if not sums["a"] or not sums["b"]:
        return lexicon
    total_a, total_b = float(sums["a"]), float(sums["b"])
    strength = share * (total_a + total_b)
    for length in lengths:
        opening = counts.where(F.length("token") > length).groupBy(F.substring("token", 1, length).alias("token")).agg(F.sum("a").alias("a"), F.sum("b").alias("b"))
        found = {bytes(r["token"]): tilted(r["a"], r["b"], total_a, total_b, strength, lexicon.opening(bytes(r["token"]))) for r in opening.where("a > 0").toLocalIterator()}
        lexicon.stems.update({w: s for w, s in found.items() if s != lexicon.opening(w)})
    background: Counter[float] = Counter()
    for r in counts.where("a > 0").toLocalIterator():
        w = bytes(r["token"])
        s = tilted(r["a"], r["b"], total_a, total_b, strength, lexicon.opening(w))
        if s != lexicon.opening(w):
            lexicon.word[w] = s
        background[round(s - charge, 2)] += r["b"]
    background[-charge] += max(1.0, total_b - sum(background.values()))
    lexicon.rate = law(np.array(list(background)), np.array(list(background.values()), float))
    lexicon.scale = chance(drawn.where(later & (F.col("toxic") == 0)).select("text"), lexicon)
    fitted = score(drawn.where(later), lexicon, ["toxic"], expect).select("toxic", "best", F.size("passages").alias("k")).toPandas()
    lexicon.weights = logistic(fitted["best"].to_numpy(float), np.log1p(fitted["k"].to_numpy(float)), fitted["toxic"].to_numpy(float))
    return lexicon


def chance(clean: DataFrame, lexicon: Lexicon) -> float:
    """The constant K of the extreme-value law P(best score of n tokens > s) = 1 - exp(-K n exp(-rate s)), by greatest likelihood from
    texts that are not toxic: their number over the sum of n exp(-rate s)."""
    shared = clean.sparkSession.sparkContext.broadcast(lexicon)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lex, n, total = shared.value, 0, 0.0
        for b in slices(batches):
            for t in texts(b.column(0)):
                s = lex.scores(t)
                if s:
                    n += 1
                    total += len(s) * math.exp(-lex.rate * max((x for _, _, x in segments(s)), default=0.0))
        yield pa.RecordBatch.from_arrays([pa.array([n], pa.int64()), pa.array([total])], names=["n", "total"])

    r = clean.mapInArrow(run, "n long, total double").agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"), F.coalesce(F.sum("total"), F.lit(0.0)).alias("total")).first()
    return min(1.0, r["n"] / r["total"]) if r["n"] and r["total"] > 0 else 0.1


def logistic(x: np.ndarray, z: np.ndarray, y: np.ndarray, ridge: float = 1e-2) -> tuple[float, float, float]:
    X, w = np.column_stack([np.ones_like(x), x / 10, z]), np.zeros(3)
    for _ in range(60):
        p = 1 / (1 + np.exp(-np.clip(X @ w, -40, 40)))
        H = (X * (p * (1 - p))[:, None]).T @ X + ridge * np.eye(3)
        w += np.linalg.solve(H, X.T @ (y - p) - ridge * w)
    return float(w[0]), float(w[1] / 10), float(w[2])


def score(docs: DataFrame, lexicon: Lexicon, keep: list[str], expect: float = 0.01) -> DataFrame:
    """``keep`` columns of every row with score, best and passages."""
    kept = docs.select(*(c for c in keep if c not in ("score", "best", "passages")), F.col("text").alias(hidden := free(docs, "__text")))
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in kept.schema if f.name != hidden)
    shared = docs.sparkSession.sparkContext.broadcast(lexicon)
    spans = pa.list_(pa.struct([("first", pa.int32()), ("past", pa.int32()), ("score", pa.float64()), ("expected", pa.float64())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lex = shared.value
        for b in slices(batches):
            found = [lex.passages(t, expect) for t in texts(b.column(b.num_columns - 1))]
            yield pa.RecordBatch.from_arrays(
                [*b.columns[:-1], pa.array([lex.probability(x, len(p)) for x, p in found], pa.float64()), pa.array([x for x, _ in found], pa.float64()), pa.array([[dict(zip(("first", "past", "score", "expected"), y, strict=True)) for y in p] for _, p in found], spans)],
                names=[*b.schema.names[:-1], "score", "best", "passages"],
            )

    return kept.mapInArrow(run, schema + ", score double, best double, passages array<struct<first: int, past: int, score: double, expected: double>>")
