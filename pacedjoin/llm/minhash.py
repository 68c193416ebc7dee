"""Near-duplicate documents by MinHash with sequential Bayesian verification.

Documents with the same set of word shingles form a class, and one of each class goes on. Banded signatures propose pairs of
classes; a pair's signatures are compared batch by batch and the pair goes as soon as the posterior probability
(uniform prior) that its similarity reaches the threshold falls below ``miss``; the survivors' full sets decide.

A bucket never emits all its pairs. First each bucket's leader, another member in each bucket, meets the bucket's other members: a
class of a large group so meets many others, and of its likely partners the likeliest is verified first, the others only where
they would join two components. Where members of a bucket are still in different components, they are compared in
blocks of bounded size, by signature; classes with a likely partner in another component fetch their sets, and their blocks give
links of a forest only. The bucket's largest component meets only the others. Every pair of a bucket so ends tested or within
one component, and components are those of all links among the proposed pairs. Only ids and signatures travel to buckets
and blocks, sets only for what is likely; and each table goes when it has been used.

Texts that are null or without words have no shingle and link with nothing; fewer than five words are one shingle. Rows with
a null id link with nothing and are kept. Repeated rows share their class and results; extra columns are ignored."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass
from math import comb

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import arrow_rows, dropped, free, settled, slices, texts, words, written
from .components import components

MOST_KEPT = 150_000
U = np.uint64


@dataclass(frozen=True)
class Scheme:
    """A pair of similarity 0.85 shares no band with probability (1 - 0.85**5)**24, below 1e-6."""

    percent: int = 85
    width: int = 5
    bands: int = 24
    rows: int = 5
    batch: int = 20
    miss: float = 1e-5

    @property
    def hashes(self) -> int:
        return self.bands * self.rows

    def least_matches(self) -> list[tuple[int, int]]:
        """After how many hashes at least how many must agree. The posterior of m agreements in n is a Beta law, whose upper tail
        at t is the chance of at most m successes in n + 1 trials of chance t."""
        t, out = self.percent / 100, []
        for n in range(self.batch, self.hashes + 1, self.batch):
            tail, m = 0.0, -1
            while tail < self.miss:
                m += 1
                tail += comb(n + 1, m) * t**m * (1 - t) ** (n + 1 - m)
            out.append((n, m))
        return out


def mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> U(33))) * U(0xFF51AFD7ED558CCD)
    x = (x ^ (x >> U(33))) * U(0xC4CEB9FE1A85EC53)
    return x ^ (x >> U(33))


class Shingler:
    """Sorted distinct 64-bit shingle hashes of whole texts."""

    def __init__(self, width: int):
        self.width, self.known = width, {}

    def __call__(self, text: bytes | None) -> np.ndarray:
        ws = words(text)
        if not ws:
            return np.zeros(0, U)
        known = self.known
        new = set(ws).difference(known)
        if len(known) > MOST_KEPT:
            known.clear()
            new = set(ws)
        known.update((w, xxhash.xxh64_intdigest(w, 5)) for w in new)
        h = np.fromiter(map(known.__getitem__, ws), U, len(ws))
        n = min(self.width, len(h))
        out = np.full(len(h) - n + 1, n, U)
        for j in range(n):
            out = out * U(0x9E3779B97F4A7C15) + h[j : len(h) - n + 1 + j]
        return np.unique(mixed(out))


def signature(shingles: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    least = np.full(len(a), 0xFFFFFFFF, np.uint32)
    for at in range(0, len(shingles), 2048):
        s = shingles[at : at + 2048]
        least = np.minimum(least, ((a[:, None] * s[None, :] + b[:, None]) >> U(32)).min(axis=1).astype(np.uint32))
    return least


def class_of(shingles: np.ndarray) -> int:
    return int.from_bytes(hashlib.blake2b(shingles.tobytes(), digest_size=8).digest(), "little", signed=True)


def featured(docs: DataFrame, scheme: Scheme) -> DataFrame:
    """doc_id, a hash of the text, n_shingles, class (null for an empty set) and signature."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingles, rng = Shingler(scheme.width), np.random.default_rng(17)
        a, b = rng.integers(1, 2**63, scheme.hashes, np.uint64) * U(2) + U(1), rng.integers(0, 2**63, scheme.hashes, np.uint64)
        for batch in slices(batches):
            sets = [shingles(t) for t in texts(batch.column(1))]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), batch.column(2), pa.array([len(s) for s in sets], pa.int64()), pa.array([class_of(s) if len(s) else None for s in sets], pa.int64()), pa.array([signature(s, a, b).tobytes() if len(s) else None for s in sets], pa.binary())],
                names=["doc_id", "of", "n_shingles", "class", "signature"],
            )

    return docs.select(F.col("doc_id").cast("long"), "text", F.xxhash64("text").alias("of")).mapInArrow(run, "doc_id long, of long, n_shingles long, class long, signature binary")


def banded(classes: DataFrame, scheme: Scheme) -> DataFrame:
    """(bucket, class) for each band of each class."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            sig = np.frombuffer(b"".join(b.column(1).to_pylist()), np.uint32).reshape(b.num_rows, scheme.bands, scheme.rows).astype(U)
            key = np.broadcast_to(np.arange(1, scheme.bands + 1, dtype=U), (b.num_rows, scheme.bands))
            for j in range(scheme.rows):
                key = mixed(key * U(0x9E3779B97F4A7C15) + sig[:, :, j])
            yield pa.RecordBatch.from_arrays([pa.array(key.ravel().view(np.int64)), pa.array(np.repeat(b.column(0).to_numpy(), scheme.bands))], names=["bucket", "class"])

    return classes.select("class", "signature").mapInArrow(run, "bucket long, class long")


def both_sides(pairs: DataFrame, table: DataFrame, value: str) -> DataFrame:
    """(a, b, part, x, y): pairs with the values of both. What many pairs share, ``a``, comes once to each of its parts."""
    one = pairs.select("a", "part").distinct().join(table.select(F.col("class").alias("a"), F.col(value).alias("x")), "a")
    other = table.select(F.col("class").alias("b"), F.col(value).alias("y"))
    return pairs.join(other, "b").join(one, ["a", "part"]).select("a", "b", "part", "x", "y")


def likely(pairs: DataFrame, signatures: DataFrame, scheme: Scheme) -> DataFrame:
    """Pairs (a, b, part, same) that no batch of signature comparisons rules out, and how many hashes agree."""
    steps = scheme.least_matches()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            x, y = (np.frombuffer(b"".join(b.column(i).to_pylist()), np.uint32).reshape(b.num_rows, scheme.hashes) for i in (3, 4))
            left, same, seen = np.arange(b.num_rows), np.zeros(b.num_rows, int), 0
            for n, least in steps:
                same = same + (x[left, seen:n] == y[left, seen:n]).sum(axis=1)
                left, same, seen = left[same >= least], same[same >= least], n
            yield pa.RecordBatch.from_arrays([*(b.column(i).take(pa.array(left)) for i in range(3)), pa.array(same, pa.int64())], names=["a", "b", "part", "same"])

    return both_sides(pairs, signatures, "signature").mapInArrow(run, "a long, b long, part long, same long")


BITS = 26


def marks(ids: DataFrame) -> np.ndarray:
    """A bit for each hash of an id: 8 MB whatever the ids, built from sums by task."""
    at = (F.pmod(F.xxhash64("doc_id"), F.lit(1 << BITS)) + 1).alias("at")  # these bitmaps count from 1
    sums = ids.select(at).groupBy(F.bitmap_bucket_number("at").alias("part")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("at")).alias("bits"))
    out = np.zeros(1 << BITS >> 3, np.uint8)
    for r in sums.toLocalIterator():
        bits = np.frombuffer(r["bits"], np.uint8)
        start = (r["part"] - 1) * len(bits)
        out[start : start + len(bits)] |= bits
    return out


def full_sets(asked: DataFrame, classes: DataFrame, docs: DataFrame, scheme: Scheme) -> DataFrame:
    """(class, shingles) of the classes asked for, from their first documents' whole texts. Texts are not shuffled: a bit table of
    fixed size names the documents to read, and what it lets through in error the join on the class drops."""
    ids = asked.join(classes.select("class", "first_id"), "class").select(F.col("first_id").alias("doc_id"))
    wanted = docs.sparkSession.sparkContext.broadcast(marks(ids))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingles, bits = Shingler(scheme.width), wanted.value
        for b in slices(batches):
            at = b.column(0).to_numpy()
            rows = np.flatnonzero(bits[at >> 3] >> (at & 7).astype(np.uint8) & 1)
            found = [(class_of(s), s.tobytes()) for s in map(shingles, texts(b.column(1).take(pa.array(rows)))) if len(s)]
            yield pa.RecordBatch.from_arrays([pa.array([c for c, _ in found], pa.int64()), pa.array([s for _, s in found], pa.binary())], names=["class", "shingles"])

    hashed = docs.where("doc_id is not null").select(F.pmod(F.xxhash64(F.col("doc_id").cast("long")), F.lit(1 << BITS)).alias("at"), "text")
    full = hashed.mapInArrow(run, "class long, shingles binary")
    return written(full.join(asked, "class", "left_semi").dropDuplicates(["class"]), "sets")


def alike(x: np.ndarray, y: np.ndarray, percent: int) -> bool:
    both = len(np.intersect1d(x, y, assume_unique=True))
    return 100 * both >= percent * (len(x) + len(y) - both)


def verified(pairs: DataFrame, full: DataFrame, scheme: Scheme) -> DataFrame:
    """The pairs (a, b) whose full sets are as similar as asked."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            at = pa.array([i for i, (x, y) in enumerate(zip(b.column(3).to_pylist(), b.column(4).to_pylist(), strict=True)) if alike(np.frombuffer(x, U), np.frombuffer(y, U), scheme.percent)], pa.int64())
            yield pa.RecordBatch.from_arrays([b.column(0).take(at), b.column(1).take(at)], names=["a", "b"])

    return both_sides(pairs, full, "shingles").mapInArrow(run, "a long, b long")


def labelled(nodes: DataFrame, label: DataFrame, column: str, name: str) -> DataFrame:
    """Adds each node's component; a node of no link is its own."""
    return nodes.join(label.select(F.col("node").alias(column), F.col("component").alias(name)), column, "left").withColumn(name, F.coalesce(name, column))


def blocks(members: DataFrame, label: DataFrame, size: int) -> DataFrame:
    """(bucket, low, high, part, class, component): members but the leaders, of buckets where these have several components, dealt into
    parts of about ``size``, a row for each block of two parts. The largest component has parts of its own, which meet only the
    other parts."""
    at = labelled(members.where("n > 2 and class <> leader").select("bucket", "class"), label, "class", "component")
    sizes = at.groupBy("bucket", "component").agg(F.count("*").alias("n"))
    stats = sizes.groupBy("bucket").agg(F.count("*").alias("k"), F.sum("n").alias("all"), F.max("n").alias("most"), F.max_by("component", F.struct("n", "component")).alias("largest")).where("k > 1")
    met = at.join(stats, "bucket").withColumn("out", F.ceil((F.col("all") - F.col("most")) / size)).withColumn("in", F.ceil(F.col("most") / size))
    mine = F.when(F.col("component") != F.col("largest"), F.pmod(F.xxhash64("class"), "out")).otherwise(F.col("out") + F.pmod(F.xxhash64("class"), "in"))
    last = F.when(F.col("component") != F.col("largest"), F.col("out") + F.col("in") - 1).otherwise(F.col("out") - 1)
    spread = met.withColumn("part", mine).withColumn("other", F.explode(F.sequence(F.lit(0).cast("long"), last)))
    return spread.select("bucket", F.least("part", "other").alias("low"), F.greatest("part", "other").alias("high"), "part", "class", "component")


BLOCK = ["bucket", "low", "high"]
Row = tuple  # part, class, component, signature and, in a forest, shingles


class Blocks:
    """Work on blocks: rows of a block come one after the other."""

    def __init__(self, scheme: Scheme):
        self.steps, self.hashes, self.percent = scheme.least_matches(), scheme.hashes, scheme.percent

    def candidates(self, low: int, high: int, rows: list[Row]) -> tuple[list[Row], list[Row], np.ndarray, np.ndarray]:
        """The two parts, and the likely pairs of different components by their places, the likeliest first."""
        one, other = ([r for r in rows if r[0] == k] for k in (low, high))
        none = np.zeros(0, int)
        if not one or not other:
            return one, other, none, none
        x, y = (np.frombuffer(b"".join(r[3] for r in side), np.uint32).reshape(len(side), self.hashes) for side in (one, other))
        cx, cy = (np.array([r[2] for r in side]) for side in (one, other))
        n, least = self.steps[0]
        same = np.zeros((len(x), len(y)), np.int16)
        for k in range(n):
            same += x[:, k, None] == y[None, :, k]
        i, j = np.nonzero((same >= least) & (cx[:, None] != cy[None, :]))
        if low == high:
            i, j = i[i < j], j[i < j]
        count, seen = same[i, j].astype(int), n
        for n, least in self.steps[1:]:
            count = count + (x[i, seen:n] == y[j, seen:n]).sum(axis=1)
            good, seen = count >= least, n
            i, j, count = i[good], j[good], count[good]
        by = np.argsort(-count, kind="stable")
        return one, other, i[by], j[by]

    def crossing(self, low: int, high: int, rows: list[Row]) -> list[int]:
        """Classes that have a likely partner in another component."""
        one, other, i, j = self.candidates(low, high, rows)
        return sorted({one[k][1] for k in i} | {other[k][1] for k in j})

    def links(self, low: int, high: int, rows: list[Row]) -> list[tuple[int, int]]:
        """Verified pairs that join components."""
        one, other, i, j = self.candidates(low, high, rows)
        up: dict[int, int] = {}

        def top(c: int) -> int:
            while up.get(c, c) != c:
                up[c] = up.get(up[c], up[c])
                c = up[c]
            return c

        out = []
        for a, b in ((one[m], other[n]) for m, n in zip(i.tolist(), j.tolist(), strict=True)):
            ta, tb = top(a[2]), top(b[2])
            if ta != tb and alike(np.frombuffer(a[4], U), np.frombuffer(b[4], U), self.percent):
                up[max(ta, tb)] = min(ta, tb)
                out.append((a[1], b[1]))
        return out


def by_block(dealt: DataFrame, columns: list[str], work, names: list[str]) -> DataFrame:
    """``work(low, high, rows)`` on each block, under the block's bucket, low and high; ``dealt`` has these, part, class, component and ``columns``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, rows = None, []

        def told(found: list) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array([r[k] for r in found], pa.int64()) for k in range(3 + len(names))], names=[*BLOCK, *names])

        def done() -> list[tuple]:
            return [(*key, *(x if isinstance(x, tuple) else (x,))) for x in work(*key[1:], rows)] if key else []

        for batch in batches:
            found = []
            for bucket, low, high, *row in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if (bucket, low, high) != key:
                    found += done()
                    key, rows = (bucket, low, high), []
                rows.append(tuple(row))
            yield told(found)
        yield told(done())

    ordered = dealt.select(*BLOCK, "part", "class", "component", *columns).repartition(*BLOCK).sortWithinPartitions(*BLOCK, "part", "class")
    return ordered.mapInArrow(run, ", ".join(f"{c} long" for c in [*BLOCK, *names]))


def near_duplicates(docs: DataFrame, scheme: Scheme = Scheme(), block: int = 512) -> DataFrame:
    """doc_id, n_shingles, component_id and kept of every row."""
    with arrow_rows(docs.sparkSession, 512):  # signatures and sets are large rows
        return linked(docs, scheme, block).drop("of")


def linked(docs: DataFrame, scheme: Scheme, block: int) -> DataFrame:
    featured_rows = written(featured(docs, scheme), "features")
    classes = written(featured_rows.where("class is not null and doc_id is not null").groupBy("class").agg(F.min("doc_id").alias("first_id"), F.first("signature").alias("signature")), "classes")
    rows = written(featured_rows.drop("signature"), "rows")
    dropped(featured_rows)
    spread = banded(classes, scheme)
    leader = F.min(F.struct(F.xxhash64("class", "bucket").alias("by"), "class"))["class"]
    shared = spread.groupBy("bucket").agg(F.count("*").alias("n"), leader.alias("leader")).where("n > 1")
    members = settled(spread.join(shared, "bucket"), "members")
    named = written(classes.select("class", "first_id"), "named")
    signatures = settled(classes.select("class", "signature").join(members.select("class").distinct(), "class", "left_semi"), "signatures")
    dropped(classes)
    tasks = F.pmod(F.xxhash64("class"), F.ceil(F.col("n") / (4 * block)).cast("long"))
    pairs = members.where("class <> leader").select(F.col("leader").alias("a"), F.col("class").alias("b"), tasks.alias("part")).dropDuplicates(["a", "b"])
    found = settled(likely(pairs, signatures, scheme), "likely")
    full = full_sets(found.select(F.explode(F.array("a", "b")).alias("class")).distinct(), named, docs, scheme)
    best = found.groupBy("b").agg(F.max(F.struct("same", "a", "part")).alias("best")).select("best.a", "b", "best.part")
    near = settled(verified(best, full, scheme), "near")
    label = written(components(near), "labels")
    apart = labelled(labelled(found.join(best, ["a", "b"], "left_anti"), label, "a", "one"), label, "b", "other").where("one <> other")
    more = settled(verified(apart.select("a", "b", "part"), full, scheme), "near")
    near = near.union(more)
    dropped(full)
    label = written(components(near), "labels")
    dealt = settled(blocks(members, label, block), "blocks")
    if not dealt.isEmpty():
        work = Blocks(scheme)
        crossing = settled(by_block(dealt.join(signatures, "class"), ["signature"], work.crossing, ["class"]), "crossing")
        if not crossing.isEmpty():
            far = full_sets(crossing.select("class").distinct(), named, docs, scheme)
            met = dealt.join(crossing, [*BLOCK, "class"], "left_semi").join(signatures, "class").join(far, "class")
            rest = settled(by_block(met, ["signature", "shingles"], work.links, ["a", "b"]).select("a", "b").distinct(), "rest")
            label = written(components(near.union(rest)), "labels")
            dropped(far)
    for x in (members, signatures, dealt):
        dropped(x)
    named = labelled(named, label, "class", "component")
    least = named.groupBy("component").agg(F.min("first_id").alias("component_id"))
    of = named.join(least, "component").select("class", "component_id")
    out = rows.select("doc_id", "of", "n_shingles", F.when(F.col("doc_id").isNotNull(), F.col("class")).alias("class")).join(of, "class", "left")
    return out.select("doc_id", "of", "n_shingles", F.coalesce("component_id", "doc_id").alias("component_id")).withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))


def marked(docs: DataFrame, bits: np.ndarray, name: str) -> DataFrame:
    """``docs`` with a flag: whether a bit table names the row's doc_id. It names all ids that it was made of, and few others."""
    shared = docs.sparkSession.sparkContext.broadcast(bits)
    kept = docs.withColumn(name, F.pmod(F.xxhash64(F.col("doc_id").cast("long")), F.lit(1 << BITS)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            at = b.column(b.num_columns - 1).to_numpy()
            yield pa.RecordBatch.from_arrays([*b.columns[:-1], pa.array((shared.value[at >> 3] >> (at & 7).astype(np.uint8) & 1).astype(bool))], names=b.schema.names)

    return kept.mapInArrow(run, T.StructType([*docs.schema.fields, T.StructField(name, T.BooleanType())]))


def one_of_each(docs: DataFrame, scheme: Scheme = Scheme()) -> DataFrame:
    """The rows of ``docs`` that stay: of each group of near-duplicates the document with the smallest id, once for each text
    if rows repeat that id; rows with a null id stay. A bit table of fixed size names the rows that may go or are
    repeated; only these meet the ids that stay, so that the other texts are not shuffled."""
    with arrow_rows(docs.sparkSession, 512):
        found = linked(docs, scheme, 512).where("doc_id is not null")
        here, of, times, may = (free(docs, c) for c in ("__id", "__of", "__n", "__may"))
        ids = written(found.groupBy("doc_id", "of").agg(F.count("*").alias("n"), F.count_if("kept").alias("k")).where("n > 1 or k = 0"), "ids")
    both = marked(docs, marks(ids), may)
    sure = both.where(~F.col(may) | F.col("doc_id").isNull()).select(docs.columns)
    known = ids.select(F.col("doc_id").alias(here), F.col("of").alias(of), F.col("k").alias(times))
    met = both.where(F.col(may) & F.col("doc_id").isNotNull()).join(known, (F.col("doc_id").cast("long") == F.col(here)) & (F.xxhash64("text") == F.col(of)), "left")
    single = met.where(F.col(times).isNull()).select(docs.columns)
    if not ids.where("k > 0").isEmpty():
        single = single.union(met.where(F.col(times) > 0).select(docs.columns).dropDuplicates(["doc_id", "text"]))
    return sure.union(single)
