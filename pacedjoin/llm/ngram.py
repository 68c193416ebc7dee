"""Language-model scores by a weighted backoff automaton that is dealt over the cluster.

States are the histories of no, one and two words that the training texts have; arcs are the words that follow them there. State h,
left n times, has for each word w that followed it c times an arc of weight log10((c + prior * p) / (n + prior)), where p is the word's
probability at the next shorter history, and a failure arc to that history of weight log10(prior / (n + prior)). So each
state's probabilities sum to one. The root has additive smoothing, with one share for all unknown words together; what opens a
text is a word of its own, and the end of a text is a token.

Nothing of the model is cut off, sampled, broadcast or sent to the driver but two numbers, the sum and the number of kinds of words; it
grows with the corpus, as counts by n-gram in hash partitions. Texts are read in blocks of bounded size. A block asks each
partition once for the n-grams that its texts hold, in order of their numbers, with how often its own training texts hold them; the
partition adds up what all blocks bring and answers each with the totals, in the same order. That is the part of the
automaton that the block's texts can reach. With it each text is read once from left to right: the state is carried from
token to token, an arc is followed if there is one, else the failure arc. Frequent n-grams come once a block, so none is a hot
key, and a partition is as large as ``PART`` says.

N-grams are known by numbers of 62 bits and two for the length, made from 64-bit hashes of the words. Null texts are empty: only their
end is scored. Repeated rows get equal results; extra columns don't matter; an empty table gives no rows. With nothing to
learn from, every token has probability one in the unknown share. A text longer than a block goes on in the next, which is
given the two tokens before."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
import zstandard
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import by_size, dropped, settled, words_of

#: The end of a text; no word holds a line feed.
END = b"\n"
#: Tokens of a block, and of a partition of the model: what one task holds at once.
BLOCK, PART = 1 << 20, 1 << 21
#: The partitions are asked in so many rounds, so that the questions of one only are on disk.
ROUNDS = 3
U = np.uint64


def numbered(words: list[bytes]) -> np.ndarray:
    """Numbers of words."""
    return (pd.util.hash_array(np.array(words, object), categorize=False) & ~U(3)) | U(1) if words else np.zeros(0, U)


def mixed(a: np.ndarray, b: np.ndarray, length: int) -> np.ndarray:
    """Numbers of the n-grams of ``length`` words with parts a and b."""
    x = a * U(0x9E3779B97F4A7C15)
    x = (x ^ (x >> U(32))) + b
    for shift, by in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
        x = (x ^ (x >> U(shift))) * U(by)
    x ^= x >> U(31)
    return (x & ~U(3)) | U(length)


#: What opens a text; as no word is empty, no word has this number but by chance. And the number of the end.
OPENING, CLOSING = numbered([b"", END])


def packed(x: np.ndarray) -> bytes:
    """Numbers by byte planes: small or sorted ones take little."""
    x = np.ascontiguousarray(x)
    return zstandard.compress(x.view(np.uint8).reshape(len(x), x.itemsize).T.tobytes(), 1)


def unpacked(raw: bytes, kind: type) -> np.ndarray:
    planes = np.frombuffer(zstandard.decompress(raw), np.uint8)
    size = np.dtype(kind).itemsize
    return np.ascontiguousarray(planes.reshape(size, -1).T).view(kind).ravel()


def ascending(x: np.ndarray) -> np.ndarray:
    """Sorted numbers as steps."""
    return np.diff(x, prepend=U(0))


@dataclass
class Block:
    """Pieces of texts: ``row``, ``doc`` (and whether it is ``named``), ``learns`` and ``skip`` (tokens at the front that only give the history)
    by piece, ``starts`` of pieces among the tokens, ``words`` and for each token the place ``at`` among them."""

    row: np.ndarray
    doc: np.ndarray
    named: np.ndarray
    learns: np.ndarray
    skip: np.ndarray
    starts: np.ndarray
    words: np.ndarray
    at: np.ndarray

    @classmethod
    def of(cls, row: list, doc: list, learns: list, skip: list, tokens: list[np.ndarray]) -> Block:
        words, at, n = np.unique(np.concatenate(tokens), return_inverse=True, return_counts=True)
        order = np.argsort(-n, kind="stable")  # frequent words get small numbers, which pack well
        back = np.empty_like(order)
        back[order] = np.arange(len(order))
        return cls(np.array(row, np.int64), np.array([d or 0 for d in doc], np.int64), np.array([d is not None for d in doc], bool), np.array(learns, bool), np.array(skip, np.int8), np.cumsum([0, *map(len, tokens)]), words[order], back[at])

    def columns(self) -> list[bytes]:
        return [packed(x) for x in (self.row, self.doc, self.named, self.learns, self.skip, self.starts, self.words, self.at.astype(np.uint32))]

    @classmethod
    def read(cls, columns: list[bytes]) -> Block:
        return cls(*(unpacked(c, k) for c, k in zip(columns, (np.int64, np.int64, bool, bool, np.int8, np.int64, U, np.uint32), strict=True)))

    def longer(self, order: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """The numbers of the n-grams of two words, then of three, and the tokens that they end with. First tokens end none of three."""
        first, n = self.starts[:-1], len(self.at)
        ids = self.words[self.at]
        if order > 1:
            before = np.empty_like(ids)
            before[1:] = ids[:-1]
            before[first] = OPENING
            two = mixed(before, ids, 2)
            yield two, np.arange(n)
        if order > 2:
            has = np.ones(n, bool)
            has[first] = False
            has = np.flatnonzero(has)
            yield mixed(two[has - 1], ids[has], 3), has

    def grams(self, order: int) -> tuple[np.ndarray, list[np.ndarray]]:
        """The sorted numbers of all n-grams, and for each length where each token's n-gram is among them, -1 for none. The last is where
        the opening is."""
        parts, places = [self.words, np.array([OPENING])], [self.at.astype(np.int64)]
        for x, of in self.longer(order):
            u, at = np.unique(x, return_inverse=True)
            places.append(np.full(len(self.at), -1))
            places[-1][of] = at + sum(map(len, parts))
            parts.append(u)
        keys = np.concatenate(parts)
        by = np.argsort(keys, kind="stable")
        place = np.empty(len(by) + 1, np.int64)
        place[by], place[-1] = np.arange(len(by)), -1
        return keys[by], [place[p] for p in places] + [place[len(self.words)]]

    def scored(self) -> np.ndarray:
        """Which tokens are not only history."""
        out = np.ones(len(self.at), bool)
        for k in (0, 1):
            out[self.starts[:-1][self.skip > k] + k] = False
        return out

    def counts(self, n: int, places: list[np.ndarray]) -> np.ndarray:
        """How often the learning texts hold each of ``n`` n-grams. The opening counts once a text."""
        own = np.repeat(self.learns, np.diff(self.starts)) & self.scored()
        out = np.zeros(n, np.int64)
        for p in places[:-1]:
            out += np.bincount(p[own & (p >= 0)], minlength=n)
        out[places[-1]] = (self.learns & (self.skip == 0)).sum()
        return out

    def asks(self, order: int, low: int, high: int) -> tuple[np.ndarray, np.ndarray]:
        """The n-grams with numbers from ``low`` to ``high``, sorted, and how often the learning texts hold each."""
        own = np.repeat(self.learns, np.diff(self.starts)) & self.scored()
        keys, counts = [], []
        words = np.append(self.words, OPENING)
        held = np.append(np.bincount(self.at[own], minlength=len(self.words)), (self.learns & (self.skip == 0)).sum())
        mine = (words >= U(low)) & (words <= U(high))
        keys.append(words[mine]), counts.append(held[mine])
        for x, of in self.longer(order):
            mine = (x >= U(low)) & (x <= U(high))
            u, at = np.unique(x[mine], return_inverse=True)
            keys.append(u), counts.append(np.bincount(at[own[of[mine]]], minlength=len(u)))
        keys, counts = np.concatenate(keys), np.concatenate(counts)
        by = np.argsort(keys, kind="stable")
        return keys[by], counts[by].astype(np.int64)


COLUMNS = ["row", "doc", "named", "learns", "skip", "starts", "words", "at"]


def blocks(docs: DataFrame, size: int) -> DataFrame:
    """(block, n, ...): texts as word numbers. ``docs``: row, doc_id, learns, text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        number, n = TaskContext.get().partitionId() << 33, 0
        row, doc, learns, skip, tokens = [], [], [], [], []

        def out() -> pa.RecordBatch:
            nonlocal number, n
            number += 1
            block = pa.RecordBatch.from_arrays([pa.array([number]), pa.array([n]), *(pa.array([c], pa.binary()) for c in Block.of(row, doc, learns, skip, tokens).columns())], names=["block", "n", *COLUMNS])
            for x in (row, doc, learns, skip, tokens):
                x.clear()
            n = 0
            return block

        for b in by_size(batches, 3, 2 << 20):
            words, first = words_of(pc.ascii_lower(b.column(3)))
            coded = words.dictionary_encode()
            ids = np.append(numbered(coded.dictionary.cast(pa.binary()).to_pylist()), CLOSING)
            full = pc.greater(pc.binary_length(words), 0).to_numpy(zero_copy_only=False)  # no word is empty
            flat = ids[coded.indices.to_numpy()[full]]
            first = np.concatenate([[0], np.cumsum(full)])[first]
            for r, d, l, a, z in zip(*(b.column(k).to_pylist() for k in range(3)), first[:-1], first[1:], strict=True):
                text = np.append(flat[a:z], CLOSING)
                for at in range(0, len(text), size):
                    ahead = min(at, 2)
                    for x, y in ((row, r), (doc, d), (learns, l), (skip, ahead), (tokens, text[at - ahead : at + size])):
                        x.append(y)
                    n += len(tokens[-1])
                    if n >= size:
                        yield out()
        if tokens:
            yield out()

    return docs.mapInArrow(run, "block long, n long, " + ", ".join(f"{c} binary" for c in COLUMNS))


def asked(table: DataFrame, order: int, first: int, last: int, parts: int) -> DataFrame:
    """(part, block, keys, counts): what each block asks of the partitions from ``first`` up to ``last`` of all ``parts``, which share the
    n-grams' numbers in order."""
    edges = [(i << 64) // parts for i in range(first, last + 1)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        inner = np.array(edges[1:-1], dtype=U)
        for batch in batches:
            for i in range(batch.num_rows):
                x = Block.read([batch.column(2 + k)[i].as_py() for k in range(len(COLUMNS))])
                keys, counts = x.asks(order, edges[0], edges[-1] - 1)
                at = [0, *np.searchsorted(keys, inner).tolist(), len(keys)]
                mine = [(first + p, a, z) for p, (a, z) in enumerate(zip(at, at[1:], strict=False)) if z > a]
                yield pa.RecordBatch.from_arrays(
                    [pa.array([p for p, *_ in mine], pa.int32()), pa.array([batch.column(0)[i].as_py()] * len(mine), pa.int64()), pa.array([packed(ascending(keys[a:z])) for _, a, z in mine], pa.binary()), pa.array([packed(counts[a:z]) for _, a, z in mine], pa.binary())],
                    names=["part", "block", "keys", "counts"],
                )

    return table.mapInArrow(run, "part int, block long, keys binary, counts binary")


def answered(asks: DataFrame) -> DataFrame:
    """(block, part, counts, total, kinds): the sums that each block asked for; a row without block has a partition's sum and number of
    kinds of words. ``asks`` come sorted by part."""

    def told(part: int, held: list[tuple]) -> pa.RecordBatch:
        keys, at = np.unique(np.concatenate([np.cumsum(unpacked(k, U), dtype=U) for _, k, _ in held]), return_inverse=True)
        own = [unpacked(c, np.int64) for *_, c in held]
        sums = np.zeros(len(keys), np.int64)
        np.add.at(sums, at, np.concatenate(own))
        word = ((keys & U(3)) == U(1)) & (keys != OPENING)
        ends = np.cumsum([0, *map(len, own)])
        out = [packed(sums[at[a:z]]) for a, z in zip(ends, ends[1:], strict=False)]
        nulls = [None] * len(held)
        return pa.RecordBatch.from_arrays(
            [pa.array([*(b for b, *_ in held), None], pa.int64()), pa.array([part] * (len(held) + 1), pa.int32()), pa.array([*out, None], pa.binary()), pa.array([*nulls, int(sums[word].sum())], pa.int64()), pa.array([*nulls, int((sums[word] > 0).sum())], pa.int64())],
            names=["block", "part", "counts", "total", "kinds"],
        )

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, held = None, []
        for batch in batches:
            for part, *rest in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if part != now:
                    if held:
                        yield told(now, held)
                    now, held = part, []
                held.append(tuple(rest))
        if held:
            yield told(now, held)

    return asks.mapInArrow(run, "block long, part int, counts binary, total long, kinds long")


@dataclass(frozen=True)
class Root:
    """The words' sum and kinds, and the weight of the prior."""

    total: int
    kinds: int
    prior: float

    def base(self, counts: np.ndarray) -> np.ndarray:
        return (counts + 0.1) / (self.total + 0.1 * (self.kinds + 1))


def traversed(block: Block, order: int, sums: np.ndarray, places: list[np.ndarray], root: Root) -> np.ndarray:
    """log10 of each token's probability. All pieces are read side by side, each from left to right; what a piece carries is its
    state: how often each of its histories is left, 0 for a history that is no state."""
    sizes = np.diff(block.starts)
    by = np.argsort(-sizes, kind="stable")
    first, sizes = block.starts[:-1][by], sizes[by]
    arcs = [np.where(p >= 0, sums[p], 0) for p in places[:-1]]
    below = root.base(arcs[0])
    out = np.empty(len(block.at))
    one, two = np.full(len(by), sums[places[-1]], np.int64), np.zeros(len(by), np.int64)  # every text begins at the opening
    alive = np.searchsorted(-sizes, -np.arange(1, int(sizes.max(initial=0)) + 1), "right")
    for t, n in enumerate(alive.tolist()):
        at = first[:n] + t
        p = below[at]
        if order > 1:
            p = (arcs[1][at] + root.prior * p) / (one[:n] + root.prior)
            one[:n] = arcs[0][at]
        if order > 2:
            p = (arcs[2][at] + root.prior * p) / (two[:n] + root.prior)
            two[:n] = arcs[1][at]
        out[at] = p
    return np.log10(out)


PIECE = 4096


def shorter(block: Block) -> Block:
    """The same tokens with long pieces cut; what is cut off is read again as history."""
    sizes = np.diff(block.starts)
    if not len(sizes) or sizes.max() <= PIECE:
        return block
    rows = [(i, max(a - 2, 0), min(a + PIECE, n), block.skip[i] if a == 0 else 2) for i, n in enumerate(sizes.tolist()) for a in range(0, n, PIECE)]
    i, a, z, skip = (np.array(x) for x in zip(*rows, strict=True))
    start, size = block.starts[:-1][i] + a, z - a
    ends = np.cumsum(size)
    take = np.repeat(start - ends + size, size) + np.arange(ends[-1])
    return Block(block.row[i], block.doc[i], block.named[i], block.learns[i], skip.astype(np.int8), np.concatenate([[0], ends]), block.words, block.at[take])


SCORES = "row long, doc_id long, learns boolean, n_tokens long, n_known long, base_score double, score double"


def summed(both: DataFrame, order: int, root: Root) -> DataFrame:
    """(row, ...): a row per piece. ``both``: a block's texts (part -1), then its answers by part."""

    def told(texts: list, sums: list) -> pa.RecordBatch:
        whole = Block.read(texts)
        block = shorter(whole)
        keys, places = block.grams(order)
        if block is not whole:  # n-grams that only a cut makes were not asked for; they belong to tokens that count only as history
            asked_keys, _ = whole.grams(order)
            at = np.minimum(np.searchsorted(asked_keys, keys), len(asked_keys) - 1)
            counts = np.where(asked_keys[at] == keys, np.concatenate(sums)[at], 0)
        else:
            counts = np.concatenate(sums)
        full = traversed(block, order, counts, places, root)
        known = counts[places[0]]
        own, first = block.scored(), block.starts[:-1]
        cols = [np.add.reduceat(np.where(own, x, 0), first) for x in (np.ones(len(own), np.int64), (known > 0).astype(np.int64), np.log10(root.base(known)), full)]
        return pa.RecordBatch.from_arrays([pa.array(block.row), pa.array(block.doc, mask=~block.named), pa.array(block.learns), *(pa.array(c) for c in cols)], names=[c.split()[0] for c in SCORES.split(", ")])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        texts, sums = None, []
        for batch in batches:
            parts = batch.column(1).to_pylist()
            for i, part in enumerate(parts):
                if part < 0:
                    if texts:
                        yield told(texts, sums)
                    texts, sums = [batch.column(3 + k)[i].as_py() for k in range(len(COLUMNS))], []
                else:
                    sums.append(unpacked(batch.column(2)[i].as_py(), np.int64))
        if texts:
            yield told(texts, sums)

    return both.mapInArrow(run, SCORES)


def score(docs: DataFrame, learns: Column, order: int = 3, prior: float = 8.0, block: int = BLOCK, part: int = PART) -> tuple[DataFrame, Root]:
    """(doc_id, learns, n_tokens, n_known, base_score, score) of every row by the model of those rows that ``learns`` names, and the model's root.
    To score other texts than those learnt from, give both and take the rows that don't learn."""
    if order not in (1, 2, 3):
        raise ValueError("orders are 1 to 3")
    spark = docs.sparkSession
    own = docs.select(F.monotonically_increasing_id().alias("row"), F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(learns, F.lit(False)).alias("learns"), "text")
    table = settled(blocks(own, block), "blocks")
    size = table.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"), F.count("*").alias("blocks")).first()
    parts = max(1, -(-size["n"] // part))
    shuffle = int(spark.conf.get("spark.sql.shuffle.partitions"))
    edges = [parts * i // ROUNDS for i in range(ROUNDS + 1)]
    rounds = [settled(answered(asked(table, order, a, z, parts).repartition(max(shuffle, z - a), "part").sortWithinPartitions("part", "block")), "answers") for a, z in zip(edges, edges[1:], strict=False) if z > a]
    answers = reduce(DataFrame.union, rounds)
    r = answers.where("block is null").agg(F.coalesce(F.sum("total"), F.lit(0)).alias("n"), F.coalesce(F.sum("kinds"), F.lit(0)).alias("v")).first()
    root = Root(r["n"], r["v"], prior)
    texts = table.select("block", F.lit(-1).alias("part"), F.lit(None).cast("binary").alias("counts"), *COLUMNS)
    sums = answers.where("block is not null").select("block", "part", "counts", *(F.lit(None).cast("binary").alias(c) for c in COLUMNS))
    both = texts.union(sums).repartition(max(shuffle, size["blocks"] // 8), "block").sortWithinPartitions("block", "part")
    sums = [F.sum(c.split()[0]).alias(c.split()[0]) for c in SCORES.split(", ")[3:]]
    found = settled(summed(both, order, root).groupBy("row").agg(F.first("doc_id").alias("doc_id"), F.first("learns").alias("learns"), *sums).drop("row"), "scores")
    for x in (table, *rounds):
        dropped(x)
    return found, root
