"""Best-fit packing of tokenised documents, improved by swaps between underfull sequences.

What the packing depends on is only how many pieces there are of each length, and lengths run from 1 to the capacity. So
the search runs on that histogram: a *kind* of sequence is a multiset of lengths, held once with the number of sequences
of that kind, and every move acts on all sequences of a kind at the same time. The plan's size is bounded by the capacity
whatever the number of documents; pieces then find their places by their rank among the pieces of equal length, which is
counted in salted groups, so that a length that a third of all pieces have is no hot key.

Null texts count as empty (one end id), repeated rows are packed once each, extra columns are ignored, and an empty
table gives an empty result."""

from __future__ import annotations

import json
import os
import re
import unicodedata
import zlib
from array import array
from collections import Counter, defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import by_size, texts, words_of, written

PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"
PLACED = PIECES + ", sequence_id long, offset long"


class ByteMerges:
    """The merges of a byte-level vocabulary for many pieces at once: pieces of one length are the rows of a matrix, and each step makes
    each row's merge of least rank, the leftmost if there are several, until no row has any."""

    NONE = np.iinfo(np.int32).max

    def __init__(self, model: dict):
        vocab, suffix = model["vocab"], model.get("end_of_word_suffix") or ""
        pairs = [m.split(" ") if isinstance(m, str) else m for m in model["merges"]]
        keys = np.array([vocab[a] << 32 | vocab[b] for a, b in pairs], np.uint64)
        self.made = np.array([vocab[a + b] for a, b in pairs], np.int64)
        # A table of one key a slot, and the keys that found theirs taken in order.
        _, first = np.unique(self.slot(keys), return_index=True)
        self.at, self.rank = np.zeros(1 << 20, np.uint64), np.full(1 << 20, self.NONE, np.int32)
        self.at[self.slot(keys[first])], self.rank[self.slot(keys[first])] = keys[first], first
        rest = np.setdiff1d(np.arange(len(keys)), first)
        rest = rest[np.argsort(keys[rest])]
        self.more, self.more_rank = np.append(keys[rest], np.uint64(2**64 - 1)), np.append(rest, self.NONE).astype(np.int32)
        shown = {*range(33, 127), *range(161, 173), *range(174, 256)}  # bytes that stand for themselves in a byte-level vocabulary
        hidden = iter(range(256, 512))
        signs = [chr(b if b in shown else next(hidden)) for b in range(256)]
        self.inner, self.last = (np.array([vocab[c + x] for c in signs], np.int64) for x in ("", suffix))

    @staticmethod
    def slot(keys: np.ndarray) -> np.ndarray:
        return (keys * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(44)

    def ranks(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        keys = (a << 32 | b).view(np.uint64)
        at = self.slot(keys)
        out = np.where(self.at[at] == keys, self.rank[at], self.NONE)
        near = np.searchsorted(self.more, keys)
        return np.where(self.more[near] == keys, self.more_rank[near], out)

    def __call__(self, raw: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all pieces in a row, and how many each has. ``raw``: the pieces' bytes; ``ends``: where each begins and the last ends."""
        lengths, sizes, done = np.diff(ends), np.zeros(len(ends) - 1, np.int64), []
        for n in np.unique(lengths[lengths > 0]).tolist():
            rows = np.flatnonzero(lengths == n)
            ids = raw[ends[rows][:, None] + np.arange(n)]
            ids = np.concatenate([self.inner[ids[:, :-1]], self.last[ids[:, -1:]]], axis=1)
            rank = self.ranks(ids[:, :-1], ids[:, 1:])
            while len(rows):
                at = rank.argmin(axis=1) if ids.shape[1] > 1 else np.zeros(len(rows), np.int64)
                least = rank[np.arange(len(rows)), at] if ids.shape[1] > 1 else np.full(len(rows), self.NONE)
                over = least == self.NONE
                if over.any():
                    done.append((rows[over], ids[over]))
                    sizes[rows[over]] = ids.shape[1]
                    go = ~over
                    rows, ids, rank, at, least = rows[go], ids[go], rank[go], at[go], least[go]
                if not len(rows):
                    break
                each, cols = np.arange(len(rows)), np.arange(ids.shape[1] - 1)
                ids = np.take_along_axis(ids, cols + (cols > at[:, None]), axis=1)
                ids[each, at] = self.made[least]
                cols = cols[:-1]
                rank = np.take_along_axis(rank, cols + (cols >= at[:, None]), axis=1)
                left, right = np.flatnonzero(at > 0), np.flatnonzero(at < len(cols))
                rank[left, at[left] - 1] = self.ranks(ids[left, at[left] - 1], ids[left, at[left]])
                rank[right, at[right]] = self.ranks(ids[right, at[right]], ids[right, at[right] + 1])
        first, out = np.cumsum(sizes) - sizes, np.zeros(sizes.sum(), np.uint32)
        for rows, ids in done:
            out[first[rows][:, None] + np.arange(ids.shape[1])] = ids
        return out, sizes


def gathered(flat: np.ndarray, first: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """The runs of ``flat`` that begin at ``first`` and have these sizes, in a row."""
    ends = np.cumsum(sizes)
    return flat[np.repeat(first - ends + sizes, sizes) + np.arange(ends[-1] if len(ends) else 0)]


def strings(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """A string column's bytes, and where each row's begin and the last ends."""
    ends = np.frombuffer(column.buffers()[1], np.int32)[column.offset : column.offset + len(column) + 1]
    return np.frombuffer(column.buffers()[2] or b"", np.uint8), ends.astype(np.int64)


class Segmenter:
    """Token ids of whole texts. Where the tokenizer's own split drops white space, and so never joins what white space separates, the
    ids of a text are those of its words in turn, and each word is encoded once and kept; a tokenizer that may join words
    gets whole texts. Kept words are in two generations: those met since the last turn, and those before; a word met
    again moves to the young ones, and the old ones go when the young ones are many.

    Words that are new go to the tokenizer, or, if it is of the byte-level kind that ``SPLIT`` describes and the word is of Latin
    characters, are split and merged here, all of a batch at once."""

    LONGEST, MOST_KEPT = 64, 300_000
    PROBE = "one two's\tthree,\n4 5\r\n\u00e9\u0301 \u4e2d \x0b\x0c!? <|x|> a.b  _c- \u00c9\u00df9\u00bd\u00aa\u00b5 we'll\u00a0I'm 'Re"
    #: Fixed value: the split pattern of the byte-level tokenizers whose merges are made here.
    SPLIT = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
    _ours: dict[str, Segmenter] = {}

    @classmethod
    def of(cls, path: str) -> Segmenter:
        """One for each path and process: what it has learnt serves the next task too."""
        if path not in cls._ours:
            cls._ours[path] = cls(path)
        return cls._ours[path]

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.whole = Tokenizer.from_file(path)
        spec = json.loads(self.whole.to_str())
        self.merges = None
        self.by_word = self.drops_space(spec)
        self.young: dict[bytes, bytes] = {}
        self.old: dict[bytes, bytes] = {}
        if self.by_word and self.merges_here(spec):
            latin = [(chr(c), unicodedata.category(chr(c))) for c in range(0x250)]
            letter, number = ("".join(re.escape(c) for c, k in latin if k[0] == x) for x in "LN")
            space = r"\x09-\x0d \x85\xa0"
            self.latin = re.compile("(?!.*<[|])[\x00-\u012f\u0131-\u024f]*")
            self.piece = re.compile(f"\n|'s|'t|'re|'ve|'m|'ll|'d|[{letter}]+|[{number}]|[^{space}{letter}{number}]+")
            self.merges = ByteMerges(spec["model"])

    @classmethod
    def merges_here(cls, spec: dict) -> bool:
        """Whether the tokenizer is lower case, ``SPLIT``, bytes and plain merges, all of which the code here does."""
        normal = [(n["type"], n.get("pattern"), n.get("content")) for n in (spec.get("normalizer") or {}).get("normalizers", [])]
        split = (spec.get("pre_tokenizer") or {}).get("pretokenizers", [])
        model = spec["model"]
        return (
            normal == [("NFC", None, None), ("Replace", {"Regex": r"\s+"}, " "), ("Lowercase", None, None)]
            and [x["type"] for x in split] == ["Split", "ByteLevel"]
            and split[0]["pattern"] == {"Regex": cls.SPLIT}
            and not (split[1]["add_prefix_space"] or split[1]["use_regex"])
            and model["type"] == "BPE"
            and not any(model.get(x) for x in ("dropout", "continuing_subword_prefix", "byte_fallback", "ignore_merges"))
            and all("<|" in t["content"] for t in spec["added_tokens"])
        )

    def drops_space(self, spec: dict) -> bool:
        """Whether the tokenizer's first split drops white space, none of its parts strips or prefixes texts, and none of its own
        added tokens holds any; a probe must agree."""
        split = spec.get("pre_tokenizer") or {}
        parts = split.get("pretokenizers", [split])
        first = parts[0]
        drops = first.get("type") in ("WhitespaceSplit", "BertPreTokenizer", "Whitespace") or (first.get("type") == "Split" and first["pattern"] == {"Regex": self.SPLIT} and first["behavior"] == "Removed" and first["invert"])
        bare = not any(x.get("add_prefix_space") for x in parts) and all(t["content"].split() == [t["content"]] and not (t["lstrip"] or t["rstrip"]) for t in spec.get("added_tokens", []))
        if not (drops and bare) or spec.get("truncation") or spec.get("padding"):
            return False
        return [i for ids in self.encoded(self.PROBE.encode().split()) for i in ids] == self.encoded([self.PROBE.encode()])[0]

    def encoded(self, batch: list[bytes]) -> list[list[int]]:
        return [e.ids for e in self.whole.encode_batch_fast([w.decode("utf-8", "replace") for w in batch], add_special_tokens=False)]

    def learnt(self, new: list[bytes]) -> dict[bytes, bytes]:
        """The ids of words, as bytes."""
        mine: list[bytes] = []
        if self.merges:
            text = b"\n".join(new).decode("utf-8", "replace").split("\n")
            mine = [w for w, t in zip(new, text, strict=True) if len(w) <= self.LONGEST and self.latin.fullmatch(t)] if new else []
        out = {}
        if mine:
            pieces = pa.array(self.piece.findall(b"\n".join(mine).decode().lower() + "\n"), pa.string()).dictionary_encode()
            ids, sizes = self.merges(*strings(pieces.dictionary))
            first, at, stop = np.cumsum(sizes) - sizes, pieces.indices.to_numpy(), pieces.dictionary.index("\n").as_py()
            sizes[stop] = 0  # what ends a word has no ids
            flat = gathered(ids, first[at], sizes[at]).tobytes()
            ends = [0, *(4 * np.cumsum(sizes[at])[at == stop]).tolist()]
            out = {w: flat[a:z] for w, a, z in zip(mine, ends, ends[1:], strict=False)}
        other = [w for w in new if w not in out]
        return out | {w: array("I", ids).tobytes() for w, ids in zip(other, self.encoded(other), strict=True)}

    def known(self, words: list[bytes]) -> list[bytes]:
        """The ids of distinct words, as bytes."""
        if len(self.young) > self.MOST_KEPT // 2:
            self.old, self.young = self.young, {}
        young, old = self.young, self.old
        unseen = [w for w in words if w not in young]
        new = [w for w in unseen if w not in old]
        young.update((w, old[w]) for w in unseen if w in old)
        young.update(self.learnt(new))
        out = [young[w] for w in words]
        for w in new:
            if len(w) > self.LONGEST:
                del young[w]
        return out

    def __call__(self, column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """All texts' ids in a row, and where each text's begin and the last ends. Null texts have none."""
        if not self.by_word:
            ids = [np.array(x, np.uint32) for x in self.encoded([t or b"" for t in texts(column)])]
            return np.concatenate([np.zeros(0, np.uint32), *ids]), np.cumsum([0, *map(len, ids)])
        words, first = words_of(column)
        coded = words.dictionary_encode()
        raw, ends = strings(coded.dictionary)
        raw, ends = raw.tobytes(), ends.tolist()
        found = self.known([raw[a:z] for a, z in zip(ends, ends[1:], strict=False)])
        sizes = np.fromiter(map(len, found), np.int64, len(found)) // 4
        at = coded.indices.to_numpy()
        return gathered(np.frombuffer(b"".join(found), np.uint32), (np.cumsum(sizes) - sizes)[at], sizes[at]), np.concatenate([[0], np.cumsum(sizes[at])])[first]


def cut(docs: DataFrame, tokenizer_path: str, capacity: int, end_id: int = 1) -> DataFrame:
    """One row per piece: only documents longer than ``capacity`` have more than one."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids_of = Segmenter.of(tokenizer_path)
        for b in by_size(batches, 1):
            ids, first = ids_of(b.column(1))
            raw = memoryview(np.insert(ids, first[1:], end_id).astype("<u4")).cast("B")
            sizes = np.diff(first) + 1
            pieces = -(-sizes // capacity)
            of, doc = np.repeat(np.arange(len(sizes)), pieces), first[:-1] + np.arange(len(sizes))
            piece = np.arange(len(of)) - np.repeat(np.cumsum(pieces) - pieces, pieces)
            start = piece * capacity
            length = np.minimum(sizes[of] - start, capacity)
            crc = [zlib.crc32(raw[4 * a : 4 * z]) for a, z in zip((doc[of] + start).tolist(), (doc[of] + start + length).tolist(), strict=True)]
            yield pa.RecordBatch.from_arrays([b.column(0).take(pa.array(of)), pa.array(piece, pa.int32()), pa.array(start), pa.array(length), pa.array(crc, pa.int64())], names=[c.split()[0] for c in PIECES.split(", ")])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, PIECES)


Kind = tuple[tuple[int, int], ...]  # (length, how many), longest first


def best_fit(histogram: dict[int, int], capacity: int) -> Counter[Kind]:
    """Best-fit decreasing on counts: all pieces of one length go, kind by kind, to the tightest room left."""
    rooms: dict[int, list[tuple[dict[int, int], int]]] = defaultdict(list)  # room left -> (contents, sequences)
    open_rooms = np.zeros(capacity + 1, bool)
    for length in sorted(histogram, reverse=True):
        n = histogram[length]
        while n:
            tight = int(np.argmax(open_rooms[length:])) + length
            if open_rooms[tight]:
                kept, c = rooms[tight].pop()
                if c > n:
                    rooms[tight].append((kept, c - n))
                open_rooms[tight] = bool(rooms[tight])
                took, each = min(c, n), 1
                n -= took
            else:
                each = min(capacity // length, n)
                kept, took, tight = {}, n // each, capacity
                n -= took * each
            left = tight - each * length
            rooms[left].append((kept | {length: kept.get(length, 0) + each}, took))
            open_rooms[left] = True
    out: Counter[Kind] = Counter()
    for group in rooms.values():
        for kept, c in group:
            out[tuple(sorted(kept.items(), reverse=True))] += c
    return out


def swapped(kinds: Counter[Kind], capacity: int, effort: int = 6_000) -> Counter[Kind]:
    """Local search: the least filled kind gives one document, or two, for one document or none of another underfull kind,
    choosing the move that adds most to the fuller one. Each move raises the sum of squared fills, so that the search ends: at
    the lower bound on sequences, when no kind has a move, or after ``effort`` tries (of a few milliseconds each; how many kinds there
    are depends on the capacity, not on the corpus). Sequences that end empty vanish. A kind that found no move is tried
    again only with kinds that have come up since."""
    fill = lambda k: sum(a * m for a, m in k)
    total = sum(fill(k) * c for k, c in kinds.items())
    least, count, now = -(-total // capacity), sum(kinds.values()), 0
    born: dict[Kind, int] = dict.fromkeys(kinds, 0)  # when a kind came up, or more sequences became of it
    tried: dict[Kind, int] = {}  # when a kind last found no move
    under = {k: fill(k) for k in kinds if fill(k) < capacity}
    while count > least and effort > 0:
        now += 1
        moved = False
        for giver in sorted(under, key=lambda k: (under[k], k)):
            effort -= 1
            since = tried.get(giver, -1)
            takers = [k for k in under if born[k] >= since and (k != giver or kinds[k] > 1)]
            found = best_move(giver, takers, under, capacity) if takers else None
            if found is None:
                tried[giver] = now
                continue
            taker, gift, gave = found
            n = kinds[giver] // 2 if taker == giver else min(kinds[giver], kinds[taker])
            one, other = Counter(dict(giver)), Counter(dict(taker))
            for a in gift:
                one[a] -= 1
                other[a] += 1
            if gave:
                one[gave] += 1
                other[gave] -= 1
            for k, d in ((giver, -n), (taker, -n), *((tuple(sorted(((a, m) for a, m in x.items() if m), reverse=True)), n) for x in (one, other))):
                kinds[k] += d
                if d > 0:
                    born[k] = now
                    if k and fill(k) < capacity:
                        under[k] = fill(k)
                if not kinds[k] or not k:
                    count -= n if not k else 0
                    del kinds[k]
                    under.pop(k, None)
            moved = True
            break
        if not moved:
            break
    return kinds


def best_move(giver: Kind, takers: list[Kind], under: dict[Kind, int], capacity: int) -> tuple[Kind, tuple[int, ...], int] | None:
    """(taker, what it gets, what it gives back or 0): what adds most to a taker that ends fuller than the giver was."""
    back = [(i, b) for i, k in enumerate(takers) for b in (0, *(a for a, _ in k))]
    who, b = np.array(back).T
    fills = np.array([under[k] for k in takers])[who]
    room, ahead = capacity - fills, fills - under[giver]
    gifts = [(a,) for a, _ in giver] + [(a, z) for i, (a, m) in enumerate(giver) for z, _ in giver[i if m > 1 else i + 1 :]]
    best = (0, (), -1)
    for gift in gifts:
        gain = sum(gift) - b
        gain = np.where((gain > 0) & (gain <= room) & (ahead + gain > 0), gain, 0)
        at = int(np.argmax(gain))
        best = max(best, (int(gain[at]), gift, at))
    gain, gift, at = best
    return (takers[who[at]], gift, int(b[at])) if gain else None


def plan(histogram: dict[int, int], capacity: int, effort: int = 6_000) -> np.ndarray:
    """Rows (length, first rank, per sequence, first sequence, offset), sorted: pieces of a length whose ranks follow the first
    rank fill the sequences that follow the first sequence, so many in each."""
    kinds = swapped(best_fit(histogram, capacity), capacity, effort)
    rank: Counter[int] = Counter()
    rows, sequence = [], 0
    for kind, c in sorted(kinds.items(), reverse=True):
        offset = 0
        for length, m in kind:
            rows.append((length, rank[length], m, sequence, offset))
            rank[length] += m * c
            offset += m * length
        sequence += c
    return np.array(sorted(rows), np.int64).reshape(-1, 5)


def pack(docs: DataFrame, tokenizer_path: str, capacity: int = 4096) -> DataFrame:
    """Columns of :data:`PLACED`, a row per piece."""
    pieces = written(cut(docs, tokenizer_path, capacity), "pieces")
    histogram = {r["length"]: r["n"] for r in pieces.groupBy("length").agg(F.count("*").alias("n")).collect()}  # at most ``capacity`` rows
    rows = plan(histogram, capacity)
    salts = min(65_536, max(16, sum(histogram.values()) // 2_000))
    salted = pieces.withColumn("salt", F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32"), F.lit(salts)))
    before = salted.groupBy("length", "salt").agg(F.count("*").alias("n")).withColumn("before", F.sum("n").over(Window.partitionBy("length").orderBy("salt")) - F.col("n")).drop("n")
    ranked = salted.withColumn("own", F.row_number().over(Window.partitionBy("length", "salt").orderBy("doc_id", "piece"))).join(before, ["length", "salt"])
    ranked = ranked.select(*(c.split()[0] for c in PIECES.split(", ")), (F.col("before") + F.col("own") - 1).alias("rank"))
    return ranked.mapInArrow(placer(rows), PLACED)


def placer(rows: np.ndarray):
    first = (rows[:, 0] << 45) | rows[:, 1]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            length, rank = (b.column(i).to_numpy(zero_copy_only=False).astype(np.int64) for i in (3, 5))
            at = np.searchsorted(first, (length << 45) | rank, "right") - 1
            k, m = rank - rows[at, 1], rows[at, 2]
            yield pa.RecordBatch.from_arrays([*b.columns[:5], pa.array(rows[at, 3] + k // m), pa.array(rows[at, 4] + k % m * length)], names=[c.split()[0] for c in PLACED.split(", ")])

    return run
