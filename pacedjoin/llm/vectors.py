"""Near-duplicate embeddings by tiled comparison in principal-component order.

Unit vectors are turned so that the leading dimensions carry most of the variance. Products are summed over leading dimensions
first; what the rest can add is at most the product of the two suffix norms, so most pairs stop early, and those left
after the last stage are decided by their full cosine in double precision.

Tiles are the cells of a tree of median splits over the leading coordinates and the suffix norm. These coordinates never move
two vectors further apart than they are, so a vector has to visit only cells within the threshold's distance of it, and
of two cells only the later one is visited. The tree is fitted on a bounded sample, which decides balance only: every
vector has a home and makes every visit it needs. A cell with more vectors than a tile may hold is dealt out over several.
Tiles are streamed: the home vectors are held, visitors pass in batches, and each block gives link counts and a spanning
forest, never its pairs.

Vectors that are null, empty, zero, or hold null or non-finite components link with nothing, as do rows with a null id. Vectors
of each length are compared among themselves. Equal vectors are compared once and counted by their number, repeated rows
being vectors of their own; extra columns are ignored and an empty table gives an empty result."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import written
from .components import components, roots

LEADING, STAGES, BLOCK = 8, (8, 16, 32), 1024
#: Levels of the tree at most: with a full tile in each cell, 67 million vectors of a length; cells beyond that are dealt out.
DEEPEST = 14
#: For rounding in the turned coordinates; the final decision has none.
SLACK = 1e-9


def units(raw: list[bytes], size: int) -> np.ndarray:
    """Unit vectors of so many components, which are of four or eight bytes."""
    x = np.frombuffer(b"".join(raw), np.float32 if len(raw[0]) == 4 * size else np.float64).reshape(len(raw), size).astype(np.float64)
    x = x / np.abs(x).max(axis=1, keepdims=True)  # so that no square overflows or vanishes
    return x / np.linalg.norm(x, axis=1, keepdims=True)


def read(vectors: DataFrame) -> DataFrame:
    """vec_id, and of usable vectors their length, raw bytes and class. Components are doubles if the table's are, else floats."""
    double = isinstance(vectors.schema["embedding"].dataType, T.ArrayType) and isinstance(vectors.schema["embedding"].dataType.elementType, (T.DoubleType, T.DecimalType, T.IntegralType))
    kind = np.float64 if double else np.float32

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            size, raw, of = [], [], []
            for i, v in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                x = None if i is None or not v.is_valid or v.values.null_count or not len(v.values) else v.values.to_numpy().astype(kind)
                good = x is not None and bool(np.isfinite(x).all()) and bool(x.any())
                data = (x + kind(0)).tobytes() if good else None  # no negative zeros: equal vectors have equal bytes
                size.append(len(x) if good else None)
                raw.append(data)
                of.append(int.from_bytes(hashlib.blake2b(data, digest_size=8).digest(), "little", signed=True) if good else None)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(size, pa.int32()), pa.array(raw, pa.binary()), pa.array(of, pa.int64())], names=["vec_id", "size", "raw", "class"])

    return vectors.select(F.col("vec_id").cast("long"), F.col("embedding").cast("array<double>" if double else "array<float>")).mapInArrow(run, "vec_id long, size int, raw binary, class long")


def principal(classes: DataFrame, size: int) -> np.ndarray:
    """Columns: directions by falling second moment over all vectors. Each task sends one matrix, and a few tasks add these up."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((size, size))
        for b in batches:
            x = units(b.column(0).to_pylist(), size) if b.num_rows else np.zeros((0, size))
            total += x.T @ x
        yield pa.RecordBatch.from_arrays([pa.array([total.tobytes()], pa.binary())], names=["m"])

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(size * size)
        for b in batches:
            for m in b.column(0).to_pylist():
                total += np.frombuffer(m)
        yield pa.RecordBatch.from_arrays([pa.array([total.tobytes()], pa.binary())], names=["m"])

    sums = classes.select("raw").mapInArrow(run, "m binary").repartition(8).mapInArrow(add, "m binary").collect()
    _, v = np.linalg.eigh(sum(np.frombuffer(r["m"]).reshape(size, size) for r in sums))
    return np.ascontiguousarray(v[:, ::-1])


@dataclass
class Cells:
    """A tree of splits: node i sends coordinate ``axis[i]`` below ``at[i]`` to 2 i + 1, else to 2 i + 2; leaves are boxes."""

    turn: np.ndarray
    axis: np.ndarray
    at: np.ndarray

    @classmethod
    def fit(cls, turn: np.ndarray, sample: np.ndarray, depth: int) -> Cells:
        z = coordinates(sample @ turn)
        inner = (1 << depth) - 1
        axis, at = np.zeros(inner, int), np.zeros(inner)
        held = {0: np.arange(len(z))}
        for i in range(inner):
            mine = z[held[i]] if len(held[i]) else z
            axis[i] = int(np.argmax(mine.std(axis=0)))
            at[i] = float(np.median(mine[:, axis[i]]))
            for child, below in ((2 * i + 1, True), (2 * i + 2, False)):
                held[child] = held[i][(z[held[i], axis[i]] < at[i]) == below]
            del held[i]
        return cls(turn, axis, at)

    def home(self, z: np.ndarray) -> np.ndarray:
        node = np.zeros(len(z), int)
        while len(z) and node[0] < len(self.axis):
            node = 2 * node + 2 - (z[np.arange(len(z)), self.axis[node]] < self.at[node])
        return node - len(self.axis)

    def near(self, z: np.ndarray, distance: float) -> Iterator[tuple[int, np.ndarray]]:
        """Leaves, and the rows within the distance of them: rows go down the tree only where a node's box is near."""
        stack = [(0, np.arange(len(z)), np.full(z.shape[1], -np.inf), np.full(z.shape[1], np.inf))]
        while stack:
            node, rows, low, high = stack.pop()
            off = np.maximum(low - z[rows], 0) + np.maximum(z[rows] - high, 0)
            rows = rows[(off * off).sum(axis=1) <= distance * distance]
            if not len(rows):
                continue
            if node >= len(self.axis):
                yield node - len(self.axis), rows
                continue
            axis, at = self.axis[node], self.at[node]
            for child, below in ((2 * node + 1, True), (2 * node + 2, False)):
                a, z_ = low.copy(), high.copy()
                (z_ if below else a)[axis] = at
                stack.append((child, rows, a, z_))


def coordinates(y: np.ndarray) -> np.ndarray:
    """Leading coordinates and suffix norm: no two vectors are further apart in these than they are."""
    return np.column_stack([y[:, :LEADING], np.sqrt(np.maximum(1 - (y[:, :LEADING] ** 2).sum(axis=1), 0.0))])


class Side:
    """Vectors ready for comparison: full, turned, and suffix norms at each stage."""

    def __init__(self, ids: np.ndarray, counts: np.ndarray, raw: list[bytes], turn: np.ndarray):
        self.ids, self.counts, self.full = ids, counts, units(raw, len(turn))
        self.turned = self.full @ turn
        self.suffix = [np.sqrt(np.maximum((self.turned[:, k:] ** 2).sum(axis=1), 0)) for k in STAGES]


def linked(x: Side, y: Side, i: slice, j: slice, cosine: float) -> tuple[np.ndarray, np.ndarray]:
    """Index pairs of a block with at least that cosine."""
    k = STAGES[0]
    part = x.turned[i, :k] @ y.turned[j, :k].T
    a, b = np.nonzero(part + x.suffix[0][i, None] * y.suffix[0][None, j] >= cosine - SLACK)
    part, a, b = part[a, b], a + i.start, b + j.start
    for s, n in enumerate(STAGES[1:], 1):
        if n >= x.full.shape[1] or not len(a):
            break
        part = part + np.einsum("ij,ij->i", x.turned[a, STAGES[s - 1] : n], y.turned[b, STAGES[s - 1] : n])
        good = part + x.suffix[s][a] * y.suffix[s][b] >= cosine - SLACK
        part, a, b = part[good], a[good], b[good]
    good = np.einsum("ij,ij->i", x.full[a], y.full[b]) >= cosine
    return a[good], b[good]


def compared(tiles: DataFrame, turn: np.ndarray, cosine: float) -> DataFrame:
    """From tile, visits, class, n and raw, sorted in each partition: (a, b, n): links of a forest (n null) and link counts (b null)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tile, home, waiting = None, None, []
        stars: list[tuple[np.ndarray, np.ndarray]] = []

        def out(a, b, n):
            return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64()) if b is not None else pa.nulls(len(a), pa.int64()), pa.array(n, pa.int64()) if n is not None else pa.nulls(len(a), pa.int64())], names=["a", "b", "n"])

        def settle():
            a, b = (np.concatenate(c) for c in zip(*stars, strict=True))
            stars.clear()
            nodes, root = roots(a, b)
            return out(nodes[nodes != root], root[nodes != root], None)

        def meet(x: Side, y: Side, same: bool) -> Iterator[pa.RecordBatch]:
            gain_x, gain_y = np.zeros(len(x.ids), np.int64), np.zeros(len(y.ids), np.int64)
            for i in range(0, len(x.ids), BLOCK):
                for j in range(i if same else 0, len(y.ids), BLOCK):
                    a, b = linked(x, y, slice(i, min(i + BLOCK, len(x.ids))), slice(j, min(j + BLOCK, len(y.ids))), cosine)
                    if same and i == j:
                        a, b = a[a < b], b[a < b]
                    if len(a):
                        gain_x += np.bincount(a, y.counts[b], len(x.ids)).astype(np.int64)
                        gain_y += np.bincount(b, x.counts[a], len(y.ids)).astype(np.int64)
                        nodes, root = roots(x.ids[a], y.ids[b])
                        stars.append((nodes, root))
                        if sum(len(s[0]) for s in stars) > 500_000:
                            yield settle()
            for side, gain in ((x, gain_x), (y, gain_y)):
                yield out(side.ids[gain > 0], None, gain[gain > 0])

        def close() -> Iterator[pa.RecordBatch]:
            nonlocal home
            if home is None and waiting:
                ids, counts, raw = zip(*waiting, strict=True)
                waiting.clear()
                home = Side(np.array(ids), np.array(counts), list(raw), turn)
                yield from meet(home, home, True)

        for batch in batches:
            t, v, c, n, raw = (batch.column(k).to_pylist() for k in range(5))
            at = 0
            while at < len(t):
                if t[at] != tile:
                    yield from close()
                    tile, home = t[at], None
                    waiting.clear()
                end = at
                while end < len(t) and t[end] == tile and v[end] == v[at]:
                    end += 1
                if not v[at]:
                    waiting += zip(c[at:end], n[at:end], raw[at:end], strict=True)
                else:
                    yield from close()
                    if home is not None:
                        yield from meet(home, Side(np.array(c[at:end]), np.array(n[at:end]), raw[at:end], turn), False)
                at = end
        yield from close()
        if stars:
            yield settle()

    return tiles.mapInArrow(run, "a long, b long, n long")


def links_of(classes: DataFrame, size: int, many: int, cosine: float, tile: int, sample: int) -> DataFrame:
    """Links among vectors of one length, of which there are ``many``."""
    turn = principal(classes, size)
    depth = max(0, min(DEEPEST, int(np.ceil(np.log2(many / tile)))))
    wanted = max(sample, 16 << depth)  # at most 2**18 vectors
    drawn = classes.where(F.pmod(F.col("class"), F.lit(1 << 30)) < int(min(1.0, wanted / many) * (1 << 30))).select("raw").collect()
    cells = Cells.fit(turn, units([r["raw"] for r in drawn], size) if drawn else np.eye(1, size), depth)
    shared = classes.sparkSession.sparkContext.broadcast(cells)

    def homes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = shared.value
        for b in batches:
            if b.num_rows:
                yield pa.RecordBatch.from_arrays([pa.array(c.home(coordinates(units(b.column(0).to_pylist(), size) @ c.turn)))], names=["cell"])

    count = {r["cell"]: r["k"] for r in classes.select("raw").mapInArrow(homes, "cell long").groupBy("cell").agg(F.count("*").alias("k")).collect()}  # at most 2**DEEPEST cells
    deals = {cell: -(-k // (2 * tile)) for cell, k in count.items()}
    reach = float(np.sqrt(2 - 2 * cosine)) + 1e-6

    def visits(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = shared.value
        for b in batches:
            if not b.num_rows:
                continue
            ids, n, raw = b.column(0).to_numpy(), b.column(1).to_numpy(), b.column(2)
            z = coordinates(units(raw.to_pylist(), size) @ c.turn)
            home = c.home(z)
            deal = ids.view(np.uint64) % np.array([deals[h] for h in home.tolist()], np.uint64)
            for leaf, close in c.near(z, reach):
                own = home[close] == leaf
                for part in range(deals.get(leaf, 0)):
                    mine = close[own & (deal[close] == part)]
                    come = close[(home[close] < leaf) | (own & (deal[close] < part))]
                    for k, visit in ((mine, False), (come, True)):
                        if len(k):
                            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(k), leaf << 32 | part)), pa.array(np.full(len(k), visit)), pa.array(ids[k]), pa.array(n[k]), raw.take(pa.array(k))], names=["tile", "visits", "class", "n", "raw"])

    dealt = classes.select("class", "n", "raw").mapInArrow(visits, "tile long, visits boolean, class long, n long, raw binary")
    return written(compared(dealt.repartition("tile").sortWithinPartitions("tile", "visits"), turn, cosine), "links")


def near_duplicates(vectors: DataFrame, cosine: float = 0.95, tile: int = 4096, sample: int = 1 << 16) -> DataFrame:
    """vec_id, n_links, component_id and kept of every row."""
    rows = written(read(vectors), "vectors")
    classes = rows.where("size is not null").groupBy("class").agg(F.first("size").alias("size"), F.min("vec_id").alias("first_id"), F.count("*").alias("n"), F.first("raw").alias("raw"))
    classes = written(classes, "classes")
    sizes = classes.groupBy("size").agg(F.count("*").alias("many")).where("many > 1").sort("size").collect()  # a few
    links = vectors.sparkSession.createDataFrame([], "a long, b long, n long")
    for r in sizes:
        links = links.union(links_of(classes.where(F.col("size") == r["size"]), r["size"], r["many"], cosine, tile, sample))
    degree = links.where("n is not null").groupBy(F.col("a").alias("class")).agg(F.sum("n").alias("others"))
    label = components(links.where("b is not null").select("a", "b")).withColumnRenamed("node", "class")
    named = classes.select("class", "first_id", "n").join(label, "class", "left").join(degree, "class", "left").withColumn("component", F.coalesce("component", "class"))
    least = named.groupBy("component").agg(F.min("first_id").alias("component_id"))
    of = named.join(least, "component").select("class", "component_id", (F.coalesce("others", F.lit(0)) + F.col("n") - 1).alias("links"))
    out = rows.select("vec_id", "class").join(of, "class", "left")
    out = out.select("vec_id", F.coalesce("links", F.lit(0)).cast("long").alias("n_links"), F.coalesce("component_id", "vec_id").alias("component_id"))
    return out.withColumn("kept", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(True)))
