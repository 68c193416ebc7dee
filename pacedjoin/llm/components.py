"""Connected components of links, each named by its smallest node."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import written

#: Links that one task may hold at the end (16 bytes each, a few times that while it works).
ONE_TASK = 1 << 20


def roots(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """All nodes and the smallest node each can reach: labels fall along links and along labels until nothing moves."""
    nodes, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y = at[: len(a)], at[len(a) :]
    label = np.arange(len(nodes))
    while True:
        new = label.copy()
        low = np.minimum(label[x], label[y])
        np.minimum.at(new, x, low)
        np.minimum.at(new, y, low)
        np.minimum.at(new, label[x], low)
        np.minimum.at(new, label[y], low)
        new = new[new]
        if (new == label).all():
            return nodes, nodes[label]
        label = new


def contracted(edges: DataFrame) -> DataFrame:
    """The same components with the links of each partition turned into stars."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [(b.column(0).to_numpy(), b.column(1).to_numpy()) for b in batches]
        if held:
            nodes, root = roots(np.concatenate([x for x, _ in held]), np.concatenate([y for _, y in held]))
            yield pa.RecordBatch.from_arrays([pa.array(nodes[nodes != root]), pa.array(root[nodes != root])], names=["a", "b"])

    return edges.select("a", "b").mapInArrow(run, "a long, b long")


def components(edges: DataFrame, one_task: int = ONE_TASK) -> DataFrame:
    """(node, component) of every node of a link other than to itself. Links: columns a and b."""
    now = written(contracted(edges.where("a <> b").select("a", "b")), "links")
    size = now.count()
    while size > one_task:
        # Large star: a node's larger neighbours move to its smallest one; small star: so do its smaller neighbours and itself.
        both = now.union(now.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.least(F.min("b"), F.first("a")).alias("m"))
        large = both.where("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b"))
        large = written(large.where("a <> b").distinct(), "large")
        least = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).union(least.select("a", F.col("m").alias("b")))
        new = written(small.where("a <> b").distinct(), "small")
        settled = new.count() == size and not new.join(now, ["a", "b"], "left_anti").limit(1).count()
        now, size = new, new.count()
        if settled:
            stars = now.select(F.col("a").alias("node"), F.col("b").alias("component"))
            return stars.union(stars.select(F.col("component").alias("node"), "component").distinct())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [(b.column(0).to_numpy(), b.column(1).to_numpy()) for b in batches]
        if held:
            nodes, root = roots(np.concatenate([x for x, _ in held]), np.concatenate([y for _, y in held]))
            yield pa.RecordBatch.from_arrays([pa.array(nodes), pa.array(root)], names=["node", "component"])

    return now.coalesce(1).mapInArrow(run, "node long, component long")
