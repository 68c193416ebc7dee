"""Helpers that the training-data operators share."""

from __future__ import annotations

import gc
import tempfile
import time
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Bytes that separate words: space and the ASCII controls tab to carriage return. ``bytes.split()`` splits on the same six.
WORD_BREAKS = "\x20\x09-\x0d"
ASCII_LOWER = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; one of our own only where the session names none and all runs on this machine (tests)."""
    where = spark.conf.get("spark.checkpoint.dir", None)
    if not where:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("name a folder that driver and executors share in spark.checkpoint.dir")
        where = getattr(shared_dir, "own", None) or tempfile.mkdtemp(prefix="pacedjoin-shared-")
        shared_dir.own = where
        if "://" not in where:
            where = f"file://{where}"
    return where


@contextmanager
def arrow_rows(spark: SparkSession, rows: int) -> Iterator[None]:
    """What runs inside hands Python batches of so many rows, for rows that are large."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(name)
    spark.conf.set(name, min(rows, int(before)) if int(before) > 0 else rows)
    try:
        yield
    finally:
        spark.conf.set(name, before)


def written(df: DataFrame, label: str) -> DataFrame:
    """Write ``df`` as Parquet into the shared folder and read it again: lineage ends here and lost executors cost nothing.
    The files go when the driver's JVM ends."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(target)
    return spark.read.schema(df.schema).parquet(path)


def dropped(df: DataFrame) -> None:
    """Delete the files of a table made by :func:`written` that nothing reads any more."""
    spark = df.sparkSession
    jvm = spark.sparkContext._jvm
    for f in {name.rsplit("/", 1)[0] for name in df.inputFiles()}:
        target = jvm.org.apache.hadoop.fs.Path(f)
        target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


def settled(df: DataFrame, label: str) -> DataFrame:
    """Written; and Spark is told to let go of the shuffle files that led there, which it does soon after it has collected its garbage."""
    out = written(df, label)
    for _ in range(2):
        gc.collect()
        df.sparkSession.sparkContext._jvm.System.gc()
        time.sleep(0.2)
    return out


def free(df: DataFrame, name: str) -> str:
    """The name, or a longer one if ``df`` has such a column."""
    while name.lower() in {c.lower() for c in df.columns}:
        name += "_"
    return name


def crc_mod(col: str, n: int):
    """crc32 of an id as text, modulo n; null ids count as the empty text."""
    return F.crc32(F.coalesce(F.col(col).cast("string"), F.lit("")).cast("binary")) % n


def texts(column: pa.Array) -> list[bytes | None]:
    """A string column as UTF-8 bytes."""
    return column.cast(pa.binary() if pa.types.is_string(column.type) else pa.large_binary()).to_pylist()


def words(text: bytes | None) -> list[bytes]:
    """Lower-cased (A-Z only) words of a whole text."""
    return text.translate(ASCII_LOWER).split() if text else []


def slices(batches: Iterator[pa.RecordBatch], rows: int = 256) -> Iterator[pa.RecordBatch]:
    """Smaller batches, so that what a step holds stays small beside long texts."""
    for batch in batches:
        for at in range(0, batch.num_rows, rows):
            yield batch.slice(at, rows)


def by_size(batches: Iterator[pa.RecordBatch], text: int, most: int = 4 << 20) -> Iterator[pa.RecordBatch]:
    """Slices of at most ``most`` bytes of the string column ``text`` (or one row)."""
    for batch in batches:
        ends = np.cumsum(pc.fill_null(pc.binary_length(batch.column(text)), 0).to_numpy(zero_copy_only=False).astype(np.int64))
        at = 0
        while at < batch.num_rows:
            before = ends[at - 1] if at else 0
            to = max(at + 1, int(np.searchsorted(ends, before + most, "right")))
            yield batch.slice(at, to - at)
            at = to


def words_of(column: pa.Array) -> tuple[pa.Array, np.ndarray]:
    """All texts' words in a row, and where each text's begin and the last ends. Arrow also splits at four control bytes
    that don't separate words; texts with one of these are split here. Empty words may be among them."""
    column = column.fill_null("")
    raw = np.concatenate([np.frombuffer(b, np.uint8) for b in column.buffers()[2:] if b is not None] or [np.zeros(0, np.uint8)])
    if ((raw >= 0x1C) & (raw <= 0x1F)).any():
        split = [t.split() for t in texts(column)]
        return pa.array([w for ws in split for w in ws], pa.binary()).cast(pa.string()), np.cumsum([0, *map(len, split)])
    split = pc.ascii_split_whitespace(column.cast(pa.string()))
    return split.flatten(), np.concatenate([[0], np.cumsum(pc.list_value_length(split).to_numpy())])
