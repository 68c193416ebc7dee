"""From raw documents to packed sequences: each stage's result is written as Parquet and read again by the next."""

from __future__ import annotations

from pacedjoin import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pacedjoin.llm import langid, leaks, linedups, minhash, packing
from pacedjoin.llm.common import crc_mod, dropped, free, table, written


def hidden(docs: DataFrame, *names: str) -> DataFrame:
    """``docs`` with columns of these names set aside under others, for a stage that uses them."""
    return docs.withColumnsRenamed({c: free(docs, f"__own_{c}") for c in names})


def shown(out: DataFrame, docs: DataFrame, *names: str) -> DataFrame:
    return out.select(*(F.col(free(docs, f"__own_{c}")).alias(c) if c in names else F.col(c) for c in docs.columns))


def known_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language can't be told go."""
    model = langid.fit(docs.where(crc_mod("doc_id", 3) != 1).select("text", "lang"))
    own = hidden(docs, "lang_pred", "score")
    found = langid.identify(own, model, own.columns)
    return shown(found.where(F.col("lang_pred") != langid.UNDETERMINED), docs, "lang_pred", "score")


def lines_once(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Later copies of repeated runs of lines go, and with them documents that have nothing else; n_chars follows the text."""
    own = hidden(docs, "n_lines", "n_deleted")
    cut = linedups.deduplicated(own).where((F.col("n_deleted") == 0) | (F.col("text") != "") | F.col("text").isNull())
    if "n_chars" in cut.columns:
        cut = cut.withColumn("n_chars", F.when(F.col("n_deleted") > 0, F.length("text").cast(docs.schema["n_chars"].dataType)).otherwise(F.col("n_chars")))
    return shown(cut, docs, "n_lines", "n_deleted")


def one_of_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return minhash.one_of_each(docs)


def without_benchmarks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with a passage of a benchmark item go."""
    own = hidden(docs, "leaks")
    return shown(leaks.matches(own, table(spark, sf_dir, "benchmark")).where(F.size("leaks") == 0), docs, "leaks")


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack(docs, _tokenizer_assets.path("word_bpe_49k.json"))


STAGES = [
    ("language", known_language),
    ("lines", lines_once),
    ("near copies", one_of_near_copies),
    ("benchmarks", without_benchmarks),
    ("packing", packed),
]

#: SQL can't express the first, third, fourth and fifth stage.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, before = table(spark, sf_dir, "documents"), None
    for name, stage in STAGES:
        docs = written(stage(spark, docs, sf_dir), name.replace(" ", "-"))
        if before is not None:
            dropped(before)
        before = docs
    return docs
