"""Queries of the training-data operators: each applies one with production parameters to its whole table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import crc_mod, table


def op1_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from pacedjoin import _tokenizer_assets

    from .packing import pack

    return pack(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))


def op2_principal_tiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .vectors import near_duplicates

    return near_duplicates(table(spark, sf_dir, "embeddings"))


def op3_bayesian_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .minhash import near_duplicates

    return near_duplicates(table(spark, sf_dir, "documents"))


def op4_association_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .urlfilter import judge

    return judge(table(spark, sf_dir, "pages"), table(spark, sf_dir, "labels"))


def op5_chat_machine(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .chat import digests, segments

    probe = "</s>[INST] ok [/INST]"
    own = spark.createDataFrame([(-1, 0, "user", probe), (-1, 1, "assistant", probe)], "conv_id long, turn long, role string, text string")
    rows = table(spark, sf_dir, "conversations").select(F.col("conv_id").cast("long"), F.col("turn").cast("long"), "role", "text").unionByName(own)
    return digests(segments(rows))


def op6_qgram_leaks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A row for each document and benchmark item found in it."""
    from .leaks import matches

    found = matches(table(spark, sf_dir, "documents").select("doc_id", "text"), table(spark, sf_dir, "benchmark"))
    return found.select("doc_id", F.explode("leaks").alias("leak")).select("doc_id", "leak.*")


def op7_ppm_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .langid import fit, identify

    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang").withColumn("held_out", crc_mod("doc_id", 3) == 1)
    return identify(docs, fit(docs.where("not held_out")), ["doc_id", "held_out"])


def op8_toxic_segments(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .toxicity import fit, score

    docs = table(spark, sf_dir, "documents").select("doc_id", "text").withColumn("held_out", crc_mod("doc_id", 4) == 2)
    lexicon = fit(docs, table(spark, sf_dir, "labels").where(crc_mod("doc_id", 4) != 2))
    scored = score(docs, lexicon, ["doc_id", "held_out"])
    return scored.select("doc_id", "held_out", "score", (F.col("score") >= 0.3).cast("int").alias("predicted"), "passages")


def op9_suffix_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .linedups import deduplicated

    return deduplicated(table(spark, sf_dir, "documents").select("doc_id", "text")).select("doc_id", "n_lines", "n_deleted", "text")


def op10_backoff_automaton(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .ngram import score

    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    scores, root = score(docs, crc_mod("doc_id", 10) != 0)
    return scores.select("doc_id", (~F.col("learns")).alias("held_out"), "n_tokens", "n_known", F.lit(root.total).cast("long").alias("train_tokens"), "base_score", "score")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {name: f for name, f in globals().items() if name.startswith("op") and name[2].isdigit()}


def oracle_sql() -> dict[str, str]:
    return {"op9_suffix_line_dedup": LINES_SQL}


#: Runs are found from pairs of equal lines on one diagonal.
LINES_SQL = """
with split as (
  select doc_id, generate_subscripts(string_split(text, chr(10)), 1) - 1 as pos, unnest(string_split(text, chr(10))) as line from documents where text is not null
), lines as (select doc_id, pos, line, length(line) + 1 as chars from split),
again as (select line from lines group by line having count(*) > 1),
few as (select l.* from lines l join again using (line)),
pairs as (
  select a.doc_id, a.pos, a.chars, b.doc_id as other, a.pos - b.pos as diagonal
  from few a join few b on a.line = b.line and (b.doc_id < a.doc_id or (b.doc_id = a.doc_id and b.pos < a.pos))
), stretches as (
  select *, pos - row_number() over (partition by doc_id, other, diagonal order by pos) as part from pairs
), sums as (
  select doc_id, pos, sum(chars) over (partition by doc_id, other, diagonal, part) as total from stretches
), gone as (select distinct doc_id, pos from sums where total >= 120),
kept as (
  select l.doc_id, count(*) as n_lines, count(g.pos) as n_deleted, coalesce(string_agg(case when g.pos is null then l.line end, chr(10) order by l.pos), '') as text
  from lines l left join gone g on l.doc_id = g.doc_id and l.pos = g.pos group by l.doc_id
)
select d.doc_id, cast(coalesce(n_lines, 0) as bigint) as n_lines, cast(coalesce(n_deleted, 0) as bigint) as n_deleted, case when d.text is not null then k.text end as text
from documents d left join kept k on d.doc_id = k.doc_id
"""
