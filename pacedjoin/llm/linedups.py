"""Repeated runs of lines, found in the suffix order of the corpus's line sequences, with later copies deleted.

Lines that occur once end every repeated run, so only lines that occur again are ranked. Prefix doubling refines ranks: the rank of
the 2**(j+1) lines from a place comes from the ranks of its two halves, given out in sorted order over range
partitions, so that ranks keep the suffix order and equal ranks are one interval of it; places that are alone in
their interval drop out. The suffixes that share their first m lines are an interval whose common prefix is at least m long, and
two overlapping powers of two name it.

A run counts if its lines, with their ends, have at least ``least`` characters. Any repeated run that counts is the union of
the shortest counting runs that begin, and of those that end, at its lines, and being shortest depends on a run's own
lines only. So these runs are looked up in their intervals: all but the interval's first place, by document and then line,
are later copies, and the lines of later copies go. The first copy of every line stays.

DataFrame functions only. A document is known by its id and text: rows that repeat both count as one document and get equal
results; rows with a null id, or the same id and other texts, are documents of their own. Null texts stay null and have
no line. A document can lose all its lines and is then empty. Other columns stay as they are."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import dropped, free, settled, written

KEY = ["doc_id", "of"]


def ranked(pairs: DataFrame, *by: str) -> DataFrame:
    """Distinct rows that occur more than once, with numbers ``rank`` in their order."""
    again = pairs.groupBy(*by).agg(F.count("*").alias("n")).where("n > 1").drop("n")
    return written(again.repartitionByRange(*by).sortWithinPartitions(*by).select(*by, F.monotonically_increasing_id().alias("rank")), "ranks")


def of_lines(docs: DataFrame) -> DataFrame:
    """A row per line: document, place, two hashes of the line, and its characters with the line's end."""
    lines = docs.where("text is not null").select(F.col("doc_id"), F.xxhash64("text").alias("of"), F.posexplode(F.split("text", "\n")).alias("pos", "line"))
    return lines.select(*KEY, "pos", F.xxhash64("line").alias("h"), F.xxhash64(F.lit("second"), "line").alias("g"), (F.length("line") + 1).cast("long").alias("chars"))


def shortest(active: DataFrame, least: int) -> DataFrame:
    """Shortest counting runs from each line on and up to each line, within stretches of ranked lines: document, pos and m."""
    by_pos = Window.partitionBy(*KEY).orderBy("pos")
    apart = active.withColumn("part", F.col("pos") - F.row_number().over(by_pos))
    stretch = Window.partitionBy(*KEY, "part")
    sums = apart.withColumn("past", F.sum("chars").over(stretch.orderBy("pos"))).withColumn("before", F.col("past") - F.col("chars"))
    on = stretch.orderBy("before").rangeBetween(0, least - 1)
    back = stretch.orderBy("past").rangeBetween(1 - least, 0)
    ends = sums.select(*KEY, "pos", "before", "past", F.max("pos").over(on).alias("last"), F.max("past").over(on).alias("total"), F.min("pos").over(back).alias("first"), F.min("before").over(back).alias("start"))
    ahead = ends.where(F.col("total") - F.col("before") >= least).select(*KEY, "pos", (F.col("last") - F.col("pos") + 1).alias("m"))
    up_to = ends.where(F.col("past") - F.col("start") >= least).select(*KEY, F.col("first").alias("pos"), (F.col("pos") - F.col("first") + 1).alias("m"))
    return ahead.union(up_to).distinct()


def later_copies(docs: DataFrame, least: int) -> DataFrame:
    """Document, pos and m of runs whose lines occur earlier."""
    lines = of_lines(docs)
    known = ranked(lines.select("h", "g"), "h", "g")
    active = written(lines.join(known, ["h", "g"]).select(*KEY, "pos", "chars", "rank").dropDuplicates([*KEY, "pos"]), "active")
    dropped(known)
    runs = written(shortest(active, least), "runs")
    longest = runs.agg(F.max("m")).first()[0] or 0
    level, size, named, used = active.select(*KEY, "pos", "rank"), 1, None, [active, runs]
    while size <= longest:
        # Runs of size to 2 size - 1 lines: their interval is named by the ranks of their first and last ``size`` lines.
        due = runs.where((F.col("m") >= size) & (F.col("m") < 2 * size)).alias("r")
        one, two = level.withColumnRenamed("rank", "a").alias("x"), level.withColumnRenamed("rank", "b").alias("y")
        met = due.join(one, F.col("r.doc_id").eqNullSafe(F.col("x.doc_id")) & (F.col("r.of") == F.col("x.of")) & (F.col("r.pos") == F.col("x.pos")))
        met = met.join(two, F.col("r.doc_id").eqNullSafe(F.col("y.doc_id")) & (F.col("r.of") == F.col("y.of")) & (F.col("r.pos") + F.col("r.m") - size == F.col("y.pos")))
        met = met.select("r.doc_id", "r.of", "r.pos", "m", "a", "b")
        named = met if named is None else named.union(met)
        if 2 * size > longest:
            break
        after = Window.partitionBy(*KEY).orderBy("pos")
        halves = level.withColumn("next", F.when(F.lead("pos", size).over(after) == F.col("pos") + size, F.lead("rank", size).over(after))).where("next is not null")
        halves = written(halves, "halves")
        refined = ranked(halves.select(F.col("rank").alias("one"), F.col("next")), "one", "next").withColumnRenamed("rank", "new").withColumnRenamed("one", "rank")
        level = written(halves.join(refined, ["rank", "next"]).select(*KEY, "pos", F.col("new").alias("rank")), "level")
        dropped(halves)
        dropped(refined)
        used.append(level)
        size *= 2
    if named is None:
        return runs
    named = settled(named, "named")
    for x in used:
        dropped(x)
    # A table of its own, so that both sides of the join are plain shuffles and a run with very many places can be split.
    interval = settled(named.groupBy("m", "a", "b").agg(F.count("*").alias("n"), F.min(F.struct(*KEY, "pos")).alias("first")).where("n > 1"), "intervals")
    return named.join(interval, ["m", "a", "b"]).where(~F.struct(*KEY, "pos").eqNullSafe(F.col("first"))).select(*KEY, "pos", "m")


def deduplicated(docs: DataFrame, least: int = 120) -> DataFrame:
    """``docs`` with the lines of later copies gone from ``text``, and n_lines and n_deleted added (they replace columns of those names)."""
    gone = later_copies(docs, least).select(*KEY, F.explode(F.sequence("pos", F.expr("cast(pos + m - 1 as int)"))).alias("pos")).distinct()
    # A flag for each line up to the last that goes, so that looking one up takes no search.
    flags = gone.groupBy(*KEY).agg(F.count("*").alias("n_deleted"), F.array_sort(F.collect_list("pos")).alias("gone"))
    here, of, key, goes, new = (free(docs, c) for c in ("__id", "__of", "__key", "__gone", "__new"))
    flags = flags.select(F.col("doc_id").alias(here), F.col("of").alias(of), F.col("n_deleted"), mask(F.col("gone")).alias(goes))
    base = docs.drop("n_lines", "n_deleted").withColumn(key, F.xxhash64("text"))
    met = base.join(flags.hint("shuffle_hash"), F.col("doc_id").eqNullSafe(F.col(here)) & (F.col(key) == F.col(of)) & F.col("text").isNotNull(), "left")
    lines = F.split("text", "\n")
    kept = F.array_join(F.filter(lines, lambda x, i: ~F.coalesce(F.get(F.col(goes), i), F.lit(False))), "\n")
    text = F.when(F.col(goes).isNotNull(), kept).otherwise(F.col("text"))
    n = F.when(F.col("text").isNull(), 0).otherwise(F.size(lines))
    out = met.withColumns({"n_lines": n.cast("long"), "n_deleted": F.coalesce("n_deleted", F.lit(0)).cast("long"), new: text})
    return out.withColumn("text", F.col(new)).drop(here, of, goes, key, new)


def mask(places: Column) -> Column:
    """Booleans for 0 to the last of sorted places: gaps of False, each closed by a True."""
    gaps = F.transform(places, lambda p, i: F.concat(F.array_repeat(F.lit(False), F.when(i == 0, p).otherwise(p - F.get(places, i - 1) - 1)), F.array(F.lit(True))))
    return F.flatten(gaps)
