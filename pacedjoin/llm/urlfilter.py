"""URL filtering by rules: given ones by host and path, and association rules mined from labelled pages.

A URL's tokens are its host's labels, its site (the last three labels), path segments and query keys; of tokens that the same labelled
pages have one stays. FP-growth over labelled URLs finds the token sets frequent enough; a set becomes a rule if enough of
the pages that have it are bad, and surely more than of all pages, unless a smaller set within it is already as sure. Rules are indexed by their rarest token; a URL meets only the rules of the tokens it has.

DataFrame functions only. A given rule decides before the mined ones. Null URLs and those without ``://`` have an empty
host and path, fit no given rule and have no token. Rows keep their number, repeated rows included; with no labels, or no
token set frequent enough, every URL without a given rule is allowed."""

from __future__ import annotations

import string

from pyspark.ml.fpm import FPGrowth
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import written

#: (host/path, verdict), as an operator may be given them.
GIVEN = (("com/", "allow"), ("example.com/en/", "block"), ("www.example.com/en/", "allow"), ("net/es/", "block"), ("net/fr/", "block"))
BAD = "label:bad"
#: Rules up to this number are broadcast as an index; more are joined by token.
MOST_BROADCAST = 20_000


def parts(url: Column) -> tuple[Column, Column]:
    """Host and path, empty where there is no ``://``."""
    rest = F.when(F.instr(url, "://") > 0, F.substring(url, F.instr(url, "://") + F.lit(3), F.length(url))).otherwise(F.lit(""))
    host = F.translate(F.regexp_extract(rest, r"^[^/?#]*", 0), string.ascii_uppercase, string.ascii_lowercase)
    return host, F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)


def given_rule(host: Column, path: Column, rules: tuple[tuple[str, str], ...]) -> Column:
    """Struct of the longest rule that fits, or null."""
    found = []
    for rule, verdict in sorted(rules, key=lambda r: (-len(r[0]), r[0])):
        h, _, p = rule.partition("/")
        fits = ((host == h) | host.endswith("." + h)) & path.startswith("/" + p)
        found.append(F.when(fits, F.struct(F.lit(rule).alias("rule"), F.lit(verdict).alias("verdict"))))
    return F.coalesce(*found) if found else F.lit(None).cast("struct<rule: string, verdict: string>")


def url_tokens(url: Column, host: Column, path: Column) -> Column:
    labels = F.filter(F.split(host, r"\."), lambda x: x != "")
    segments = F.filter(F.split(F.regexp_replace(path, r"[0-9]+", "0"), "/"), lambda x: x != "")
    keys = F.transform(F.regexp_extract_all(F.regexp_extract(F.coalesce(url, F.lit("")), r"\?([^#]*)", 1), F.lit(r"(?:^|&)([^=&]+)"), F.lit(1)), lambda k: F.concat(F.lit("key:"), k))
    suffix = F.when(F.size(labels) > 1, F.array(F.concat(F.lit("site:"), F.array_join(F.slice(labels, F.greatest(F.lit(1), F.size(labels) - 2), 3), ".")))).otherwise(F.array().cast("array<string>"))
    return F.array_distinct(F.concat(F.transform(labels, lambda x: F.concat(F.lit("host:"), x)), suffix, F.transform(segments, lambda x: F.concat(F.lit("path:"), x)), keys))


def one_of_same(labelled: DataFrame) -> DataFrame:
    """``labelled`` (tokens, bad) with one token of those that the same pages have: together they would make 2**n sets that say the same."""
    numbered = labelled.withColumn("at", F.xxhash64(F.monotonically_increasing_id()))
    each = numbered.select("at", "bad", F.explode("tokens").alias("token"))
    pages = each.groupBy("token").agg(F.count("*").alias("n"), F.bit_xor("at").alias("x"), F.sum(F.shiftright("at", 8)).alias("y"))
    stays = written(pages.groupBy("n", "x", "y").agg(F.min("token").alias("token")).select("token"), "tokens")
    return written(numbered, "labelled").select("at", "bad", F.explode("tokens").alias("token")).join(stays, "token", "left_semi").groupBy("at").agg(F.first("bad").alias("bad"), F.collect_set("token").alias("tokens"))


def surely(hits: Column, n: Column, z: float = 2.58) -> Column:
    """The lower end of a share's score interval: what hits of n show with 99.5 % confidence."""
    p = hits / n
    return (p + z * z / (2 * n) - z * F.sqrt(p * (1 - p) / n + z * z / (4 * n * n))) / (1 + z * z / n)


def mined_rules(labelled: DataFrame, min_support: float, min_confidence: float, min_pages: int = 5) -> DataFrame:
    """(items, confidence, pages, token): from columns tokens and bad; token is the rarest of the items. A rule's pages must show that more
    of them are bad than of all pages."""
    share = labelled.agg(F.coalesce(F.avg(F.col("bad").cast("double")), F.lit(0.0)).alias("p")).first()["p"]
    bags = one_of_same(labelled.where("size(tokens) > 0")).select(F.when(F.col("bad"), F.array_append("tokens", F.lit(BAD))).otherwise(F.col("tokens")).alias("items"))
    sets = FPGrowth(itemsCol="items", minSupport=min_support, minConfidence=min_confidence).fit(bags).freqItemsets
    bad = sets.where(F.array_contains("items", BAD)).select(F.array_sort(F.array_remove("items", BAD)).alias("items"), F.col("freq").alias("bad"))
    rules = bad.where("size(items) > 0").join(sets.select(F.array_sort("items").alias("items"), F.col("freq").alias("all")), "items")
    rules = rules.select("items", (F.col("bad") / F.col("all")).alias("confidence"), F.col("bad").alias("pages")).where((F.col("confidence") >= min_confidence) & (F.col("pages") >= min_pages) & (surely(F.col("pages"), F.col("pages") / F.col("confidence")) > share))
    # A rule goes if taking one token away leaves a rule as sure.
    less = rules.select("items", "confidence", F.explode(F.transform("items", lambda x: F.array_remove(F.col("items"), x))).alias("part"))
    weak = less.join(rules.select(F.col("items").alias("part"), F.col("confidence").alias("sure")), "part").where("sure >= confidence").select("items").distinct()
    single = sets.where(F.size("items") == 1).select(F.col("items")[0].alias("token"), F.col("freq").alias("n"))
    kept = rules.join(weak, "items", "left_anti")
    rarest = kept.select("items", F.explode("items").alias("token")).join(single, "token").groupBy("items").agg(F.min_by("token", F.struct("n", "token")).alias("token"))
    return kept.join(rarest, "items")


def judge(pages: DataFrame, labels: DataFrame, given: tuple[tuple[str, str], ...] = GIVEN, min_support: float = 0.002, min_confidence: float = 0.6) -> DataFrame:
    """page_id, host, path, rule and verdict of every page; ``labels``: doc_id (a page's id), quality and toxic."""
    base = pages.select("page_id", "url")
    host, path = parts(F.col("url"))
    base = base.withColumn("host", host).withColumn("path", path)
    base = base.withColumn("tokens", url_tokens(F.col("url"), F.col("host"), F.col("path"))).withColumn("row", F.monotonically_increasing_id())
    bad = labels.where("quality is not null or toxic is not null").groupBy(F.col("doc_id").alias("page_id")).agg(F.max((F.coalesce("quality", F.lit(1)) == 0) | (F.coalesce("toxic", F.lit(0)) == 1)).alias("bad"))
    rules = mined_rules(base.select("page_id", "tokens").join(bad, "page_id"), min_support, min_confidence)
    rules = written(rules, "rules")
    index = rules.select("items", "token")
    index = F.broadcast(index) if rules.count() <= MOST_BROADCAST else index
    # A row per token meets its rules in place; the rows of a page are still together, so one partial sum a page is shuffled.
    met = base.withColumn("found", given_rule(F.col("host"), F.col("path"), given)).withColumn("token", F.explode_outer("tokens")).join(index, "token", "left")
    fits = F.coalesce(F.size(F.array_except("items", "tokens")) == 0, F.lit(False))
    judged = met.groupBy("row").agg(*(F.first(c).alias(c) for c in ("page_id", "host", "path", "found")), F.max(fits).alias("mined"))
    return judged.select("page_id", "host", "path", F.col("found.rule").alias("rule"), F.coalesce("found.verdict", F.when(F.col("mined"), "block").otherwise("allow")).alias("verdict"))
