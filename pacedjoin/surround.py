"""Operators around a join that its users need, as queries with their SQL."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf, udtf

from .functions import arrival as A
from .functions import measures as ME
from .operators import joins as J
from .service import codec, recovery
from .spec import JoinSpec, WindowBounds
from .streaming import native
from .workloads import EV, EXACT_ON, HOUR, SESSION, TWIN, TWIN_SPEC, query


def table(s: SparkSession, d: str, name: str) -> DataFrame:
    return s.read.parquet(f"{d}/{name}.parquet")


def kinds(s: SparkSession, d: str, *names: str) -> DataFrame:
    return A.events(s, d).where(F.col("event_type").isin(*names)).select("user_id")


def kind_sql(op: str) -> str:
    return f"select user_id from events where event_type in ('view') {op} select user_id from events where event_type in ('purchase')"


query("set_union", kind_sql("union all"))(lambda s, d: kinds(s, d, "view").unionByName(kinds(s, d, "purchase")))
query("set_except", kind_sql("except"))(lambda s, d: kinds(s, d, "view").subtract(kinds(s, d, "purchase")))
query("set_intersect", kind_sql("intersect"))(lambda s, d: kinds(s, d, "view").intersect(kinds(s, d, "purchase")))
query("set_distinct", "select distinct user_id, event_type from events")(lambda s, d: A.events(s, d).select("user_id", "event_type").distinct())
AGG = "count(*) as n, cast(sum(cast(l_quantity as bigint)) as bigint) as quantity"


def grouped(how: str):
    def run(s: SparkSession, d: str) -> DataFrame:
        l = table(s, d, "lineitem")
        cols = ("l_returnflag", "l_linestatus")
        g = l.groupingSets([[F.col("l_returnflag")], [F.col("l_linestatus")]], *cols) if how == "sets" else getattr(l, how)(*cols)
        return g.agg(F.count("*").alias("n"), F.sum(F.col("l_quantity").cast("long")).alias("quantity"))

    return run


query("agg_rollup", f"select l_returnflag, l_linestatus, {AGG} from lineitem group by rollup (l_returnflag, l_linestatus)")(grouped("rollup"))
query("agg_cube", f"select l_returnflag, l_linestatus, {AGG} from lineitem group by cube (l_returnflag, l_linestatus)")(grouped("cube"))
query("agg_grouping_sets", f"select l_returnflag, l_linestatus, {AGG} from lineitem group by grouping sets ((l_returnflag), (l_linestatus))")(grouped("sets"))
query("agg_distinct", "select event_type, count(distinct user_id) as users, min(user_id) as least, max(user_id) as most from events group by 1")(lambda s, d: A.events(s, d).groupBy("event_type").agg(F.count_distinct("user_id").alias("users"), F.min("user_id").alias("least"), F.max("user_id").alias("most")))
query("agg_pivot", "select user_id, count(case when event_type = 'view' then 1 end) as viewed, count(case when event_type = 'purchase' then 1 end) as bought from events group by 1")(
    lambda s, d: A.events(s, d).groupBy("user_id").pivot("event_type", ["view", "purchase"]).count().select("user_id", F.coalesce("view", F.lit(0)).alias("viewed"), F.coalesce("purchase", F.lit(0)).alias("bought"))
)


def by_user() -> Window:
    return Window.partitionBy("user_id").orderBy("t", "event_id")


OVER = "over (partition by user_id order by t, event_id)"
query("win_rank", f"with {EV} select event_id, row_number() {OVER} as rn, rank() over (partition by user_id order by event_type) as rk, dense_rank() over (partition by user_id order by event_type) as dr, ntile(4) {OVER} as quarter from ev")(
    lambda s, d: A.events(s, d).select("event_id", F.row_number().over(by_user()).cast("long").alias("rn"), F.rank().over(Window.partitionBy("user_id").orderBy("event_type")).cast("long").alias("rk"), F.dense_rank().over(Window.partitionBy("user_id").orderBy("event_type")).cast("long").alias("dr"), F.ntile(4).over(by_user()).cast("long").alias("quarter"))
)
query("win_lag_gap", f"with {EV} select event_id, t - lag(t) {OVER} as gap, lead(event_type) {OVER} as next from ev")(lambda s, d: A.events(s, d).select("event_id", (F.col("t") - F.lag("t").over(by_user())).alias("gap"), F.lead("event_type").over(by_user()).alias("next")))
query("win_running", f"with {EV} select event_id, max(t) over (partition by user_id order by t, event_id rows unbounded preceding) as newest, count(*) over (partition by user_id order by t range between 3600 preceding and current row) as last_hour from ev")(
    lambda s, d: A.events(s, d).select("event_id", F.max("t").over(by_user().rowsBetween(Window.unboundedPreceding, 0)).alias("newest"), F.count("*").over(Window.partitionBy("user_id").orderBy("t").rangeBetween(-HOUR, 0)).alias("last_hour"))
)
query("topk_per_key", "select l_suppkey, l_orderkey, l_linenumber from (select *, row_number() over (partition by l_suppkey order by l_extendedprice desc, l_orderkey, l_linenumber) as n from lineitem) x where n <= 3")(
    lambda s, d: table(s, d, "lineitem").withColumn("n", F.row_number().over(Window.partitionBy("l_suppkey").orderBy(F.desc("l_extendedprice"), "l_orderkey", "l_linenumber"))).where("n <= 3").select("l_suppkey", "l_orderkey", "l_linenumber")
)
query("tumbling", f"with {EV} select t // 3600 * 3600 as start, event_type, count(*) as n from ev group by 1, 2")(lambda s, d: A.events(s, d).groupBy((F.floor(F.col("t") / HOUR) * HOUR).alias("start"), "event_type").agg(F.count("*").alias("n")))
query("sliding", f"with {EV}, w as (select unnest([0, 1, 2]) as back) select (t // 1200 - back) * 1200 as start, count(*) as n from ev, w group by 1")(
    lambda s, d: A.events(s, d).withColumn("w", F.window(F.timestamp_seconds("t"), "1 hour", "20 minutes")).groupBy(F.unix_seconds("w.start").alias("start")).agg(F.count("*").alias("n"))
)
query("session", f"with {EV}, g as (select *, case when t - lag(t) over (partition by user_id order by t) < 1800 then 0 else 1 end as opens from ev), n as (select *, sum(opens) over (partition by user_id order by t rows unbounded preceding) as nth from g) select user_id, min(t) as start, count(*) as n from n group by user_id, nth")(
    lambda s, d: A.events(s, d).groupBy("user_id", F.session_window(F.timestamp_seconds("t"), "30 minutes").alias("w")).agg(F.count("*").alias("n")).select("user_id", F.unix_seconds("w.start").alias("start"), "n")
)
query("json_props", "select event_id, cast(json_extract_string(props, '$.k') as bigint) as k from events")(lambda s, d: A.events(s, d).select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k")))
query("string_date_math", "select o_orderkey, lower(o_orderpriority) as priority, substr(o_orderpriority, 1, 1) as level, cast(date_diff('day', date '1970-01-01', cast(o_orderdate as date)) as integer) as day, cast(extract(year from o_orderdate) as integer) as year from orders")(
    lambda s, d: table(s, d, "orders").select("o_orderkey", F.lower("o_orderpriority").alias("priority"), F.substring("o_orderpriority", 1, 1).alias("level"), F.unix_date(F.col("o_orderdate").cast("date")).alias("day"), F.year("o_orderdate").alias("year"))
)
query("array_map_fn", "select vec_id, cast(len(embedding) as integer) as size, round(cast(embedding[1] as double), 6) as first_value from embeddings")(lambda s, d: table(s, d, "embeddings").select("vec_id", F.size("embedding").alias("size"), F.round(F.element_at("embedding", 1).cast("double"), 6).alias("first_value")))
query("predicates", "select p_partkey, case when p_size < 10 then 'small' when p_size between 10 and 30 then 'middle' else 'large' end as class from part where p_type like '%A%' and p_size in (1, 5, 9, 10, 20, 30, 40) and p_brand is not null")(
    lambda s, d: table(s, d, "part").where(F.col("p_type").like("%A%") & F.col("p_size").isin(1, 5, 9, 10, 20, 30, 40) & F.col("p_brand").isNotNull()).select("p_partkey", F.when(F.col("p_size") < 10, "small").when(F.col("p_size").between(10, 30), "middle").otherwise("large").alias("class"))
)
query("percentiles", f"with {EV} select event_type, quantile_disc(t, 0.05) as p05, quantile_disc(t, 0.5) as p50 from ev group by 1")(lambda s, d: A.events(s, d).groupBy("event_type").agg(F.expr("percentile_disc(0.05) within group (order by t)").cast("long").alias("p05"), F.expr("percentile_disc(0.5) within group (order by t)").cast("long").alias("p50")))
query("theta_join", "select n_name, r_name from nation join region on n_regionkey > r_regionkey")(lambda s, d: table(s, d, "nation").join(F.broadcast(table(s, d, "region")), F.col("n_regionkey") > F.col("r_regionkey")).select("n_name", "r_name"))


@udtf(returnType=T.StructType([T.StructField("bin", T.LongType())]))
class ExplodeWindows:
    """Bins of a given width that a window around ts touches."""

    def eval(self, ts: int, lower: int, upper: int, width: int):
        for b in range((ts + lower) // width, (ts + upper) // width + 1):
            yield (b,)


@query("udtf_windows", f"with {EV}, k as (select unnest([0, 1]) as k) select event_id, (t - 10800) // 12600 + k as bin from ev, k where (t - 10800) // 12600 + k <= (t + 1800) // 12600")
def udtf_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    spark.udtf.register("explode_windows", ExplodeWindows)
    A.events(spark, sf_dir).select("event_id", "t").createOrReplaceTempView("paced_events")
    return spark.sql("select event_id, bin from paced_events, lateral explode_windows(t, -10800L, 1800L, 12600L)")


@pandas_udf(T.DoubleType())
def trimmed_mean(v: pd.Series) -> float:
    """A custom statistic: the mean without the extreme twentieths."""
    v = v.sort_values()
    cut = len(v) // 20
    return float(v.iloc[cut : len(v) - cut].mean())


@query("udaf_stat", f"with {EV}, n as (select event_type, t, row_number() over (partition by event_type order by t) as rn, count(*) over (partition by event_type) as c from ev) select event_type, round(avg(t), 2) as stat from n where rn > c // 20 and rn <= c - c // 20 group by 1")
def udaf_stat(spark: SparkSession, sf_dir: str) -> DataFrame:
    return A.events(spark, sf_dir).groupBy("event_type").agg(F.round(trimmed_mean("t"), 2).alias("stat"))


# ---- codec, recovery, registry, native


def packed_window(spark: SparkSession, sf_dir: str) -> DataFrame:
    return codec.ratios(A.events(spark, sf_dir).repartition(4, "user_id"), "props")


@query("codec_roundtrip", "select kind, count(*) as payloads, cast(sum(strlen(props)) as bigint) as raw, count(*) as intact from events, (select unnest(['none', 'zstd', 'zstd_dict']) as kind) k group by 1")
def codec_roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Payloads of the window by each codec, and how many came back intact."""
    return packed_window(spark, sf_dir).select("kind", "payloads", "raw", "intact")


@query("codec_ratio")
def codec_ratio(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How much smaller each codec makes the window's payloads."""
    return packed_window(spark, sf_dir).select("kind", F.round(F.col("raw") / F.col("packed"), 3).alias("ratio"))


@query("registry_join", f"with {TWIN} select l.id as l_id, r.id as r_id from tl l join tr r on {EXACT_ON}")
def registry_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every joinable tuple kept for good: complete, at the price of a store that only grows."""
    return recovery.registry_join(*A.twin_log(spark, sf_dir), TWIN_SPEC)


@query("native_stream_join")
def native_stream_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Spark's own stream-stream join with a watermark of the newest time minus a delay; its tail stays unemitted."""
    left, right = A.natural_pair(spark, sf_dir)
    return native.native_join(left.select("id", "user_id", "ts"), right.select("id", "user_id", "ts"), JoinSpec(("user_id",), SESSION), 600)


