"""Experiment workloads on the given tables: each query with the SQL that gives the same rows."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import arrival as A
from .functions import measures as ME
from .functions import progress as P
from .operators import joins as J
from .plans import pacing, replay
from .spec import JoinSpec, WindowBounds

HOUR = 3600
SESSION = WindowBounds(-3 * HOUR, HOUR // 2)
BATCH_ROWS, WINDOWS, K_MAX = 100, 5, 100
#: How far the SQL's ladder goes: a cross product of batches and sizes, it is written for small logs. Where windows need more batches, its rows differ from the queries'.
SQL_K_MAX = 8
QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return keep


# ---- the fixtures in SQL


def h(n: str, s: int) -> str:
    a = f"({n} % {A.M})"
    return f"((({a}*{a}) % {A.M}) * {2 * s + 1} + {a} * {7919 + 1009 * s}) % {A.M}"


EV = "ev as (select event_id, user_id, event_type, value, props, cast(epoch_us(ts) // 1000000 as bigint) as t from events)"
NATURAL = f"{EV}, nl as (select event_id as id, user_id, event_type, value, t as ts from ev where event_type in ('view','signup')), nr as (select event_id as id, user_id, event_type, value, props, t as ts from ev where event_type in ('click','purchase','error'))"
SQUARE = f"(({h('event_id', 3)}) * ({h('event_id', 3)})) // {A.M}"
TWIN = f"""{EV}, tl as (select event_id as id, event_id as session_id, t as ts, user_id, event_type, value from ev),
first as (select event_id, t, props, 0 as seqno, case when ({h("event_id", 2)}) < 978000 then 1500 - (12000 * ({SQUARE})) // {A.M} else -10800 - (({h("event_id", 3)}) * 54000) // {A.M} end as delta from ev where ({h("event_id", 1)}) < 945000),
second as (select event_id, t, props, 1 as seqno, -60 - ({h("event_id", 4)}) % 600 as delta from ev where ({h("event_id", 1)}) < 945000 and ({h("event_id", 5)}) < 100000),
tr as (select event_id * 2 + seqno as id, event_id as session_id, t + delta as ts, seqno, props from (select * from first union all select * from second))"""


def delay_sql(profile: str, event: str = "session_id", ts: str = "ts") -> str:
    quick = f"(1 + ({h(event, 12)}) % 6)"
    w = f"((({h(event, 11)}) * ({h(event, 11)})) // {A.M})"
    return {
        "ordered": "0",
        "server": quick,
        "client": f"(60 + (((({w} * {w}) // {A.M}) * 21600) // {A.M}) * (case when ({ts} % 86400) // 3600 < 6 then 2 else 1 end))",
        "drift": f"({quick} + 120 * (({ts} // 86400) % 31))",
        "burst": f"(case when {ts} // 86400 = 19737 and {ts} % 86400 >= 43200 and {ts} % 86400 < 50400 then 50400 - {ts} % 86400 else {quick} end)",
    }[profile]


def arrived_sql(name: str, source: str, profile: str, rows: int = BATCH_ROWS) -> str:
    return f"{name} as (select *, (seq - 1) // {rows} as batch_id from (select *, row_number() over (order by arrival, id) as seq from (select *, ts + {delay_sql(profile)} as arrival from {source}) a) b)"


def series_sql(name: str, source: str, p: float = 5, n: int = WINDOWS, k_max: int = SQL_K_MAX, strict: bool = True, growth: str = "linear", stat: str = "pctl") -> str:
    """Windows of every size at every batch, tested for ascent: the estimate without a state machine."""
    ladder = f"range(1, {k_max} + 1)" if growth == "linear" else str([2**i for i in range(12) if 2**i <= k_max])
    value = f"min(case when rn >= greatest(1, ceil({p} * c / 100.0)) then ts end)" if stat == "pctl" else "avg(ts)"
    up = ">" if strict else ">="
    return f"""{name}_k as (select unnest({ladder}) as k), {name}_b as (select distinct batch_id as e from {source}),
{name}_r as (select e, k, ts, row_number() over (partition by e, k order by ts) as rn, count(*) over (partition by e, k) as c from {name}_b, {name}_k, {source} where batch_id > e - k and batch_id <= e and e + 1 >= k),
{name}_w as (select e, k, {value} as v from {name}_r group by e, k),
{name}_u as (select a.e, a.k, a.v, a.v {up} b.v as up from {name}_w a left join {name}_w b on b.k = a.k and b.e = a.e - a.k),
{name}_a as (select i.e, i.k, i.v, bool_and(j.up) as ok, least(min(i.v), min(j.v - 0)) as low from {name}_u i join {name}_u j on j.k = i.k and j.e <= i.e and (i.e - j.e) % i.k = 0 and (i.e - j.e) // i.k < {n - 1} where {n} * i.k <= i.e + 1 group by i.e, i.k, i.v),
{name}_m as (select i.e, min(w.v) as low from {name}_b i join {name}_w w on w.k = {k_max} and w.e <= i.e and (i.e - w.e) % {k_max} = 0 and (i.e - w.e) // {k_max} < {n} where {n} * {k_max} <= i.e + 1 group by i.e),
{name}_f as (select e, min(k) as k from {name}_a where ok group by e),
{name}_s as (select b.e as batch_id, case when f.k is not null then a.v else m.low end as raw, f.k as found, m.low is not null and f.k is null as capped from {name}_b b left join {name}_f f on f.e = b.e left join {name}_a a on a.e = b.e and a.k = f.k left join {name}_m m on m.e = b.e),
{name} as (select batch_id, max(raw) over (order by batch_id) as pt, cast(coalesce(found, case when capped then {k_max} else (select min(k) from {name}_k where {n} * k > batch_id + 1) end) as integer) as k, capped from {name}_s)"""


def ledger_sql(upper: int = SESSION.upper, slack: int = 0, paced: bool = True) -> str:
    """From series ls and rs: a recursive walk, one row a step."""
    l = f"case when not {paced} then 1 when rp is null then 0 when lp is null then 1 when rp - lp - {upper} >= 0 then 1 else 0 end"
    r = f"case when not {paced} then 1 when rp is null then 1 when lp is null then 0 when rp - lp - {upper} <= {slack} then 1 else 0 end"
    return f"""ends as (select (select count(*) from ls) as nl, (select count(*) from rs) as nr),
walk(step, i, j, lp, rp, lb, rb, gl, gr) as (
  select cast(0 as bigint), cast(0 as bigint), cast(0 as bigint), cast(null as bigint), cast(null as bigint), cast(null as bigint), cast(null as bigint), 0, 0
  union all
  select step + 1, i + gl, j + gr, case when gl = 1 then cast(x.pt as bigint) else lp end, case when gr = 1 then cast(y.pt as bigint) else rp end, case when gl = 1 then i end, case when gr = 1 then j end, gl, gr
  from (select step, i, j, lp, rp, case when wl + wr > 0 then wl else ml end as gl, case when wl + wr > 0 then wr else mr end as gr from (
    select step, i, j, lp, rp, ml, mr, ({l}) * ml as wl, ({r}) * mr as wr from (select *, cast(i < nl as integer) as ml, cast(j < nr as integer) as mr from walk, ends where i < nl or j < nr) a) b) c
  left join ls x on x.batch_id = c.i left join rs y on y.batch_id = c.j
), steps as (select step, lb, rb, lp, rp, lag(lp) over (order by step) as lq, lag(rp) over (order by step) as rq from walk where step > 0),
pl as (select a.*, s.step, s.lq, s.rq from al a join steps s on s.lb = a.batch_id), pr as (select a.*, s.step, s.lq, s.rq from ar a join steps s on s.rb = a.batch_id)"""


PACED = f"with recursive {TWIN}, {arrived_sql('al', 'tl', 'client')}, {arrived_sql('ar', 'tr', 'server')}, {series_sql('ls', 'al')}, {series_sql('rs', 'ar')}, "


def pairs_sql(lower: int = SESSION.lower, upper: int = SESSION.upper, extra: int = 0) -> str:
    return f"""exact as (select l.id as l_id, r.id as r_id, l.ts as l_ts, r.ts as r_ts, l.step as sl, r.step as sr, r.seq as r_seq, l.seq as l_seq,
  case when r.step < l.step then coalesce(r.ts >= l.lq + ({lower}) - {extra}, true) when r.step > l.step then coalesce(r.rq < l.ts + {upper}, true) else true end as ok
  from pl l join pr r on l.session_id = r.session_id and r.ts between l.ts + ({lower}) and l.ts + {upper}), pairs as (select * from exact where ok)"""


# ---- exact joins on the natural pair

NAT = JoinSpec(("user_id",), SESSION)
NAT_ON = "l.user_id = r.user_id and r.ts between l.ts - 10800 and l.ts + 1800"


def ids(df: DataFrame) -> DataFrame:
    return df.select(*(c for c in ("l_id", "r_id", "l_ts", "r_ts") if c in df.columns))


def natural(spec: JoinSpec = NAT, f=J.interval_join):
    return lambda s, d: ids(f(*A.natural_pair(s, d), spec))


def variant(**k) -> JoinSpec:
    return JoinSpec(**({"key": ("user_id",), "bounds": SESSION} | k))


PAIR = "select l.id as l_id, r.id as r_id, l.ts as l_ts, r.ts as r_ts from nl l {} join nr r on {}"
query("join_inner_all", f"with {NATURAL} {PAIR.format('', NAT_ON)}")(natural())
query("join_left_all", f"with {NATURAL} {PAIR.format('left', NAT_ON)}")(natural(variant(how="left_outer")))
query("join_right_outer", f"with {NATURAL} {PAIR.format('right', NAT_ON)}")(natural(variant(how="right_outer")))
query("join_asymmetric_bounds", f"with {NATURAL} {PAIR.format('', 'l.user_id = r.user_id and r.ts between l.ts - 600 and l.ts + 21600')}")(natural(variant(bounds=WindowBounds(-600, 21600))))
query("join_same_sign_bounds", f"with {NATURAL} {PAIR.format('left', 'l.user_id = r.user_id and r.ts between l.ts + 300 and l.ts + 36000')}")(natural(variant(bounds=WindowBounds(300, 36000), how="left_outer")))
query("join_binned_range", f"with {NATURAL} {PAIR.format('left', NAT_ON)}")(natural(variant(how="left_outer"), J.binned_interval_join))
query("join_semi", f"with {NATURAL} select id as l_id, ts as l_ts from nl l where exists (select 1 from nr r where {NAT_ON})")(natural(variant(how="left_semi")))
query("join_anti", f"with {NATURAL} select id as l_id, ts as l_ts from nl l where not exists (select 1 from nr r where {NAT_ON})")(natural(variant(how="left_anti")))
for rule, by in (("first_arrival", "r.id"), ("earliest", "r.ts, r.id"), ("latest", "-r.ts, r.id"), ("nearest", "abs(r.ts - l.ts), r.id")):
    query(f"join_single_{rule.split('_')[0]}", f"with {NATURAL}, p as (select l.id as l_id, r.id as r_id, l.ts as l_ts, r.ts as r_ts, row_number() over (partition by l.id order by {by}) as n from nl l left join nr r on {NAT_ON}) select l_id, r_id, l_ts, r_ts from p where n = 1")(
        natural(variant(how="left_outer", emit="single", pick=rule))
    )
query("join_single_inner", f"with {NATURAL}, p as (select l.id as l_id, r.id as r_id, l.ts as l_ts, r.ts as r_ts, row_number() over (partition by l.id order by abs(r.ts - l.ts), r.id) as n from nl l join nr r on {NAT_ON}) select l_id, r_id, l_ts, r_ts from p where n = 1")(natural(variant(emit="single", pick=lambda lt, rt: F.abs(rt - lt))))
query("join_asof", f"with {NATURAL}, p as (select l.id as l_id, r.id as r_id, l.ts as l_ts, r.ts as r_ts, row_number() over (partition by l.id order by r.ts desc, r.id desc) as n from nl l left join nr r on l.user_id = r.user_id and r.ts between l.ts - 10800 and l.ts) select l_id, r_id, l_ts, r_ts from p where n = 1")(natural(variant(bounds=WindowBounds(-10800, 0)), J.asof_join))


@query("join_composite_key", f"with {EV}, p as (select *, event_id % 3 as part from ev) select l.event_id as l_id, r.event_id as r_id from p l join p r on l.user_id = r.user_id and l.part = r.part and r.t between l.t + 1 and l.t + 86400")
def join_composite_key(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = A.events(spark, sf_dir).select(F.col("event_id").alias("id"), "user_id", (F.col("event_id") % 3).alias("part"), F.col("t").alias("ts"))
    return J.interval_join(e, e, JoinSpec(("user_id", "part"), WindowBounds(1, A.DAY))).select("l_id", "r_id")


@query("join_null_keys", f"with {EV}, p as (select event_id as id, case when event_id % 10 <> 0 then user_id end as u, case when event_id % 7 <> 0 then t end as ts from ev) select l.id as l_id, r.id as r_id from p l left join p r on l.u = r.u and r.ts between l.ts + 1 and l.ts + 43200")
def join_null_keys(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = A.events(spark, sf_dir).select(F.col("event_id").alias("id"), F.when(F.col("event_id") % 10 != 0, F.col("user_id")).alias("u"), F.when(F.col("event_id") % 7 != 0, F.col("t")).alias("ts"))
    return J.interval_join(e, e, JoinSpec(("u",), WindowBounds(1, A.DAY // 2), how="left_outer")).select("l_id", "r_id")


@query("join_orders_lineitem", "select o_orderkey as l_id, l_orderkey * 8 + l_linenumber as r_id from orders join lineitem on o_orderkey = l_orderkey and epoch_us(l_shipdate) // 1000000 between epoch_us(o_orderdate) // 1000000 - 2592000 and epoch_us(o_orderdate) // 1000000 + 10368000")
def join_orders_lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = spark.read.parquet(f"{sf_dir}/orders.parquet").select(F.col("o_orderkey").alias("k"), F.col("o_orderkey").alias("id"), F.col("o_orderdate").alias("ts"))
    l = spark.read.parquet(f"{sf_dir}/lineitem.parquet").select(F.col("l_orderkey").alias("k"), (F.col("l_orderkey") * 8 + F.col("l_linenumber")).alias("id"), F.col("l_shipdate").alias("ts"))
    return J.interval_join(o, l, JoinSpec(("k",), WindowBounds(-30 * A.DAY, 120 * A.DAY))).select("l_id", "r_id")


@query("join_conversation_turns", "select l.conv_id as conv_id, l.turn as l_turn, r.turn as r_turn from conversations l left join conversations r on l.conv_id = r.conv_id and r.role = 'assistant' and r.turn between l.turn + 1 and l.turn + 1 where l.role = 'user'")
def join_conversation_turns(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = spark.read.parquet(f"{sf_dir}/conversations.parquet").select("conv_id", "turn", "role", (F.col("turn") * 60).cast("long").alias("ts"), F.col("turn").alias("id"))
    out = J.interval_join(c.where("role = 'user'"), c.where("role = 'assistant'"), JoinSpec(("conv_id",), WindowBounds(60, 60), how="left_outer"))
    return out.select(F.col("l_conv_id").alias("conv_id"), "l_turn", "r_turn")


@query("join_stream_static_enrich", "select event_id, c_name, n_name from events left join customer on user_id = c_custkey left join nation on c_nationkey = n_nationkey")
def join_stream_static_enrich(spark: SparkSession, sf_dir: str) -> DataFrame:
    c, n = (spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in ("customer", "nation"))
    e = A.events(spark, sf_dir).select("event_id", F.col("user_id").alias("c_custkey"))
    return J.stream_static(J.stream_static(e, c, ["c_custkey"]).withColumnRenamed("c_nationkey", "n_nationkey"), n, ["n_nationkey"]).select("event_id", "c_name", "n_name")


RED = ("values ('red', 43140, 1)", "values ('red', 43260, 1), ('red', 43080, 2), ('red', 43380, 3), ('green', 43200, 4), ('red', 42960, 5), ('red', 43320, 6)")


@query("join_fig2", f"with l(colour, ts, id) as ({RED[0]}), r(colour, ts, id) as ({RED[1]}) select l.colour as colour, cast(l.ts as bigint) as l_ts, cast(r.ts as bigint) as r_ts from l left join r on l.colour = r.colour and r.ts between l.ts - 180 and l.ts + 180")
def join_fig2(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One left tuple a minute before noon: candidates on both sides, one outside, one of another key, and both borders."""
    l, r = (spark.sql(f"select * from {v} as t(colour, ts, id)") for v in RED)
    return J.interval_join(l, r, JoinSpec(("colour",), WindowBounds(-180, 180), how="left_outer")).select(F.col("l_colour").alias("colour"), F.col("l_ts").cast("long"), F.col("r_ts").cast("long"))


# ---- baselines on the twin log

TWIN_SPEC = JoinSpec(("session_id",), SESSION)
DAYS = {
    "batch_1d_1d": ({}, "l.ts // 86400 = r.ts // 86400"),
    "batch_1d_2d_prev": ({"days": 2}, "(r.ts // 86400) between l.ts // 86400 - 1 and l.ts // 86400"),
    "batch_1d_2d_next": ({"days": 2, "extra": "next"}, "(r.ts // 86400) between l.ts // 86400 and l.ts // 86400 + 1"),
    "batch_1d_interval": ({"bounds": SESSION}, "l.ts // 86400 = r.ts // 86400 and r.ts between l.ts - 10800 and l.ts + 1800"),
}


def rate_sql(pairs: str, left: str = "tl") -> str:
    return f"select (select count(*) from {left}) as total, count(distinct l_id) as matched, count(*) as pairs, round(100.0 * count(distinct l_id) / (select count(*) from {left}), 3) as rate from ({pairs}) p"


def twin_pairs(s: SparkSession, d: str, how: str) -> DataFrame:
    left, right = A.twin_log(s, d)
    return J.interval_join(left, right, TWIN_SPEC) if how == "exact" else J.day_join(left, right, ("session_id",), "ts", "ts", **DAYS[how][0])


for name, (_, on) in DAYS.items():
    query(name, f"with {TWIN} {rate_sql(f'select l.id as l_id, r.id as r_id from tl l join tr r on l.session_id = r.session_id and {on}')}")(lambda s, d, n=name: ME.match_rate(twin_pairs(s, d, n), A.twin_log(s, d)[0]))
EXACT_ON = "l.session_id = r.session_id and r.ts between l.ts - 10800 and l.ts + 1800"
query("batch_exact", f"with {TWIN} {rate_sql(f'select l.id as l_id, r.id as r_id from tl l join tr r on {EXACT_ON}')}")(lambda s, d: ME.match_rate(twin_pairs(s, d, "exact"), A.twin_log(s, d)[0]))


@query("accuracy_by_day", f"with {TWIN}, " + ", ".join(f"{n} as (select l.id, count(*) as c from tl l join tr r on l.session_id = r.session_id and {on} group by l.id)" for n, on in ((k, v[1]) for k, v in DAYS.items())) + " select l.ts // 86400 as day, count(*) as total, count(a.id) as batch_1d_1d, count(b.id) as batch_1d_2d_prev, count(c.id) as batch_1d_interval from tl l left join batch_1d_1d a on a.id = l.id left join batch_1d_2d_prev b on b.id = l.id left join batch_1d_interval c on c.id = l.id group by 1")
def accuracy_by_day(spark: SparkSession, sf_dir: str) -> DataFrame:
    left, right = A.twin_log(spark, sf_dir)
    # One pass: the widest join once, each method a condition on its pairs.
    pairs = J.day_join(left, right, ("session_id",), "ts", "ts", days=2)
    same = F.floor(F.col("l_ts") / A.DAY) == F.floor(F.col("r_ts") / A.DAY)
    inside = (F.col("r_ts") - F.col("l_ts")).between(SESSION.lower, SESSION.upper)
    hit = pairs.groupBy(F.col("l_id").alias("id")).agg(F.max(same).alias("a"), F.lit(True).alias("b"), F.max(same & inside).alias("c"))
    met = left.join(hit, "id", "left")
    return met.groupBy(F.floor(F.col("ts") / A.DAY).alias("day")).agg(F.count("*").alias("total"), F.count_if("a").alias("batch_1d_1d"), F.count_if("b").alias("batch_1d_2d_prev"), F.count_if("c").alias("batch_1d_interval"))


def arrival_rate(window: str):
    on = f"l.session_id = r.session_id and r.{window} between l.{window} - 10800 and l.{window} + 1800"
    return f"with {TWIN}, {arrived_sql('al', 'tl', 'client')}, {arrived_sql('ar', 'tr', 'server')} {rate_sql(f'select l.id as l_id, r.id as r_id from al l join ar r on {on}', 'al')}"


def on_arrival(s: SparkSession, d: str, lead: int = 0) -> DataFrame:
    l, r = A.twin_log(s, d)
    l, r = A.arrived(l, "client"), A.arrived(r, "server")
    return ME.match_rate(J.interval_join(l, r, JoinSpec(("session_id",), SESSION, "arrival", "arrival")), l)


query("wallclock_join", arrival_rate("arrival"))(on_arrival)


@query("ingest_time_join", f"with {TWIN}, {arrived_sql('a1', 'tl', 'client')}, {arrived_sql('b1', 'tr', 'server')}, al as (select *, arrival // 60 * 60 as stamp from a1), ar as (select *, arrival // 60 * 60 as stamp from b1) {rate_sql('select l.id as l_id, r.id as r_id from al l join ar r on l.session_id = r.session_id and r.stamp between l.stamp - 10800 and l.stamp + 1800', 'al')}")
def ingest_time_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Time is given by the first stage that meets the tuple, once a minute."""
    l, r = A.twin_log(spark, sf_dir)
    l, r = (A.arrived(x, p).withColumn("stamp", F.floor(F.col("arrival") / 60) * 60) for x, p in ((l, "client"), (r, "server")))
    return ME.match_rate(J.interval_join(l, r, JoinSpec(("session_id",), SESSION, "stamp", "stamp")), l)


@query("batch_landing_latency", f"with {TWIN}, {arrived_sql('al', 'tl', 'client')} select arrival // 86400 as day, count(*) as n, round(avg((arrival // 86400 + 1) * 86400 - arrival), 3) as wait from al group by 1")
def batch_landing_latency(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ME.landing_wait(A.arrived(A.twin_log(spark, sf_dir)[0], "client"))


LOWERS = [1, 2, 3, 4, 5, 6]


@query("window_sweep", f"with {TWIN}, d as (select l.id, r.ts - l.ts as gap from tl l join tr r on l.session_id = r.session_id and r.ts between l.ts - 21600 and l.ts + 1800), w as (select unnest({LOWERS}) as hours) select cast(hours as integer) as hours, count(distinct id) as matched, count(*) as pairs, round(100.0 * count(distinct id) / (select count(*) from tl), 3) as rate from d, w where gap >= -3600 * hours group by 1")
def window_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One join at the widest window; a narrower one is a condition on its pairs."""
    left, right = A.twin_log(spark, sf_dir)
    return ME.sweep(J.interval_join(left, right, JoinSpec(("session_id",), WindowBounds(-6 * HOUR, HOUR // 2))), left, LOWERS)


@query("window_memory_rows", f"with {TWIN}, {arrived_sql('ar', 'tr', 'server')}, w as (select unnest({LOWERS}) as hours), ev2 as (select hours, arrival as moment, 1 as d from ar, w union all select hours, ts + 3600 * hours + 1800 as moment, -1 as d from ar, w), s as (select hours, sum(d) over (partition by hours order by moment, d rows unbounded preceding) as held from ev2) select cast(hours as integer) as hours, cast(max(held) as bigint) as peak_rows from s group by 1")
def window_memory_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ME.peak_window_rows(A.arrived(A.twin_log(spark, sf_dir)[1], "server"), LOWERS, SESSION.upper)
