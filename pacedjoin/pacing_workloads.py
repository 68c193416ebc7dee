"""Workloads on stream progress, pacing and the service around a join, with their SQL."""

from __future__ import annotations

from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import arrival as A
from .functions import measures as ME
from .functions import progress as P
from .operators import joins as J
from .operators.fold import fold_join
from .plans import pacing, replay
from .service import advice, validity
from .spec import JoinSpec, WindowBounds
from .workloads import BATCH_ROWS, EV, EXACT_ON, HOUR, K_MAX, NATURAL, PACED, SESSION, TWIN, TWIN_SPEC, WINDOWS, arrived_sql, h, ledger_sql, pairs_sql, query, series_sql

ADAPTIVE = partial(P.AdaptivePT, n_windows=WINDOWS, k_max=K_MAX)
LEFT_OUTER = JoinSpec(("session_id",), SESSION, how="left_outer")


def logs(s: SparkSession, d: str, left: str = "client", right: str = "server") -> tuple[DataFrame, DataFrame]:
    """The derived logs stand in for topics, which are read and not derived again: kept for the session, in memory or on disk, and made
    anew where an executor is lost."""
    l, r = A.twin_log(s, d)
    return A.arrived(l, left, batch_rows=BATCH_ROWS).persist(), A.arrived(r, right, batch_rows=BATCH_ROWS).persist()


def ledger(s: SparkSession, l: DataFrame, r: DataFrame, spec: JoinSpec = TWIN_SPEC, paced: bool = True, estimator=ADAPTIVE) -> DataFrame:
    return pacing.ledger(s, P.pt_series(l, [], estimator), P.pt_series(r, [], estimator), spec, paced)


BASE = f"with {TWIN}, {arrived_sql('al', 'tl', 'client')}, {arrived_sql('ar', 'tr', 'server')}"
BOTH = "select 'left' as side, * from al_ union all select 'right', * from ar_"


@query("pt_histogram", f"{BASE} select batch_id, ts // 60 * 60 as bin, count(*) as n from al group by 1, 2")
def pt_histogram(spark: SparkSession, sf_dir: str) -> DataFrame:
    return P.event_time_hist(logs(spark, sf_dir)[0], [], 60).select("batch_id", "bin", "n")


STATS = f"{BASE}, r as (select batch_id, ts, row_number() over (partition by batch_id order by ts) as rn, count(*) over (partition by batch_id) as c from al)"
query("pt_batch_percentile", f"{STATS} select batch_id, min(case when rn >= greatest(1, ceil(5 * c / 100.0)) then ts end) as pctl from r group by 1")(lambda s, d: P.batch_statistics(logs(s, d)[0], []).select("batch_id", "pctl"))
query("pt_batch_mean", f"{STATS} select batch_id, round(avg(ts), 3) as mean from r group by 1")(lambda s, d: P.batch_statistics(logs(s, d)[0], []).select("batch_id", F.round("mean", 3).alias("mean")))


def series(name: str, sql_options: dict, estimator, profile: str = "client"):
    sql = f"with {TWIN}, {arrived_sql('al', 'tl', profile)}, {series_sql('ls', 'al', **sql_options)} select batch_id, round(cast(pt as double), 3) as pt, k, capped from ls"
    query(name, sql)(lambda s, d: P.pt_series(A.arrived(A.twin_log(s, d)[0], profile), [], estimator).select("batch_id", F.round("pt", 3).alias("pt"), "k", "capped"))


series("pt_series_linear", {}, ADAPTIVE)
series("pt_series_server", {}, ADAPTIVE, "server")
series("pt_series_drift", {}, ADAPTIVE, "drift")
series("pt_series_burst", {}, ADAPTIVE, "burst")
series("pt_series_double", {"growth": "double"}, partial(ADAPTIVE, growth="double"))
series("pt_series_capped", {"k_max": 1}, partial(P.AdaptivePT, n_windows=WINDOWS, k_max=1))
series("pt_nonstrict", {"strict": False, "k_max": 2}, partial(ADAPTIVE, strict=False))
series("pt_series_p1", {"p": 1}, partial(ADAPTIVE, stat=P.Percentile(1)))
series("pt_series_mean", {"stat": "mean"}, partial(ADAPTIVE, stat=P.Mean()))
query("pt_series_fixed_k", f"with {TWIN}, {arrived_sql('al', 'tl', 'client')}, {series_sql('x', 'al', n=1, k_max=3)} select e as batch_id, cast(max(v) over (order by e) as double) as pt from x_w where k = 3")(
    lambda s, d: P.pt_series(A.arrived(A.twin_log(s, d)[0], "client"), [], partial(P.FixedPT, 3)).where("pt is not null").select("batch_id", "pt")
)

AVERAGES = [2, 3, 1, 2, 4, 1, 3, 5, 3, 4, 7, 5, 6, 4, 8, 7]


@query("pt_fig7", f"with a as (select unnest(range(16)) as i, unnest({AVERAGES}) as v), k as (select unnest([1, 2, 3, 4]) as k), w as (select k, (15 - i) // k as j, avg(v) as v, count(*) as c from a, k group by 1, 2), u as (select k, j, v > lead(v) over (partition by k order by j) as up, v from w where c = k and j < 4), o as (select k, bool_and(coalesce(up, true)) as ok, max(case when j = 0 then v end) as pt, count(*) as n from u group by k) select 'double' as growth, cast(min(k) as integer) as k, round(min_by(pt, k), 4) as pt from o where ok and n = 4 and k in (1, 2, 4) union all select 'linear', cast(min(k) as integer), round(min_by(pt, k), 4) from o where ok and n = 4")
def pt_fig7(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sixteen batch averages and four windows: doubling stops at 4 batches, the finer ladder at 3."""
    rows = spark.createDataFrame([(i, v) for i, v in enumerate(AVERAGES)], "batch_id long, ts long")
    last = {g: P.pt_series(rows, [], partial(P.AdaptivePT, P.Mean(), 4, 4, g)).where("batch_id = 15").select(F.lit(g).alias("growth"), "k", F.round("pt", 4).alias("pt")) for g in ("double", "linear")}
    return last["double"].union(last["linear"])


@query("pt_by_bucket", f"with {TWIN}, tb as (select *, session_id % 4 as bucket from tl), " + ", ".join(f"b{b} as (select * from tb where bucket = {b}), {arrived_sql(f'a{b}', f'b{b}', 'client')}, {series_sql(f's{b}', f'a{b}')}" for b in range(4)) + " " + " union all ".join(f"select cast({b} as bigint) as bucket, batch_id, cast(pt as double) as pt, k from s{b}" for b in range(4)))
def pt_by_bucket(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each bucket is a log of its own and estimates alone."""
    left = A.twin_log(spark, sf_dir)[0].withColumn("bucket", F.col("session_id") % 4)
    parts = [A.arrived(left.where(F.col("bucket") == b), "client") for b in range(4)]
    rows = parts[0].union(parts[1]).union(parts[2]).union(parts[3])
    return P.pt_series(rows, ["bucket"], ADAPTIVE).select("bucket", "batch_id", "pt", "k")


CLOCK = "c as (select batch_id, max(arrival) as clock from al group by 1)"
DELAY = f"with {TWIN}, {arrived_sql('al', 'tl', 'client')}, {series_sql('ls', 'al')}, {CLOCK} select cast(clock // 3600 % 24 as integer) as hour, "
query("pt_delay_hourly", DELAY + "round(avg(clock - pt), 3) as delay from ls join c using (batch_id) where pt is not null group by 1")(lambda s, d: delays(s, d).select("hour", "delay"))
query("pt_windows_hourly", DELAY + "max(k) as k_max, round(avg(k), 3) as k_mean from ls join c using (batch_id) where pt is not null group by 1")(lambda s, d: delays(s, d).select("hour", "k_max", "k_mean"))


def delays(s: SparkSession, d: str) -> DataFrame:
    l = logs(s, d)[0]
    return P.pt_delay(P.pt_series(l, [], ADAPTIVE), l, [])


@query("pt_accuracy_hourly", f"with {TWIN}, {arrived_sql('al', 'tl', 'client')}, {series_sql('ls', 'al')} select cast(arrival // 3600 % 24 as integer) as hour, count(*) as rows, cast(sum(case when ts >= pt then 1 else 0 end) as bigint) as good from al join ls on ls.batch_id = al.batch_id - 1 where pt is not null group by 1")
def pt_accuracy_hourly(spark: SparkSession, sf_dir: str) -> DataFrame:
    l = logs(spark, sf_dir)[0]
    return P.pt_accuracy(l, P.pt_series(l, [], ADAPTIVE), [])


BAD = f"""{EV}, bad as (select event_id as id, event_id as session_id, user_id, case when ({h("event_id", 31)}) < 10000 then t + 2592000 when ({h("event_id", 32)}) < 10000 then t - 31536000 else t end as ts, t as true_ts, t + 1 + ({h("event_id", 12)}) % 6 as arrival from ev)"""
NUMBERED = f"ab as (select *, (row_number() over (order by arrival, id) - 1) // {BATCH_ROWS} as batch_id from bad)"


def bad_log(s: SparkSession, d: str) -> DataFrame:
    rows = A.bad_times(s, d)
    return A.arrived(rows.withColumn("__ts", F.col("ts")).withColumn("ts", F.col("true_ts")), "server").withColumn("ts", F.col("__ts")).drop("__ts")


@query("pt_validity_excluded", f"with {BAD}, {NUMBERED}, ok as (select * from ab where ts <= arrival + 604800), {series_sql('g', 'ok')}, {series_sql('u', 'ab')} select batch_id, cast(g.pt as double) as guarded, cast(u.pt as double) as unguarded from g join u using (batch_id)")
def pt_validity_excluded(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = bad_log(spark, sf_dir)
    g = P.pt_series(validity.exclude_from_pt(rows), [], ADAPTIVE).select("batch_id", F.col("pt").alias("guarded"))
    return g.join(P.pt_series(rows, [], ADAPTIVE).select("batch_id", F.col("pt").alias("unguarded")), "batch_id")


@query("pt_kll")
def pt_kll(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Batch percentiles from mergeable sketches instead of exact histograms."""
    return P.sketched(logs(spark, sf_dir)[0], [])


# ---- pacing


@query("pacing_ledger", f"{PACED}{ledger_sql()} select step, lb as left_batch, rb as right_batch, lp as left_pt, rp as right_pt from steps")
def pacing_ledger(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ledger(spark, *logs(spark, sf_dir)).select("step", "left_batch", "right_batch", "left_pt", "right_pt")


@query("pacing_pause_counts", f"{PACED}{ledger_sql()} select case when lb is not null and rb is not null then 'none' when lb is not null then 'right' else 'left' end as paused, count(*) as steps from steps group by 1")
def pacing_pause_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pacing.pauses(ledger(spark, *logs(spark, sf_dir)))


def replayed(s: SparkSession, d: str, spec: JoinSpec, paced: bool = True, estimator=ADAPTIVE, **k) -> DataFrame:
    l, r = logs(s, d)
    return replay.paced_join(l, r, ledger(s, l, r, spec, paced, estimator), spec, **k)


TAIL = f"{ledger_sql()}, {pairs_sql()}"
CLOSE = "done as (select l.id, greatest(l.step, coalesce(min(s.step), -1)) as at, min(s.step) is null as never from pl l left join steps s on s.rp >= l.ts + 1800 group by l.id, l.step)"
EMIT = "cast(case when d.never then p.step else d.at end as bigint)"
query("paced_inner_all", f"{PACED}{TAIL} select l_id, r_id from pairs")(lambda s, d: replayed(s, d, TWIN_SPEC).select("l_id", "r_id"))
query("paced_left_all", f"{PACED}{TAIL}, {CLOSE} select p.id as l_id, x.r_id, {EMIT} as emit_step from pl p join done d on d.id = p.id left join pairs x on x.l_id = p.id")(lambda s, d: replayed(s, d, LEFT_OUTER).select("l_id", "r_id", "emit_step"))
SINGLE = JoinSpec(("session_id",), SESSION, how="left_outer", emit="single")
query("paced_single", f"{PACED}{TAIL}, {CLOSE}, one as (select *, row_number() over (partition by l_id order by greatest(sl, sr), r_seq) as n from pairs) select p.id as l_id, x.r_id, case when x.r_id is not null then greatest(x.sl, x.sr) else {EMIT} end as emit_step from pl p join done d on d.id = p.id left join one x on x.l_id = p.id and x.n = 1")(
    lambda s, d: replayed(s, d, SINGLE).select("l_id", "r_id", "emit_step")
)
RATE = "select (select count(*) from al) as total, count(distinct l_id) as matched, count(*) as pairs, round(100.0 * count(distinct l_id) / (select count(*) from al), 3) as rate from pairs"


def paced_rate(s: SparkSession, d: str, spec: JoinSpec = TWIN_SPEC, paced: bool = True, estimator=ADAPTIVE, **k) -> DataFrame:
    return ME.match_rate(replayed(s, d, spec, paced, estimator, **k), A.twin_log(s, d)[0])


query("paced_rate", f"{PACED}{TAIL} {RATE}")(paced_rate)
query("paced_unpaced_ablation", f"{PACED}{ledger_sql(paced=False)}, {pairs_sql()} {RATE}")(partial(paced_rate, paced=False))
query("unpaced_large_window", f"{PACED}{ledger_sql(paced=False)}, {pairs_sql(extra=21600)} {RATE}")(partial(paced_rate, paced=False, extra=6 * HOUR))
query("paced_slack", f"{PACED}{ledger_sql(slack=600)}, {pairs_sql(extra=600)} {RATE}")(partial(paced_rate, spec=JoinSpec(("session_id",), SESSION, slack=600), extra=600))
P1 = f"with recursive {TWIN}, {arrived_sql('al', 'tl', 'client')}, {arrived_sql('ar', 'tr', 'server')}, {series_sql('ls', 'al', p=1)}, {series_sql('rs', 'ar', p=1)}, "
query("paced_rate_p1", f"{P1}{TAIL} {RATE}")(partial(paced_rate, estimator=partial(ADAPTIVE, stat=P.Percentile(1))))


@query("paced_loss_breakdown", f"{PACED}{TAIL} select case when ok then 'ok' when sr < sl then 'trimmed' else 'closed_early' end as outcome, count(*) as pairs from exact group by 1")
def paced_loss_breakdown(spark: SparkSession, sf_dir: str) -> DataFrame:
    l, r = logs(spark, sf_dir)
    return replay.loss_breakdown(ledger(spark, l, r), l, r, TWIN_SPEC)


@query("paced_late_vs_ontime", f"{PACED}{TAIL}, hit as (select distinct l_id from pairs) select case when p.ts < p.lq then 'late' else 'on_time' end as kind, count(*) as n, count(l_id) as matched from pl p left join hit on l_id = p.id group by 1")
def paced_late_vs_ontime(spark: SparkSession, sf_dir: str) -> DataFrame:
    l, r = logs(spark, sf_dir)
    steps = ledger(spark, l, r)
    hit = replay.paced_join(l, r, steps, TWIN_SPEC).select(F.col("l_id").alias("id"), F.lit(1).alias("hit")).distinct()
    kind = F.when(F.col("ts") < F.col("left_before"), "late").otherwise("on_time")
    return replay.admitted(l, steps, "left").join(hit, "id", "left").groupBy(kind.alias("kind")).agg(F.count("*").alias("n"), F.count("hit").alias("matched"))


@query("paced_emit_latency", f"{PACED}{TAIL}, {CLOSE}, clock as (select step, max(arrival) as clock from (select step, arrival from pl union all select step, arrival from pr) group by 1) select count(*) as n, round(avg(c.clock - p.arrival), 3) as latency from pl p join done d on d.id = p.id join clock c on c.step = {EMIT}")
def paced_emit_latency(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Seconds from a left tuple's arrival to its output, by the arrival clock of the emitting step."""
    l, r = logs(spark, sf_dir)
    steps = ledger(spark, l, r)
    clock = replay.admitted(l, steps, "left").select("step", "arrival").union(replay.admitted(r, steps, "right").select("step", "arrival")).groupBy("step").agg(F.max("arrival").alias("clock"))
    out = replay.paced_join(l, r, steps, LEFT_OUTER).select("l_id", "l_arrival", "emit_step").distinct()
    return out.join(clock, F.col("emit_step") == F.col("step")).agg(F.count("*").alias("n"), F.round(F.avg(F.col("clock") - F.col("l_arrival")), 3).alias("latency"))


@query("min_success_bound", "with p as (select unnest([0, 1, 5, 10, 100]) as p) select cast(p as integer) as p, round(100 * (1 - p / 100.0) * (1 - p / 100.0), 4) as bound from p")
def min_success_bound(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.createDataFrame([(p, round(100 * pacing.min_success(p), 4)) for p in (0, 1, 5, 10, 100)], "p int, bound double")


query("paced_fold", f"{PACED}{TAIL} select l_id, r_id from pairs")(lambda s, d: folded(s, d, TWIN_SPEC).where("r_id is not null").select("l_id", "r_id"))


def folded(s: SparkSession, d: str, spec: JoinSpec) -> DataFrame:
    l, r = logs(s, d)
    return fold_join(l, r, ledger(s, l, r, spec), spec)


# ---- service

query("window_advice", f"with {TWIN}, d as (select l.ts - 10800 as lo, l.ts + 1800 as hi, r.ts as ts from tl l join tr r on {EXACT_ON}), g as (select 'lower' as side, ts - lo as gap from d union all select 'upper', hi - ts from d) select side, quantile_disc(gap, 0.01) as p01, quantile_disc(gap, 0.99) as p99, case when quantile_disc(gap, 0.01) < 60 then 'widen' when quantile_disc(gap, 0.01) > 3600 then 'shrink' else 'keep' end as advice from g group by 1")(
    lambda s, d: advice.window_advice(J.interval_join(*A.twin_log(s, d), TWIN_SPEC), SESSION)
)
SKEW = f"{EV}, sk as (select case when ({h('event_id', 21)}) < 800000 then 0 else user_id end as skew_key, event_id as id, t as ts, event_type from ev)"
query("skew_report", f"with {SKEW} select skew_key, count(*) as rows, round(100.0 * count(*) / (select count(*) from sk), 3) as share from sk group by 1 order by rows desc, skew_key limit 10")(lambda s, d: advice.skew_report(A.skewed(s, d), "skew_key", 10))
SIDES = "l as (select * from sk where event_type in ('view','signup')), r as (select *, row_number() over (partition by skew_key order by id) as nth from sk where event_type not in ('view','signup'))"
query("key_cap_right", f"with {SKEW}, {SIDES}, seen as (select l.id, l.skew_key, l.ts, (select count(*) from r where r.skew_key = l.skew_key and r.id < l.id) as before from l) select s.id as l_id, r.id as r_id from seen s join r on r.skew_key = s.skew_key and r.id < s.id and r.nth > s.before - 10 and r.ts between s.ts - 10800 and s.ts")(
    lambda s, d: advice.capped_lookup(*((x := A.skewed(s, d)).where("event_type in ('view','signup')"), x.where("event_type not in ('view','signup')")), "skew_key", WindowBounds(-3 * HOUR, 0), 10)
)
query("key_cap_left", f"with {SKEW}, n as (select *, row_number() over (partition by skew_key order by id) as nth from sk where event_type in ('view','signup')), o as (select a.id, a.ts, b.id as forced_by, b.ts as forced_at from n a left join n b on b.skew_key = a.skew_key and b.nth = a.nth + 10) select id, case when forced_at < ts + 1800 then forced_by end as forced_by from o")(
    lambda s, d: advice.forced_out(A.skewed(s, d).where("event_type in ('view','signup')"), "skew_key", 10, HOUR // 2)
)
CLASS = "case when ts > arrival + 604800 then 'too_new' when ts < arrival - 2592000 then 'too_old' else 'ok' end"
query("validity_split_left", f"with {BAD}, {NUMBERED} select {CLASS} as verdict, case when {CLASS} = 'ok' then 'join' else 'emit_null' end as fate, count(*) as n from ab group by 1, 2")(lambda s, d: validity.split_counts(bad_log(s, d), "left"))
query("validity_split_right", f"with {BAD}, {NUMBERED} select {CLASS} as verdict, case when {CLASS} = 'ok' then 'join' else 'drop' end as fate, count(*) as n from ab group by 1, 2")(lambda s, d: validity.split_counts(bad_log(s, d), "right"))
LAG = "lag_ as (select batch_id, max(arrival) as clock from {} group by 1)"
query("backlog_alerts", f"{BASE}, x as (select arrival // 3600 as hour, max(arrival - ts) as l from al group by 1), y as (select arrival // 3600 as hour, max(arrival - ts) as r from ar group by 1) select hour, l as left_lag, r as right_lag, l > 1800 as left_alarm, r > 1800 as right_alarm, l > 1800 and r > 1800 as join_alarm from x join y using (hour)")(
    lambda s, d: advice.backlog_alerts(*logs(s, d), 1800)
)
query("scaler_mappers", f"{BASE}, c as (select arrival // 3600 as hour, count(*) as n from al group by 1) select hour, n, cast(ceil(n / 7.0) as bigint) as tasks from c")(lambda s, d: advice.mapper_tasks(logs(s, d)[0], 7.0))
query("scaler_memory", f"{BASE}, c as (select arrival // 86400 as day, count(*) as n from ar group by 1) select day, n, round(1.2 * max(n) over (order by day rows between 2 preceding and current row), 3) as reserve from c")(lambda s, d: advice.memory_reserve(logs(s, d)[1], 1.2, 3))
query("state_shard_balance", f"with {TWIN}, b as (select session_id % 8 as bucket, (session_id // 8) % 4 as shard, count(*) as n from tr group by 1, 2) select bucket, shard, n from b")(lambda s, d: advice.shard_balance(A.twin_log(s, d)[1], 8, 4))
