"""Further experiments: accuracy over time of paced and fixed windows, sweeps, guards inside a join, and estimates of both streams."""

from __future__ import annotations

from functools import partial, reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import arrival as A
from .functions import measures as ME
from .functions import progress as P
from .operators import joins as J
from .pacing_workloads import ADAPTIVE, BAD, CLASS, LEFT_OUTER, SIDES, SKEW, TAIL, bad_log, ledger, logs, replayed
from .plans import replay
from .service import advice, recovery, validity
from .service.codec import ratios
from .spec import JoinSpec, WindowBounds
from .workloads import BATCH_ROWS, DAYS, EV, HOUR, LOWERS, PACED, SESSION, TWIN, arrived_sql, ledger_sql, pairs_sql, query, series_sql

# ---- kinds of output

for _how, _where in (("left_semi", "exists"), ("left_anti", "not exists")):
    query(f"paced_{_how.split('_')[1]}", f"{PACED}{TAIL} select p.id as l_id from pl p where {_where} (select 1 from pairs x where x.l_id = p.id)")(lambda s, d, how=_how: replayed(s, d, JoinSpec(("session_id",), SESSION, how=how)).select("l_id"))

# ---- estimates of both streams, hour by hour

#: Rows of a micro-batch in these series: few enough that the disordered stream needs windows of several batches on small tables too.
FINE = 20


def fine_log(s: SparkSession, d: str, side: str) -> DataFrame:
    left, right = A.twin_log(s, d)
    return (A.arrived(left, "client", batch_rows=FINE) if side == "client" else A.arrived(right, "server", batch_rows=FINE)).persist()


def fine_sql(side: str, **options) -> str:
    return f"with {TWIN}, {arrived_sql('al', 'tl' if side == 'client' else 'tr', side, FINE)}, {series_sql('ls', 'al', **options)}"


def hourly(name: str, columns: list[str], sql: str, f):
    for side in ("client", "server"):
        query(f"{name}_{side}", f"{fine_sql(side)}{sql}")(lambda s, d, side=side: f(fine_log(s, d, side)).select("hour", *columns))


def delays(log: DataFrame) -> DataFrame:
    return P.pt_delay(P.pt_series(log, [], ADAPTIVE), log, [])


CLOCKED = ", c as (select batch_id, max(arrival) as clock from al group by 1) select cast(clock // 3600 % 24 as integer) as hour, "
hourly("pt_fine_delay", ["delay"], CLOCKED + "round(avg(clock - pt), 3) as delay from ls join c using (batch_id) where pt is not null group by 1", delays)
hourly("pt_fine_windows", ["k_max", "k_mean"], CLOCKED + "max(k) as k_max, round(avg(k), 3) as k_mean from ls join c using (batch_id) where pt is not null group by 1", delays)
hourly("pt_fine_accuracy", ["rows", "good"], " select cast(arrival // 3600 % 24 as integer) as hour, count(*) as rows, cast(sum(case when ts >= pt then 1 else 0 end) as bigint) as good from al join ls on ls.batch_id = al.batch_id - 1 where pt is not null group by 1", lambda log: P.pt_accuracy(log, P.pt_series(log, [], ADAPTIVE), []))
SETTINGS = {
    "linear": ({}, {}),
    "double": ({"growth": "double"}, {"growth": "double"}),
    "nonstrict": ({"strict": False}, {"strict": False}),
    "p1": ({"p": 1}, {"stat": P.Percentile(1)}),
    "n4": ({"n": 4}, {"n_windows": 4}),
    "capped": ({"k_max": 2}, {"k_max": 2}),
}
for _name, (_sql, _own) in SETTINGS.items():
    query(f"pt_fine_{_name}", f"{fine_sql('client', **_sql)} select batch_id, round(cast(pt as double), 3) as pt, k, capped from ls")(lambda s, d, own=_own: P.pt_series(fine_log(s, d, "client"), [], partial(ADAPTIVE, **own)).select("batch_id", F.round("pt", 3).alias("pt"), "k", "capped"))
query("pt_series_interp", f"with {TWIN}, {arrived_sql('al', 'tl', 'client')}, q as (select batch_id, quantile_cont(ts, 0.05) as v from al group by 1) select batch_id, round(max(v) over (order by batch_id), 3) as pt from q")(
    lambda s, d: P.pt_series(A.arrived(A.twin_log(s, d)[0], "client"), [], partial(P.FixedPT, 1, P.Percentile(5, "interp"))).select("batch_id", F.round("pt", 3).alias("pt"))
)
query("pt_series_binned", f"with {TWIN}, {arrived_sql('a0', 'tl', 'client')}, al as (select * replace (ts // 600 * 600 as ts) from a0), {series_sql('ls', 'al')} select batch_id, cast(pt as double) as pt, k from ls")(
    lambda s, d: P.pt_series(A.arrived(A.twin_log(s, d)[0], "client"), [], ADAPTIVE, bin_seconds=600).select("batch_id", "pt", "k")
)
#: The first hour of the given events.
BEGIN = 1_704_067_200
query("pt_by_duration", f"with {TWIN}, {arrived_sql('a0', 'tl', 'client')}, al as (select * replace ((arrival - {BEGIN}) // 3600 as batch_id) from a0), {series_sql('ls', 'al')} select batch_id, cast(pt as double) as pt, k from ls")(
    lambda s, d: P.pt_series(A.by_duration(A.arrived(A.twin_log(s, d)[0], "client"), 3600, BEGIN), [], ADAPTIVE).select("batch_id", "pt", "k")
)
KS = [1, 2, 4, 8]


@query("pt_tradeoff", f"with {TWIN}, {arrived_sql('al', 'tl', 'client', FINE)}, {series_sql('x', 'al', n=1, k_max=8)}, p as (select k, e, max(v) over (partition by k order by e) as pt from x_w where k in (1, 2, 4, 8)), c as (select batch_id, max(arrival) as clock from al group by 1), d as (select k, round(avg(clock - pt), 3) as delay from p join c on c.batch_id = p.e group by 1), a as (select k, count(*) as rows, cast(sum(case when ts >= pt then 1 else 0 end) as bigint) as good from al join p on p.e = al.batch_id - 1 group by 1) select cast(k as integer) as k, delay, rows, good from d join a using (k)")
def pt_tradeoff(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Larger windows: the estimate comes later and fewer tuples are older than it."""
    log = fine_log(spark, sf_dir, "client").select("batch_id", "arrival", "ts")

    def one(k: int) -> DataFrame:
        series = P.pt_series(log, [], partial(P.FixedPT, k)).where("pt is not null")
        late = P.with_arrival(series, log, []).agg(F.round(F.avg(F.col("clock") - F.col("pt")), 3).alias("delay"))
        known = series.select((F.col("batch_id") + 1).alias("batch_id"), "pt")
        good = log.join(known, "batch_id").agg(F.count("*").alias("rows"), F.count_if(F.col("ts") >= F.col("pt")).alias("good"))
        return late.crossJoin(good).select(F.lit(k).alias("k"), "delay", "rows", "good")  # one row each

    return reduce(DataFrame.union, map(one, KS))


# ---- accuracy over time

HITS = "hit as (select distinct l_id from pairs)"
BATCH = ", ".join(f"{n} as (select l.id, count(*) as c from tl l join tr r on l.session_id = r.session_id and {on} group by l.id)" for n, on in ((k, DAYS[k][1]) for k in ("batch_1d_1d", "batch_1d_2d_prev", "batch_1d_interval")))


@query("accuracy_by_day_paced", f"{PACED}{TAIL}, {HITS}, {BATCH} select l.ts // 86400 as day, count(*) as total, count(a.id) as batch_1d_1d, count(b.id) as batch_1d_2d_prev, count(c.id) as batch_1d_interval, count(h.l_id) as paced from tl l left join batch_1d_1d a on a.id = l.id left join batch_1d_2d_prev b on b.id = l.id left join batch_1d_interval c on c.id = l.id left join hit h on h.l_id = l.id group by 1")
def accuracy_by_day_paced(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The three batch methods and the paced join, day by day: one wide batch join with each method a condition, and one paced semi join."""
    left, right = A.twin_log(spark, sf_dir)
    pairs = J.day_join(left, right, ("session_id",), "ts", "ts", days=2)
    same = F.floor(F.col("l_ts") / A.DAY) == F.floor(F.col("r_ts") / A.DAY)
    inside = (F.col("r_ts") - F.col("l_ts")).between(SESSION.lower, SESSION.upper)
    hit = pairs.groupBy(F.col("l_id").alias("id")).agg(F.max(same).alias("a"), F.lit(True).alias("b"), F.max(same & inside).alias("c"))
    paced = replayed(spark, sf_dir, JoinSpec(("session_id",), SESSION, how="left_semi")).select(F.col("l_id").alias("id"), F.lit(True).alias("d"))
    met = left.join(hit, "id", "left").join(paced, "id", "left")
    names = {"a": "batch_1d_1d", "b": "batch_1d_2d_prev", "c": "batch_1d_interval", "d": "paced"}
    return met.groupBy(F.floor(F.col("ts") / A.DAY).alias("day")).agg(F.count("*").alias("total"), *(F.count_if(c).alias(n) for c, n in names.items()))


DRIFT = f"with recursive {TWIN}, {arrived_sql('al', 'tl', 'server')}, {arrived_sql('ar', 'tr', 'drift')}, {series_sql('ls', 'al')}, {series_sql('rs', 'ar')}, "
FIXED = "fixed as (select distinct l.id from al l join ar r on l.session_id = r.session_id and r.arrival between l.arrival - 10800 and l.arrival + 1800)"


@query("drift_by_day", f"{DRIFT}{TAIL}, {HITS}, {FIXED} select l.ts // 86400 as day, count(*) as total, count(f.id) as fixed_window, count(h.l_id) as paced from al l left join fixed f on f.id = l.id left join hit h on h.l_id = l.id group by 1")
def drift_by_day(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The right stream comes later every day: a window of fixed length over arrivals loses matches, the paced join follows."""
    l, r = logs(spark, sf_dir, "server", "drift")
    fixed = J.interval_join(l, r, JoinSpec(("session_id",), SESSION, "arrival", "arrival", how="left_semi")).select(F.col("l_id").alias("id"), F.lit(True).alias("a"))
    spec = JoinSpec(("session_id",), SESSION, how="left_semi")
    paced = replay.paced_join(l, r, ledger(spark, l, r, spec), spec).select(F.col("l_id").alias("id"), F.lit(True).alias("b"))
    met = l.select("id", "ts").join(fixed, "id", "left").join(paced, "id", "left")
    return met.groupBy(F.floor(F.col("ts") / A.DAY).alias("day")).agg(F.count("*").alias("total"), F.count_if("a").alias("fixed_window"), F.count_if("b").alias("paced"))


@query("success_by_hour", f"{PACED}{TAIL}, {HITS} select l.ts // 3600 as hour, count(*) as processed, count(h.l_id) as matched from al l left join hit h on h.l_id = l.id group by 1")
def success_by_hour(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ME.success_by_hour(replayed(spark, sf_dir, LEFT_OUTER))


# ---- sweeps

WIDE = JoinSpec(("session_id",), WindowBounds(-6 * HOUR, HOUR // 2))


@query("window_sweep_paced", f"{PACED}{ledger_sql()}, w as (select unnest({LOWERS}) as hours), d as (select w.hours, l.id, case when r.step < l.step then coalesce(r.ts >= l.lq - 3600 * hours, true) when r.step > l.step then coalesce(r.rq < l.ts + 1800, true) else true end as ok from w, pl l join pr r on l.session_id = r.session_id and r.ts between l.ts - 3600 * hours and l.ts + 1800) select cast(hours as integer) as hours, count(distinct id) as matched, count(*) as pairs, round(100.0 * count(distinct id) / (select count(*) from tl), 3) as rate from d where ok group by 1")
def window_sweep_paced(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The paced join for windows that reach back one to six hours. Steps depend on the upper bound only, so one ledger and one join of
    the widest window serve them all; each window is a condition on its pairs."""
    l, r = logs(spark, sf_dir)
    steps = ledger(spark, l, r, WIDE)
    a, b = J.sided(replay.admitted(l, steps, "left"), "l"), J.sided(replay.admitted(r, steps, "right"), "r")
    pairs = a.join(b, J.window_condition(a, b, WIDE))
    kept = reduce(lambda x, y: x | y, [(F.col("hours") == n) & replay.survives(JoinSpec(("session_id",), WindowBounds(-n * HOUR, HOUR // 2))) for n in LOWERS])
    total = A.twin_log(spark, sf_dir)[0].count()
    per = pairs.withColumn("hours", F.explode(F.array(*map(F.lit, LOWERS)))).where((F.col("r_ts") >= F.col("l_ts") - F.col("hours") * HOUR) & kept)
    return per.groupBy("hours").agg(F.count_distinct("l_id").alias("matched"), F.count("*").alias("pairs"), F.round(100.0 * F.count_distinct("l_id") / F.lit(total), 3).alias("rate"))


#: What a tuple of the window takes beside its payload: key, id, time and position, of eight bytes each.
ROW_BYTES = 32


@query("window_memory_bytes", f"with {TWIN}, {arrived_sql('ar', 'tr', 'server')}, w as (select unnest({LOWERS}) as hours), ev2 as (select hours, arrival as moment, strlen(props) + {ROW_BYTES} as d, 1 as o from ar, w union all select hours, ts + 3600 * hours + 1800 as moment, -(strlen(props) + {ROW_BYTES}) as d, 0 as o from ar, w), s as (select hours, sum(d) over (partition by hours order by moment, o range unbounded preceding) as held from ev2) select cast(hours as integer) as hours, cast(max(held) as bigint) as peak_bytes from s group by 1")
def window_memory_bytes(spark: SparkSession, sf_dir: str) -> DataFrame:
    right = A.arrived(A.twin_log(spark, sf_dir)[1], "server")
    return ME.peak_window(right.withColumn("size", F.octet_length("props") + ROW_BYTES), LOWERS, SESSION.upper, "size").withColumnRenamed("peak", "peak_bytes")


CAPS = [1, 10, 100]


@query("key_cap_sweep", f"with {SKEW}, {SIDES}, seen as (select l.id, l.skew_key, l.ts, (select count(*) from r where r.skew_key = l.skew_key and r.id < l.id) as before from l), caps as (select unnest({CAPS}) as cap union all select 1000000000), p as (select cap, s.id as l_id, r.id as r_id from caps, seen s join r on r.skew_key = s.skew_key and r.id < s.id and r.nth > s.before - cap and r.ts between s.ts - 10800 and s.ts) select cast(case when cap < 1000000000 then cap end as integer) as cap, count(*) as pairs, count(distinct l_id) as matched from p group by 1")
def key_cap_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Matches of a skewed log that caps of a key's right tuples leave; no cap: null."""
    x = A.skewed(spark, sf_dir)
    l, r, bounds = x.where("event_type in ('view','signup')"), x.where("event_type not in ('view','signup')"), WindowBounds(-3 * HOUR, 0)
    counts = advice.capped_counts(l, r, "skew_key", bounds, CAPS).select("l_id", F.posexplode("counts").alias("at", "n")).where("n > 0")
    caps = F.array(*map(F.lit, CAPS), F.lit(None).cast("int"))
    return counts.groupBy("at").agg(F.sum("n").alias("pairs"), F.count_distinct("l_id").alias("matched")).select(F.get(caps, F.col("at")).alias("cap"), "pairs", "matched")


ADVISED = {"tight": WindowBounds(-600, 60), "wide": WindowBounds(-12 * HOUR, 6 * HOUR)}
for _name, _b in ADVISED.items():
    query(f"window_advice_{_name}", f"with {TWIN}, d as (select l.ts + ({_b.lower}) as lo, l.ts + {_b.upper} as hi, r.ts as ts from tl l join tr r on l.session_id = r.session_id and r.ts between l.ts + ({_b.lower}) and l.ts + {_b.upper}), g as (select 'lower' as side, ts - lo as gap from d union all select 'upper', hi - ts from d) select side, quantile_disc(gap, 0.01) as p01, quantile_disc(gap, 0.99) as p99, case when quantile_disc(gap, 0.01) < 60 then 'widen' when quantile_disc(gap, 0.01) > 3600 then 'shrink' else 'keep' end as advice from g group by 1")(
        lambda s, d, b=_b: advice.window_advice(J.interval_join(*A.twin_log(s, d), JoinSpec(("session_id",), b)), b)
    )

# ---- guards, alarms, compression

GUARDED = f"{BAD}, {TWIN.removeprefix(EV + ', ')}, ab as (select *, row_number() over (order by arrival, id) as seq, (row_number() over (order by arrival, id) - 1) // {BATCH_ROWS} as batch_id from bad), al as (select * replace (case when {CLASS} = 'ok' then ts end as ts) from ab), ok as (select * from al where ts is not null)"


@query("paced_guarded", f"with recursive {GUARDED}, {arrived_sql('ar', 'tr', 'server')}, {series_sql('ls', 'ok')}, {series_sql('rs', 'ar')}, {ledger_sql()}, {pairs_sql()} select p.id as l_id, x.r_id from pl p left join pairs x on x.l_id = p.id")
def paced_guarded(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A left log with bad times: they move no estimate, match nothing, and leave with a null row."""
    l, r = validity.guarded(bad_log(spark, sf_dir), "left"), logs(spark, sf_dir)[1]
    return replay.paced_join(l, r, ledger(spark, l, r, LEFT_OUTER), LEFT_OUTER).select("l_id", "r_id")


query("backlog_alerts_stalled", f"with {TWIN}, {arrived_sql('al', 'tl', 'client')}, {arrived_sql('ar', 'tr', 'burst')}, x as (select arrival // 3600 as hour, max(arrival - ts) as l from al group by 1), y as (select arrival // 3600 as hour, max(arrival - ts) as r from ar group by 1) select hour, l as left_lag, r as right_lag, l > 1800 as left_alarm, r > 1800 as right_alarm, l > 1800 and r > 1800 as join_alarm from x join y using (hour)")(
    lambda s, d: advice.backlog_alerts(*logs(s, d, "client", "burst"), 1800)
)


@query("codec_texts", "with t as (select 'documents' as source, text from documents union all select 'conversations', text from conversations), k as (select unnest(['none', 'zstd', 'zstd_dict']) as kind) select source, kind, count(*) as payloads, cast(sum(strlen(coalesce(text, ''))) as bigint) as raw, count(*) as intact from t, k group by 1, 2")
def codec_texts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Texts through each codec and back."""
    tables = {t: spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in ("documents", "conversations")}
    return reduce(DataFrame.union, [ratios(df, "text").select(F.lit(t).alias("source"), "kind", "payloads", "raw", "intact") for t, df in tables.items()])



# ---- recovery

SMALL = f"with recursive {TWIN}, {arrived_sql('al', 'tl', 'client', recovery.BATCH_ROWS)}, {arrived_sql('ar', 'tr', 'server', recovery.BATCH_ROWS)}, {series_sql('ls', 'al')}, {series_sql('rs', 'ar')}, {TAIL}"
KINDS = "select 'same' as kind, count(*) as rows from pl p left join pairs x on x.l_id = p.id union all select k, 0 from (select unnest(['missing', 'extra', 'repeated']) as k) n"


@query("recovery_roundtrip", f"{SMALL} {KINDS}")
def recovery_roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A run that is stopped half way and started again from its left checkpoint, its right window read again: rows that differ from
    an undisturbed run, by kind (none do)."""
    return recovery.roundtrip(spark, sf_dir)


@query("recovery_full_state", f"{SMALL} {KINDS}")
def recovery_full_state(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same with a checkpoint of all state."""
    return recovery.roundtrip(spark, sf_dir, full_state=True)


@query("recovery_cost", f"{SMALL}, c as (select * from steps where step = (select count(*) // 2 from steps)), w as (select (select count(*) from pl, c where pl.step <= c.step and pl.ts + 1800 > c.rp) as saved, (select count(*) from pr, c where pr.step <= c.step and pr.ts >= c.lp - 10800) as read_again, (select count(*) from pr, c where pr.step <= c.step) as log) select saved, read_again, saved + read_again as full_state, log from w")
def recovery_cost(spark: SparkSession, sf_dir: str) -> DataFrame:
    return recovery.cost(spark, sf_dir)


@query("recovery_times")
def recovery_times(spark: SparkSession, sf_dir: str) -> DataFrame:
    return recovery.timed(spark, sf_dir)
