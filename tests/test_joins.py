import itertools
import random

import pytest

from pacedjoin.functions import arrival as A
from pacedjoin.functions import progress as P
from pacedjoin.operators import joins as J
from pacedjoin.operators.fold import StepEngine, fold_join
from pacedjoin.plans import pacing, replay
from pacedjoin.service.codec import PayloadCodec
from pacedjoin.spec import JoinSpec, WindowBounds
from pacedjoin import pacing_workloads, surround  # noqa: F401  (they register)
from pacedjoin.workloads import QUERIES, SQL


def rows(df):
    return sorted((tuple(r) for r in df.collect()), key=repr)


@pytest.fixture(scope="module")
def sides(spark):
    rng = random.Random(5)
    make = lambda n: [(i, rng.choice([1, 1, 1, 2, 3, None]), rng.choice([*range(100), None])) for i in range(n)]
    l, r = make(60), make(60)
    schema = "id long, k long, ts long"
    return l, r, spark.createDataFrame(l, schema), spark.createDataFrame(r, schema)


@pytest.mark.parametrize("f", [J.interval_join, J.binned_interval_join])
def test_against_nested_loops(sides, f):
    l, r, left, right = sides
    spec = JoinSpec(("k",), WindowBounds(-7, 4), how="left_outer")
    expected = []
    for i, k, t in l:
        hits = [j for j, q, u in r if None not in (k, t, u) and k == q and t - 7 <= u <= t + 4]
        expected += [(i, j) for j in hits] or [(i, None)]
    assert rows(f(left, right, spec).select("l_id", "r_id")) == sorted(expected, key=repr)


def test_asof_takes_the_newest_before(sides):
    l, r, left, right = sides
    got = {i: t for i, t in rows(J.asof_join(left, right, JoinSpec(("k",), WindowBounds(-10, 0))).select("l_id", "r_ts"))}
    for i, k, t in l:
        hits = [u for _, q, u in r if None not in (k, t, u) and k == q and t - 10 <= u <= t]
        assert got[i] == (max(hits) if hits else None)


def test_empty_sides(spark, sides):
    none = spark.createDataFrame([], "id long, k long, ts long")
    spec = JoinSpec(("k",), WindowBounds(-7, 4), how="left_outer")
    assert J.interval_join(none, sides[3], spec).count() == 0
    assert J.interval_join(sides[2], none, spec).where("r_id is null").count() == 60


@pytest.fixture(scope="module")
def logs(spark, sf):
    l, r = A.twin_log(spark, sf)
    return A.arrived(l, "client", batch_rows=25).cache(), A.arrived(r, "server", batch_rows=25).cache()


def steps_of(spark, logs, spec):
    make = lambda: P.AdaptivePT(n_windows=4, k_max=6)
    return pacing.ledger(spark, P.pt_series(logs[0], [], make), P.pt_series(logs[1], [], make), spec).cache()


@pytest.mark.parametrize(("how", "emit"), [*itertools.product(("inner", "left_outer"), ("all", "single"))])
def test_replay_and_steps_agree(spark, logs, how, emit):
    spec = JoinSpec(("session_id",), WindowBounds(-10800, 1800), how=how, emit=emit)
    steps = steps_of(spark, logs, spec)
    a = rows(replay.paced_join(*logs, steps, spec).select("l_id", "r_id"))
    assert a == rows(fold_join(*logs, steps, spec).select("l_id", "r_id"))
    if how == "left_outer":
        assert {i for i, _ in a} == {r["id"] for r in logs[0].select("id").collect()}
        if emit == "single":
            assert len(a) == logs[0].count()


def test_paced_finds_no_false_match(spark, logs):
    spec = JoinSpec(("session_id",), WindowBounds(-10800, 1800))
    exact = set(rows(J.interval_join(*logs, spec).select("l_id", "r_id")))
    paced = set(rows(replay.paced_join(*logs, steps_of(spark, logs, spec), spec).select("l_id", "r_id")))
    assert paced <= exact and len(paced) >= 0.9 * len(exact)


def test_ordered_arrival_loses_nothing(spark, sf):
    l, r = A.twin_log(spark, sf)
    l, r = A.arrived(l, "ordered", batch_rows=25), A.arrived(r, "ordered", batch_rows=25)
    spec = JoinSpec(("session_id",), WindowBounds(-10800, 1800))
    exact = rows(J.interval_join(l, r, spec).select("l_id", "r_id"))
    assert rows(replay.paced_join(l, r, steps_of(spark, (l, r), spec), spec).select("l_id", "r_id")) == exact


def test_caps():
    spec = JoinSpec(("k",), WindowBounds(-10, 10), how="left_outer", key_cap_right=2, key_cap_left=1)
    e = StepEngine(spec)
    list(e.step(1, [(1, i, i) for i in range(4)], [], (None, None)))
    assert [i for _, i in e.window[1]] == [2, 3] and e.evicted == 2
    out = list(e.step(2, [], [(1, 100, 1), (1, 101, 50)], (None, None)))
    assert out == [(100, 2, 2), (100, 3, 2)]  # the cap sends the oldest on with what it has
    assert list(e.flush(3)) == [(101, None, 3)]


@pytest.mark.parametrize("kind", ["none", "zstd", "zstd_dict"])
def test_codec_round_trip(kind):
    data = [f'{{"k": {i % 97}, "name": "user-{i % 13}"}}'.encode() for i in range(3000)] + [b""]
    codec = PayloadCodec(kind, retrain_every=500)
    packed = [codec.encode(d) for d in data]
    assert [codec.decode(v, p) for v, p in packed] == data
    if kind == "zstd_dict":
        plain = PayloadCodec("zstd")
        assert len(codec.dictionaries) > 1 and sum(len(p) for _, p in packed) < 0.7 * sum(len(plain.encode(d)[1]) for d in data)


def test_recovery_equals_an_undisturbed_run(spark, sf):
    got = {r["kind"]: r["rows"] for r in QUERIES["recovery_roundtrip"](spark, sf).collect()}
    assert got["same"] > 0 and got["missing"] == got["extra"] == got["repeated"] == 0


def test_recovery_runs_every_session(spark, sf):
    got = {r["kind"]: r["rows"] for r in QUERIES["recovery_roundtrip"](spark, sf).collect()}
    l, r = A.twin_log(spark, sf)
    l, r = A.arrived(l, "client", batch_rows=20), A.arrived(r, "server", batch_rows=20)
    spec = JoinSpec(("session_id",), WindowBounds(-10800, 1800), how="left_outer")
    steps = pacing.ledger(spark, P.pt_series(l, []), P.pt_series(r, []), spec)
    assert got == {"same": replay.paced_join(l, r, steps, spec).count(), "missing": 0, "extra": 0, "repeated": 0}
    assert got["same"] > l.count()


def test_a_worker_that_loses_its_window_is_noticed(spark, sf, monkeypatch):
    monkeypatch.setattr("pacedjoin.service.recovery.rebuild_right", lambda topic, *_: topic.where("false"))
    got = {r["kind"]: r["rows"] for r in QUERIES["recovery_roundtrip"](spark, sf).collect()}
    assert got["missing"] > 0


@pytest.mark.parametrize("name", ["join_left_all", "join_single_nearest", "batch_exact", "batch_1d_interval", "paced_rate", "pt_fig7", "join_fig2", "key_cap_right", "session"])
def test_queries_equal_their_sql(spark, sf, name):
    import duckdb

    con = duckdb.connect()
    con.execute(f"create view events as select * from read_parquet('{sf}/events.parquet')")
    other = con.execute(SQL[name])
    names = [d[0] for d in other.description]
    assert rows(QUERIES[name](spark, sf).select(*names)) == sorted(map(tuple, other.fetchall()), key=repr)


def test_known_counts(spark, sf):
    assert tuple(QUERIES["batch_exact"](spark, sf).first()) == (1000, 930, 1029, 93.0)
    assert tuple(QUERIES["batch_1d_1d"](spark, sf).first()) == (1000, 926, 1024, 92.6)


def test_both_sides_are_dealt_alike(spark):
    from pyspark.sql import functions as F

    from pacedjoin.operators.joins import shard_by

    one = spark.range(200).select((F.col("id") % 17).alias("k"), "id")
    other = spark.range(90).select((F.col("id") % 17).alias("k"))
    at = [shard_by(df, ("k",), 5).select("k", "bucket", F.spark_partition_id().alias("p")).distinct().collect() for df in (one, other)]
    assert {(r["k"], r["bucket"], r["p"]) for r in at[0]} == {(r["k"], r["bucket"], r["p"]) for r in at[1]} and len(at[0]) == 17


def test_estimates_by_spans_are_those_of_one_machine(spark):
    import random
    from functools import partial

    from pyspark.sql import functions as F

    from pacedjoin.functions.progress import AdaptivePT, FixedPT, Percentile, pt_series

    rng = random.Random(4)
    rows = [(b, None if rng.random() < 0.05 or b == 40 else b * 10 + rng.randrange(120)) for b in range(150) for _ in range(4)]
    df = spark.createDataFrame(rows, "batch_id long, ts long")
    for make in (partial(AdaptivePT, n_windows=3, k_max=6), partial(FixedPT, 3), partial(AdaptivePT, stat=Percentile(20, "interp"), n_windows=2, k_max=4)):
        machine, last, want = make(), (None, 1), []
        for b in range(150):
            hist = {}
            for x, t in rows:
                if x == b and t is not None:
                    hist[t] = hist.get(t, 0) + 1
            if hist:
                s = machine.push(hist)
                last = (s.pt, s.k)
            want.append((b, *last))
        for span in (7, 4096):
            got = [(r["batch_id"], r["pt"], r["k"]) for r in pt_series(df, [], make, span=span).sort("batch_id").collect()]
            assert [g[:2] for g in got] == [w[:2] for w in want]
            assert [g[2] for g in got][5:] == [w[2] for w in want][5:]
    assert pt_series(df.where(F.lit(False)), [], AdaptivePT).count() == 0
