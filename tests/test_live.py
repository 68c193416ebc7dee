import pytest

from pacedjoin import live_workloads  # noqa: F401  (it registers)
from pacedjoin.functions.progress import AdaptivePT, pt_series
from pacedjoin.operators.fold import fold_join
from pacedjoin.plans import pacing, replay
from pacedjoin.sources.bus import append_topic, close_topic, read_from, read_manifest, write_topic
from pacedjoin.sources.paced_bus import PacedReader
from pacedjoin.spec import JoinSpec, WindowBounds
from pacedjoin.streaming.stateful import live_join, started
from pacedjoin.workloads import QUERIES


def test_live_rows_equal_the_replay(spark, sf):
    live, plan = (ids(QUERIES[name](spark, sf)) for name in ("paced_stateful", "paced_left_all"))
    assert live == plan and len(live) > 1000


def small_logs(spark, n=240):
    """Few keys, some null keys and times, disorder on the left."""
    import random

    rng = random.Random(5)
    left = [(i, rng.randrange(4) if i % 11 else None, None if i % 13 == 5 else 10 * i - rng.randrange(300), i + 1, i // 8) for i in range(n)]
    right = [(1000 + i, rng.randrange(4), None if i % 17 == 3 else 10 * i - rng.randrange(40), i + 1, i // 8) for i in range(n)]
    return tuple(spark.createDataFrame(x, "id long, k long, ts long, seq long, batch_id long") for x in (left, right))


def steps_of(spark, l, r, spec):
    make = lambda: AdaptivePT(n_windows=5)
    return pacing.ledger(spark, pt_series(l, [], make), pt_series(r, [], make), spec)


def ids(rows):
    return sorted((r["l_id"], r["r_id"] or -1) for r in rows.collect())


@pytest.mark.parametrize("options", [{"how": "left_outer"}, {"how": "left_outer", "emit": "single"}, {"emit": "single"}, {"how": "left_outer", "key_cap_left": 2, "key_cap_right": 3}])
def test_live_fold_and_replay_agree(spark, options):
    l, r = small_logs(spark)
    spec = JoinSpec(("k",), WindowBounds(-120, 60), **options)
    steps = steps_of(spark, l, r, spec)
    folded = fold_join(l, r, steps, spec)
    want = ids(folded if spec.how == "left_outer" else folded.where("r_id is not null"))
    assert ids(live_join(spark, l, r, spec)) == want
    if spec.how == "left_outer":
        assert {x for x, _ in want} == set(range(240))
    if not spec.key_cap_left:
        assert ids(replay.paced_join(l, r, steps, spec)) == want


def test_semi_and_anti(spark):
    l, r = small_logs(spark)
    make = lambda how: JoinSpec(("k",), WindowBounds(-120, 60), how=how)
    steps = steps_of(spark, l, r, make("inner"))
    hit = {x for x, _ in ids(replay.paced_join(l, r, steps, make("inner")))}
    semi, anti = ([x["l_id"] for x in replay.paced_join(l, r, steps, make(how)).collect()] for how in ("left_semi", "left_anti"))
    assert set(semi) == hit and len(semi) == len(hit) and sorted(semi + anti) == list(range(240))


def test_a_growing_topic_and_a_restart(spark, tmp_path):
    l, r = small_logs(spark)
    spec = JoinSpec(("k",), WindowBounds(-120, 60), how="left_outer")
    root = f"file://{tmp_path}/t"
    for name, df in (("left", l.where("batch_id < 12")), ("right", r.where("batch_id < 20"))):
        append_topic(df, f"{root}/{name}", spec.key)
    run = started(spark, root, spec, steps=3)
    run.processAllAvailable()
    run.stop()  # the query ends here; a new one goes on from its checkpoint
    append_topic(l.where("batch_id >= 12 and batch_id < 25"), f"{root}/left", spec.key)
    run = started(spark, root, spec, steps=3)
    run.processAllAvailable()
    append_topic(r.where("batch_id >= 20"), f"{root}/right", spec.key)
    append_topic(l.where("batch_id >= 25"), f"{root}/left", spec.key)
    for name in ("left", "right"):
        close_topic(spark, f"{root}/{name}")
    run.processAllAvailable()
    run.stop()
    assert ids(spark.read.schema("l_id long, r_id long").parquet(f"{root}/out")) == ids(replay.paced_join(l, r, steps_of(spark, l, r, spec), spec))


def test_specs_that_are_not_carried_out_are_rejected(spark):
    key, bounds = ("k",), WindowBounds(-5, 5)
    with pytest.raises(ValueError, match="live join"):
        live_join(spark, spark.range(0).selectExpr("id", "id as k", "id as ts", "id as seq", "id as batch_id"), spark.range(0).selectExpr("id", "id as k", "id as ts", "id as seq", "id as batch_id"), JoinSpec(key, bounds, how="left_semi"))
    with pytest.raises(ValueError, match="replay"):
        replay.paced_join(None, None, None, JoinSpec(key, bounds, key_cap_left=3))
    with pytest.raises(ValueError, match="paced join"):
        replay.paced_join(None, None, None, JoinSpec(key, bounds, how="right_outer"))


def test_topic(spark, tmp_path):
    rows = [(i, i % 3 if i % 5 else None, 100 + i, i + 1, i // 4) for i in range(20)]
    df = spark.createDataFrame(rows, "id long, k long, ts long, seq long, batch_id long")
    write_topic(df, f"file://{tmp_path}/t", ("k",))
    manifest = read_manifest(spark, f"file://{tmp_path}/t")
    assert [(s.batch_id, s.rows, s.least, s.most) for s in manifest] == [(b, 4, 100 + 4 * b, 103 + 4 * b) for b in range(5)]
    back = read_from(spark, f"file://{tmp_path}/t", position=2, since=110)
    assert sorted(r["id"] for r in back.collect()) == list(range(10, 20))
    assert back.where("key is null").count() == 2


class Segments:
    """Two sides' (batch, histogram) lists, of which so many are there."""

    def __init__(self, sides, there=10**9):
        self.sides, self.there, self.told = sides, there, [0, 0]

    def ended(self, side):
        return self.told[side] == len(self.sides[side])

    def __call__(self, side):
        new = self.sides[side][self.told[side] : self.there]
        self.told[side] += len(new)
        return new


def test_windows_grow_as_far_as_a_dense_log_needs():
    import random

    from pacedjoin.pacing_workloads import ADAPTIVE

    rng = random.Random(3)
    batches = [(b, {b + rng.randrange(60): 1 for _ in range(3)}) for b in range(400)]
    reader = PacedReader({"left": "l", "right": "r", "upper": "50"}, Segments([batches, batches]))
    reader.read_on(10**6)
    machine = ADAPTIVE()
    states = [machine.push(h) for _, h in batches]
    assert max(s.k for s in states) > 8 and not any(s.capped for s in states)
    assert max(row[5] for row in reader.ledger) == max(s.k for s in states) and reader.over()


SIDE = [(b, {100 * b + i: 1 for i in range(3)}) for b in range(30)]
OPTIONS = {"left": "l", "right": "r", "upper": "50", "windows": "2", "steps": "5"}


def test_reader_plans_again_what_it_planned():
    a, b = (PacedReader(OPTIONS, Segments([SIDE, SIDE])) for _ in range(2))
    first = a.latestOffset()
    second = a.latestOffset()
    plan = lambda r, s, e: [(p.path, p.side, p.step, p.left, p.right, p.carrier) for p in r.partitions(s, e)]
    want = plan(a, first, second)
    assert b.partitions(second, second) == []  # what a restart asks first
    assert plan(b, first, second) == want and b.latestOffset()["step"] > second["step"]
    a.read_on(10**6)
    carriers = [p[5] for p in plan(a, {"step": 0}, {"step": len(a.ledger) + 1})]
    assert carriers == sorted(carriers) and min(carriers) >= 1
    assert AdaptivePT(n_windows=2).push({1: 1}).pt is None


def test_reader_waits_for_segments_and_an_idle_side_moves_on():
    whole = PacedReader(OPTIONS, Segments([SIDE, SIDE]))
    whole.read_on(10**6)
    some, now = Segments([SIDE, SIDE], 10), [0.0]
    a = PacedReader(OPTIONS, some)
    a.read_on(10**6)
    assert 0 < len(a.ledger) < len(whole.ledger) and a.ledger == whole.ledger[: len(a.ledger)] and not a.over()
    some.there = 10**9
    a.read_on(10**6)
    assert a.ledger == whole.ledger and a.over()
    idle = PacedReader(OPTIONS | {"idle": "60"}, Segments([SIDE, SIDE], 10), lambda: now[0])
    while (offset := idle.latestOffset())["step"] > (before := idle.ledger[-6][0] if len(idle.ledger) > 5 else 0) and offset["step"] != getattr(idle, "was", None):
        idle.was = offset["step"]
    assert not idle.moved
    now[0] = 5000.0
    assert idle.latestOffset()["moved"] and before >= 0
    again = PacedReader(OPTIONS | {"idle": "60"}, Segments([SIDE, SIDE], 10), lambda: 0.0)
    last = idle.latestOffset()
    again.partitions(last, last)
    assert again.ledger == idle.ledger


def test_a_backlog_is_read_by_rows(spark, tmp_path):
    """Ten thousand steps that are there already: a few micro-batches of few tasks, which read each row once, and the same plan."""
    side = [(b, {100 * b + i: 1 for i in range(3)}) for b in range(5000)]
    few, many = (PacedReader(OPTIONS | more, Segments([side, side])) for more in ({}, {"rows": "12000"}))
    few.read_on(10**6)
    stops = [many.latestOffset()["step"]]
    while many.latestOffset()["step"] > stops[-1]:
        stops.append(many.at)
    assert many.ledger == few.ledger and len(stops) < 6 and stops[-1] == len(few.ledger) + 1
    parts = [p for a, b in zip([0, *stops], stops) for p in many.partitions({"step": a}, {"step": b})]
    assert len(parts) < 2 * (5000 // 64 + 2) + len(stops) * 4
    assert [sorted(s.batch for p in parts for s in p.slices if s.side == side) for side in (0, 1)] == [list(range(5000))] * 2

    log = spark.range(1000).selectExpr("id", "id % 7 as k", "id as ts", "id + 1 as seq", "id div 2 as batch_id")
    write_topic(log, f"file://{tmp_path}/t/left", ("k",))
    assert len(list((tmp_path / "t/left/rows").glob("*/*.parquet"))) < 20
    reader = PacedReader({"left": f"file://{tmp_path}/t/left", "right": f"file://{tmp_path}/t/left", "upper": "5", "rows": "600"})
    end = reader.latestOffset()
    got = [row for p in reader.partitions({"step": 0}, end) for row in reader.read(p)]
    assert 0 < end["step"] < len(reader.ledger) and len(got) == len({(r[1], r[2]) for r in got}) == 2 * sum(x is not None for step in reader.ledger[: end["step"]] for x in step[1:3])
    step_of = {(side, step[2 - side]): step[0] for step in reader.ledger for side in (0, 1)}
    assert all(r[5] == step_of[r[1], (r[4] - 1) // 2] for r in got)
