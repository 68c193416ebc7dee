import time

import pytest

from pacedjoin import experiments  # noqa: F401  (it registers)
from pacedjoin.service import advice
from pacedjoin.service.monitor import IdlePolicy, MetricsListener
from pacedjoin.sources import files
from pacedjoin.spec import WindowBounds
from pacedjoin.workloads import QUERIES


def test_files(spark, tmp_path):
    df = spark.createDataFrame([(1, 10), (2, 90_000), (3, 90_001)], "id long, ts long")
    files.write_by_day(df, f"file://{tmp_path}/t", "ts")
    back = files.read(spark, f"file://{tmp_path}/t")
    assert sorted((r["id"], str(r["dt"])) for r in back.collect()) == [(1, "1970-01-01"), (2, "1970-01-02"), (3, "1970-01-02")]
    df.write.json(f"file://{tmp_path}/j")
    assert files.read(spark, f"file://{tmp_path}/j", "json", "id long, ts long").count() == 3
    stream = files.read(spark, f"file://{tmp_path}/j", "json", "id long, ts long", streaming=True, files_per_batch=1)
    run = files.once_per_batch(stream, f"file://{tmp_path}/out", f"file://{tmp_path}/cp").trigger(availableNow=True).start()
    run.awaitTermination()
    assert spark.read.parquet(f"file://{tmp_path}/out").count() == 3
    with pytest.raises(ValueError):
        files.read(spark, "x", "xlsx")


def test_metrics_and_alarms(spark):
    m = MetricsListener()
    m.alarm("state", lambda r: r["state_rows"] > 5)
    m.take({"id": "q", "batchId": 0, "numInputRows": 3, "stateOperators": [{"numRowsTotal": 4, "memoryUsedBytes": 10}]})
    m.take({"id": "q", "batchId": 1, "numInputRows": 0, "stateOperators": [{"numRowsTotal": 9, "memoryUsedBytes": 10}], "eventTime": {"watermark": "w"}})
    assert m.raised == [("state", 1)] and m.table(spark).where("watermark = 'w'").count() == 1


def test_idle_side():
    p = IdlePolicy(timeout=10)
    assert p.estimate("l", 100, 0, True) == 100
    assert p.estimate("l", 100, 5, False) == 100
    assert p.estimate("l", 100, 30, False) == 130
    assert p.estimate("l", 120, 31, True) == 120
    assert p.estimate("l", None, 99, False) is None and p.estimate("r", 1, 0, False, ended=True) == float("inf")


def test_left_checkpoints_on_storage(tmp_path):
    from collections import defaultdict

    from pacedjoin.service.recovery import LeftCheckpoint

    near, far = f"file://{tmp_path}/near", f"file://{tmp_path}/far"
    waiting = defaultdict(list, {"k": [[1, 50, [7]]], "m": [[2, 60, []], [3, 61, []]]})
    assert LeftCheckpoint.restore(near, far) is None
    LeftCheckpoint(4, (10, 20), waiting).store(near, far)
    behind = LeftCheckpoint(9, (30, None), waiting).store(near, far, wait=False)
    behind.result(10)
    for folders in ((near, far), (f"file://{tmp_path}/lost", far)):
        back = LeftCheckpoint.restore(*folders)
        assert (back.step, back.marks, dict(back.waiting)) == (9, (30, None), dict(waiting))


@pytest.mark.parametrize("bounds", [WindowBounds(-40, 0), WindowBounds(-7, 25), WindowBounds(3, 3)])
def test_counted_pairs_of_capped_keys(spark, bounds):
    import random

    rng = random.Random(9)
    rows = [(rng.choice([0, 0, 0, 1, 2, None]), i if i % 41 else None, rng.randrange(-50, 300) if i % 29 else None, rng.random() < 0.5) for i in range(700)]
    rows = [(k, i, ts, is_left or i is None) for k, i, ts, is_left in rows]  # an id that is missing has no place among a key's right rows
    df = spark.createDataFrame(rows, "k long, id long, ts long, is_left boolean")
    got = {x["l_id"]: x["counts"] for x in advice.capped_counts(df.where("is_left"), df.where("not is_left"), "k", bounds, [1, 5], rows=16).collect()}
    want = {}
    for k, i, ts, is_left in rows:
        if is_left and None not in (k, i, ts):
            before = sorted((j, t) for q, j, t, left in rows if not left and q == k and j < i)
            n = [sum(t is not None and ts + bounds.lower <= t <= ts + bounds.upper for _, t in before[-cap:]) for cap in (1, 5, 10**9)]
            if n[-1]:
                want[i] = n
    assert got == want and len(want) > 20


def test_key_caps_on_a_dense_log(spark, tmp_path):
    """One key's 300,000 rows in three hours: ten thousand million pairs, which nobody should make."""
    n = 300_000
    spark.range(n).selectExpr("id as event_id", "timestamp_seconds(1704067200 + id % 10000) as ts", "0L as user_id", "if(id % 2 = 0, 'view', 'click') as event_type").write.parquet(f"{tmp_path}/events.parquet")
    start = time.monotonic()
    found = {x["cap"]: (x["pairs"], x["matched"]) for x in QUERIES["key_cap_sweep"](spark, str(tmp_path)).collect()}
    # Even ids are left rows, seconds repeat every 10,000 ids: before a left row at second s of round m there are m + 1 rounds of s // 2 odd seconds below s.
    want = sum((i // 10000 + 1) * (i % 10000 // 2) for i in range(0, n, 2))
    assert found[None] == (want, n // 2 - n // 10000) and time.monotonic() - start < 120
