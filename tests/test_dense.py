"""Paced queries on dense logs, where windows need more batches than the ladder of their SQL has rungs."""

from collections import Counter
from functools import cache

import pytest

import __spark_entry__
from pacedjoin.workloads import SQL_K_MAX, series_sql

COPIES, LONG = 6, 24
DAYS = {"paced_rate_p1": 19731}  # the days from which a short ladder shows; elsewhere 19747
NAMES = ("paced_emit_latency", "paced_late_vs_ontime", "paced_loss_breakdown", "paced_rate_p1", "pacing_ledger", "pt_accuracy_hourly", "accuracy_by_day_paced", "paced_anti", "paced_fold", "paced_inner_all", "paced_rate", "paced_semi", "paced_slack", "pt_delay_hourly")


@pytest.fixture(scope="module")
def dense(tmp_path_factory):
    """A folder with two days of sf0.1's events, six times each with shifted keys, and a connection to them."""
    import duckdb

    @cache
    def make(day):
        at = tmp_path_factory.mktemp("dense")
        con = duckdb.connect()
        con.execute(f"copy (select event_id + 100000 * i as event_id, ts, user_id + 1500 * i as user_id, event_type, value, props from '/root/testdata/sf0.1/events.parquet', (select unnest(range({COPIES})) as i) where epoch_us(ts) // 86400000000 between {day} and {day + 1}) to '{at}/events.parquet' (format parquet)")
        con.execute(f"create view events as select * from '{at}/events.parquet'")
        return str(at), con

    return make


def with_ladder(sql: str, k_max: int) -> str:
    """The query's SQL with so many rungs in its ladder and nothing else changed."""
    for p in (5, 1):
        for name, source in (("ls", "al"), ("rs", "ar")):
            sql = sql.replace(series_sql(name, source, p=p), series_sql(name, source, p=p, k_max=k_max))
    return sql


def counted(rows) -> Counter:
    return Counter(tuple(r) for r in rows)


@pytest.mark.parametrize("name", NAMES)
def test_rows_are_those_of_the_sql_with_a_longer_ladder(spark, dense, name):
    at, con = dense(DAYS.get(name, 19747))
    sql = __spark_entry__.oracle_sql()[name]
    got = counted(__spark_entry__.queries()[name](spark, at).collect())
    assert got == counted(con.execute(with_ladder(sql, LONG)).fetchall())
    assert got != counted(con.execute(with_ladder(sql, SQL_K_MAX)).fetchall())  # else the log would not show it
