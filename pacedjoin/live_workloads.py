"""Workloads of the live operator: its rows are those of the SQL, and so of the replay."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from .pacing_workloads import LEFT_OUTER, SINGLE, TAIL, logs
from .streaming.stateful import live_join
from .workloads import PACED, query


@query("paced_stateful", f"{PACED}{TAIL} select p.id as l_id, x.r_id from pl p left join pairs x on x.l_id = p.id")
def paced_stateful(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The live operator over both topics until they end."""
    return live_join(spark, *logs(spark, sf_dir), LEFT_OUTER)


@query("live_single", f"{PACED}{TAIL}, one as (select *, row_number() over (partition by l_id order by greatest(sl, sr), r_seq) as n from pairs) select p.id as l_id, x.r_id from pl p left join one x on x.l_id = p.id and x.n = 1")
def live_single(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One match a left tuple, given out when it is found."""
    return live_join(spark, *logs(spark, sf_dir), SINGLE)
