"""Workloads on the application language."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import arrival as A
from .lang.ast import StreamApp
from .lang.parse import parse_app
from .lang.plan import check_update, execute
from .workloads import EV, query

#: Views of what users looked at, with what they bought within three minutes, if anything.
SAMPLE = """
APP bought_after_view;
STREAM seen (event_id, user_id, t, value);
STREAM bought (event_id, user_id, t, k);
VIEW looked AS SELECT event_id, user_id, t, abs(value) AS metric FROM seen;
VIEW paid AS SELECT event_id, user_id, t, k FROM bought;
VIEW joined AS SELECT v.event_id AS view_id, v.t AS at, v.metric AS metric, coalesce(p.k, -1) AS bought_k, p.event_id AS buy_id
  FROM looked v LEFT JOIN paid p ON v.user_id = p.user_id AND p.t BETWEEN v.t - INTERVAL 3 MINUTES AND v.t + INTERVAL 3 MINUTES;
EMIT pairs TO memory SHARD BY view_id AS SELECT view_id, metric, bought_k, buy_id FROM joined;
EMIT hourly GROUP BY hour AS SELECT at - at % 3600 AS hour, count(*) AS views, count(buy_id) AS hits FROM joined;
"""


def sample_inputs(spark: SparkSession, sf_dir: str) -> dict[str, DataFrame]:
    e = A.events(spark, sf_dir).withColumn("k", F.get_json_object("props", "$.k").cast("long"))
    return {"seen": e.where("event_type = 'view'").select("event_id", "user_id", "t", "value"), "bought": e.where("event_type = 'purchase'").select("event_id", "user_id", "t", "k")}


JOINED = f"with {EV}, j as (select l.event_id as view_id, l.t, abs(l.value) as metric, r.event_id as buy_id, coalesce(cast(json_extract_string(r.props, '$.k') as bigint), -1) as bought_k from ev l left join ev r on r.event_type = 'purchase' and l.user_id = r.user_id and r.t between l.t - 180 and l.t + 180 where l.event_type = 'view')"
query("app_sample", f"{JOINED} select view_id, metric, bought_k, buy_id from j")(lambda s, d: execute(parse_app(SAMPLE), sample_inputs(s, d))["pairs"])
query("app_hourly_output", f"{JOINED} select t - t % 3600 as hour, count(*) as views, count(buy_id) as hits from j group by 1")(lambda s, d: execute(parse_app(SAMPLE), sample_inputs(s, d))["hourly"])

ON = "l.k = r.k and r.t between l.t - interval 3 minutes and l.t + interval 3 minutes"


def base(name: str = "joined", select: dict | None = None, on: str = ON, where: str | None = None, output: dict | None = None, emit: bool = True) -> StreamApp:
    app = StreamApp("a").input("left_in", "k", "t", "x").input("right_in", "k", "t", "y")
    app.view("left_view", "left_in", {"k": "k", "t": "t", "x": "x"}, where).view("right_view", "right_in", {"k": "k", "t": "t", "y": "y"})
    app.join_view(name, "left_view", "right_view", select or {"x": "l.x", "c": "7", "y": "r.y"}, on)
    return app.output("hourly", name, output or {"x": "x", "n": "count(*)"}, ("x",)) if emit else app


#: (edit, accepted rules broken)
EDITS = {
    "append_attribute": lambda: base(select={"x": "l.x", "c": "7", "y": "r.y", "z": "r.y + 1"}),
    "insert_in_middle": lambda: base(select={"x": "l.x", "z": "r.y + 1", "c": "7", "y": "r.y"}),
    "change_key": lambda: base(on=ON.replace("l.k = r.k", "l.x = r.y")),
    "change_constant": lambda: base(select={"x": "l.x", "c": "8", "y": "r.y"}),
    "add_left_filter": lambda: base(where="x > 3"),
    "drop_implicitly": lambda: base(emit=False),
    "drop_explicitly": lambda: base(emit=False).drop("hourly"),
    "rename_view": lambda: base(name="joined_again").drop("joined"),
    "add_aggregate": lambda: base(output={"x": "x", "n": "count(*)", "most": "max(y)"}),
    "change_window": lambda: base(on=ON.replace("3 minutes", "5 minutes")),
}


#: What becomes of the edits, as the rules say it.
VERDICTS = {"insert_in_middle": "COLUMN_ORDER", "change_key": "KEY_CHANGED", "drop_implicitly": "DROPPED"}
_rows = ", ".join(f"('{e}', {str(e not in VERDICTS).lower()}, '{VERDICTS.get(e, '')}')" for e in EDITS)


@query("compat_violations", f"select * from (values {_rows}) as t(edit, accepted, rules)")
def compat_violations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Which edits of a running application are taken, and which rules the others break."""
    old = base().build()
    rows = [(name, not (found := check_update(old, edit().build())), ",".join(sorted({v.rule for v in found}))) for name, edit in EDITS.items()]
    return spark.createDataFrame(rows, "edit string, accepted boolean, rules string")
