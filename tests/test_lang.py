from dataclasses import replace

import pytest
from pyspark.sql import functions as F

from pacedjoin.app_workloads import EDITS, SAMPLE, base
from pacedjoin.lang.ast import StreamApp
from pacedjoin.lang.parse import parse_app
from pacedjoin.lang.plan import Deployment, Limits, MixedSideExpression, analyze_on, check_update, drop_aliases, execute, infer_types, propagate_pt, split_join, validate
from pacedjoin.lang.run import Running


def test_four_stages_of_the_sample():
    app = parse_app(SAMPLE)
    left, right, join, post = split_join(app, "joined")
    assert [c for c, _ in left.columns] == ["__time", "__key0", "view_id", "at", "metric"]
    assert [c for c, _ in right.columns] == ["__time", "__key0", "k", "event_id"]  # raw attributes only
    assert dict(post.columns)["bought_k"] == "coalesce(r_k, -1)" and dict(post.columns)["metric"] == "l_metric"
    assert (join.spec.bounds.lower, join.spec.bounds.upper, join.spec.how) == (-180, 180, "left_outer")
    assert validate(app) == [] and validate(app, Limits(widest_window=60))[0].rule == "WINDOW"


def test_aliases_and_conditions():
    view = drop_aliases(parse_app(SAMPLE).view("joined"))
    assert "looked.user_id = paid.user_id" in view.on and dict(view.columns)["at"] == "looked.t"
    keys, lt, rt, b = analyze_on("l.a = r.b AND r.c = l.d AND r.t BETWEEN l.u - INTERVAL 3 HOURS AND l.u + INTERVAL '30' MINUTES", "l", "r")
    assert keys == [("a", "b"), ("d", "c")] and (lt, rt, b.lower, b.upper) == ("u", "t", -10800, 1800)
    for bad in ("l.a = r.b", "l.a = r.b OR r.t BETWEEN l.t AND l.t", "r.t BETWEEN l.t AND l.t", "l.a <> r.b AND r.t BETWEEN l.t AND l.t"):
        with pytest.raises(ValueError):
            analyze_on(bad, "l", "r")


def test_mixed_sides_are_refused():
    with pytest.raises(MixedSideExpression):
        split_join(base(select={"x": "l.x + r.y"}).build(), "joined")


def test_types_from_use():
    found = infer_types({"a": "abs(m)", "b": "CAST(n AS BIGINT)", "c": "ts + INTERVAL 1 HOUR", "d": "upper(s)"}, ("m", "n", "ts", "s"))
    assert found == {"m": "double", "n": "bigint", "ts": "timestamp", "s": "string"}


@pytest.mark.parametrize(("edit", "rules"), [("append_attribute", []), ("insert_in_middle", ["COLUMN_ORDER"]), ("change_key", ["KEY_CHANGED"]), ("change_constant", []), ("add_left_filter", []), ("drop_implicitly", ["DROPPED"]), ("drop_explicitly", []), ("rename_view", []), ("add_aggregate", [])])
def test_updates(edit, rules):
    found = check_update(base().build(), EDITS[edit]().build())
    assert [v.rule for v in found] == rules and all(v.alternatives for v in found)


def test_deployment_restarts_only_what_changed():
    d = Deployment()
    assert len(d.apply(base().build())["create"]) == 5
    done = d.apply(EDITS["change_constant"]().build())
    assert done["restart"] == ["joined.left_mapper"] and not done["create"] and not done["delete"]
    with pytest.raises(ValueError, match="COLUMN_ORDER"):
        d.apply(EDITS["insert_in_middle"]().build())
    assert propagate_pt(base().build(), {"left_in": 9, "right_in": 7}, 1)["joined"] == 5


def test_text_errors():
    for bad in ("STREAM s (a)", "APP a; NONSENSE", "APP a; VIEW v AS SELECT x FROM nowhere", ""):
        with pytest.raises(ValueError):
            parse_app(bad)


def test_time_and_kind_changes_are_refused():
    later = base(on="l.k = r.k and r.t between l.x - interval 3 minutes and l.x + interval 3 minutes").build()
    assert "TIME_CHANGED" in [v.rule for v in check_update(base().build(), later)]
    inner = base().build().with_view(replace(base().build().view("joined"), how="inner"))
    assert [v.rule for v in check_update(base().build(), inner)] == ["KIND_CHANGED"]


def test_stages_over_topics_survive_an_update(spark, tmp_path):
    """Slices of text inputs through mappers, topics, the live join and the mapper after it; a constant changes on the way."""
    import random

    rng = random.Random(2)
    left = [(str(i), str(rng.randrange(3)), str(10 * i)) for i in range(120)]
    right = [(str(rng.randrange(3)), str(10 * i + rng.randrange(-60, 60)), str(i)) for i in range(120)]
    l, r = spark.createDataFrame(left, "x string, k string, t string"), spark.createDataFrame(right, "k string, t string, y string")
    on = "l.k = r.k and r.t between l.t - interval 2 minutes and l.t + interval 1 minutes"

    def app(constant: int, storage: str = "table"):
        a = StreamApp("a").input("left_in", "x", "k", "t").input("right_in", "k", "t", "y")
        a.view("left_view", "left_in", {"k": "k", "t": "cast(t as bigint)", "x": "cast(x as bigint)"}).view("right_view", "right_in", {"k": "k", "t": "cast(t as bigint)", "y": "y"})
        a.join_view("joined", "left_view", "right_view", {"x": "l.x", "c": str(constant), "y": "coalesce(r.y, 'none')"}, on)
        return a.output("all_rows", "joined", {"x": "x", "c": "c", "y": "y"}, storage=storage).build()

    whole = execute(app(1), {"left_in": l, "right_in": r})["all_rows"].collect()
    half = F.col("t").cast("long") < 600
    running = Running(spark, app(1), f"file://{tmp_path}/app", batch_rows=10)
    running.push({"left_in": l.where(half), "right_in": r.where(half)})
    running.work()
    assert running.update(app(2))["restart"] == ["joined.left_mapper"]
    with pytest.raises(ValueError, match="KEY_CHANGED"):
        running.update(StreamApp("a").input("left_in", "x", "k", "t").input("right_in", "k", "t", "y").view("left_view", "left_in", {"k": "k", "t": "t", "x": "x"}).view("right_view", "right_in", {"k": "k", "t": "t", "y": "y"}).join_view("joined", "left_view", "right_view", {"x": "l.x", "c": "3", "y": "r.y"}, on.replace("l.k = r.k", "l.x = r.y")).output("all_rows", "joined", {"x": "x"}).build())
    running.push({"left_in": l.where(~half), "right_in": r.where(~half)})
    running.close()
    running.work()
    running.store()
    running.end()
    got = spark.read.parquet(f"file://{tmp_path}/app/table/all_rows").collect()
    assert {(x["x"], x["y"]) for x in got} <= {(x["x"], x["y"]) for x in whole} | {(x["x"], "none") for x in whole}
    assert {x["x"] for x in got} == set(range(120)) and len(got) >= 0.9 * len(whole)
    assert all(x["c"] == (1 if 10 * x["x"] < 600 else 2) for x in got)
