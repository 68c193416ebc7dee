"""A paced join over a finished log as one relational plan.

A pair of the exact interval join is found by the step-wise operator if both tuples are admitted in one step, or the right one came
earlier and was not yet trimmed, or it came later and the left one was still open. So the paced join is the exact join with
one more condition in its ON clause: each side first gets its admitting step and the marks before it from the ledger, which is
broadcast (a row per step), and the left side the step that closes it. One shuffle a side on the key; a single match is
an aggregate after it. Rows with null keys or times match nothing; left outer keeps such left rows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..operators.joins import sided, window_condition
from ..spec import JoinSpec


def admitted(df: DataFrame, steps: DataFrame, side: str) -> DataFrame:
    """Adds the step that admits each row and the marks that stood before it."""
    before = Window.orderBy("step")
    known = steps.select("step", F.col(f"{side}_batch").alias("batch_id"), F.lag("left_pt").over(before).alias("left_before"), F.lag("right_pt").over(before).alias("right_before"))
    return df.join(F.broadcast(known.where("batch_id is not null")), "batch_id")


def survives(spec: JoinSpec, extra: int = 0) -> Column:
    lt, rt = F.col(f"l_{spec.left_ts}"), F.col(f"r_{spec.right_ts}")
    kept = F.coalesce(rt >= F.col("l_left_before") + spec.bounds.lower - extra, F.lit(True))
    open_ = F.coalesce(F.col("r_right_before") < lt + spec.bounds.upper, F.lit(True))
    return F.when(F.col("r_step") < F.col("l_step"), kept).when(F.col("r_step") > F.col("l_step"), open_).otherwise(True)


def paced_join(left: DataFrame, right: DataFrame, steps: DataFrame, spec: JoinSpec, extra: int = 0) -> DataFrame:
    """l_* and r_* columns with emit_step; semi and anti joins have l_* only. ``left`` and ``right`` have id, ts, seq and batch_id."""
    if spec.key_cap_left or spec.key_cap_right:
        raise ValueError("a replay has no key caps; fold_join does")
    kinds = {"inner": "inner", "left_outer": "left", "left_semi": "left_semi", "left_anti": "left_anti"}
    if spec.how not in kinds:
        raise ValueError(f"a paced join can't be {spec.how}: the left stream drives it")
    l, r = sided(closing(admitted(left, steps, "left"), steps, spec), "l"), sided(admitted(right, steps, "right"), "r")
    on = window_condition(l, r, spec) & survives(spec, extra)
    met = l.join(r, on, kinds[spec.how])
    keep = [c for c in l.columns if c != "l___close"]
    # A window ends at the first step from admission on whose right mark has passed it; marks never fall, so that is the later of admission and the first step ever that passes.
    # Where none passes before the logs end, it is the step of admission.
    end = F.greatest("l_step", "l___close").alias("emit_step")
    if spec.how in ("left_semi", "left_anti"):
        return met.select(*keep, end)
    if spec.emit == "all":
        return met.select(*keep, *r.columns, end)
    at = F.greatest("l_step", "r_step")
    right_side, first = F.when(F.col("r_step").isNotNull(), F.struct(*r.columns, at.alias("at"))), F.struct(at.alias("at"), "r_seq")
    one = met.groupBy("l_step", "l_seq").agg(F.first(F.struct(*l.columns)).alias("l"), F.min_by(right_side, first).alias("r"))
    return one.select(*(F.col(f"l.{c}").alias(c) for c in keep), *(F.col(f"r.{c}").alias(c) for c in r.columns), F.coalesce("r.at", F.greatest("l.l_step", "l.l___close")).alias("emit_step"))


def closing(left: DataFrame, steps: DataFrame, spec: JoinSpec) -> DataFrame:
    """Adds ``__close``, the first step whose right mark is at least the row's window end (null if none is), looked up by hour of that end in
    the broadcast marks (a row per distinct mark, and one more for each hour between two)."""
    marks = steps.where("right_pt is not null").groupBy("right_pt").agg(F.min("step").alias("__close"))
    spans = marks.withColumn("__above", F.lag("right_pt").over(Window.orderBy("right_pt")))
    spans = spans.withColumn("__slot", F.explode(F.sequence(F.floor(F.coalesce("__above", "right_pt") / 3600), F.floor(F.col("right_pt") / 3600))))
    least = marks.agg(F.min("right_pt").alias("__least"))
    end = F.col(spec.left_ts) + spec.bounds.upper
    at = left.crossJoin(F.broadcast(least)).withColumn("__end", end).withColumn("__hour", F.floor(F.greatest(end, F.col("__least")) / 3600))
    on = (F.col("__hour") == F.col("__slot")) & (F.col("__end") <= F.col("right_pt")) & (F.col("__above").isNull() | (F.col("__end") > F.col("__above")))
    return at.join(F.broadcast(spans), on, "left").drop("__end", "__hour", "__slot", "__above", "right_pt", "__least")


def loss_breakdown(steps: DataFrame, left: DataFrame, right: DataFrame, spec: JoinSpec) -> DataFrame:
    """(outcome, pairs): exact pairs that pacing kept, lost to trimming, or lost to early closing."""
    l, r = sided(admitted(left, steps, "left"), "l"), sided(admitted(right, steps, "right"), "r")
    pairs = l.join(r, window_condition(l, r, spec))
    outcome = F.when(survives(spec), "ok").when(F.col("r_step") < F.col("l_step"), "trimmed").otherwise("closed_early")
    return pairs.groupBy(outcome.alias("outcome")).agg(F.count("*").alias("pairs"))
