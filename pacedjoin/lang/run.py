"""An application at work: mappers write topics, a live paced join runs over them, a mapper after it reads its results.

Stages meet in topics only, so each can be stopped, changed and started alone. Inputs come in slices. The left and right mapper number a
slice's rows in time order and append them to the join's topics, the payload beside the bus, in wire order, new attributes at the
end. The join carries ids; what is to be shown is read back by id. An accepted update takes effect with the next slice, and
the join goes on from its checkpoint, also where its window changed."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..sources.bus import append_topic, close_topic
from ..spec import seconds
from ..streaming.stateful import OUT, started
from .ast import App, View
from .plan import Deployment, emitted, mapped, split_join, typed

SIDES = ("left", "right")


class Running:
    """``root``: a folder that driver and executors share."""

    def __init__(self, spark: SparkSession, app: App, root: str, batch_rows: int = 100, steps: int = 16):
        self.spark, self.root, self.batch_rows, self.steps = spark, root, batch_rows, steps
        self.deployment, self.queries, self.rows, self.closed = Deployment(), {}, {}, False
        self.update(app)

    @property
    def app(self) -> App:
        return self.deployment.running

    def joins(self) -> list[View]:
        return [v for v in self.app.views if v.is_join]

    def update(self, app: App) -> dict[str, list[str]]:
        """What was created, restarted and deleted; an update that would break running data is refused and changes nothing."""
        done = self.deployment.apply(app)
        for name in done["delete"] + done["restart"]:
            self.stop(name.removesuffix(".join") if name.endswith(".join") else "")
        return done

    def stop(self, view: str) -> None:
        if view in self.queries:
            self.queries.pop(view).stop()

    def push(self, inputs: dict[str, DataFrame]) -> None:
        """A slice of each input; those not given have nothing new."""
        known = {name: typed(df, self.app, name) for name, df in inputs.items()}
        for view in self.app.views:
            if not view.is_join:
                if view.source in known:
                    known[view.name] = mapped(known[view.source], view)
                continue
            for side, stage in zip(SIDES, split_join(self.app, view.name)[:2], strict=True):
                if stage.reads[0] in known:
                    self.append(view.name, side, known[stage.reads[0]].selectExpr(*(f"{e} as `{c}`" for c, e in stage.columns)), stage.key)

    def append(self, view: str, side: str, df: DataFrame, key: tuple[str, ...]) -> None:
        at = f"{self.root}/{view}/{side}"
        n = self.rows.get((view, side), 0)
        wire = f"{at}-wire/slice={n}"
        # A slice's rows are numbered by one task.
        df.withColumn("__id", (F.row_number().over(Window.orderBy(seconds(df, "__time"))) + n - 1).cast("long")).write.parquet(wire)
        rows = self.spark.read.parquet(wire)
        count = rows.count()
        if count:
            bus = rows.select(*key, F.col("__id").alias("id"), F.col("__id").alias("seq"), seconds(rows, "__time").alias("ts"))
            first = 0 if n == 0 else self.rows[view, side, "batch"]
            append_topic(bus.withColumn("batch_id", (F.lit(first) + F.floor((F.col("id") - n) / self.batch_rows)).cast("long")), at, key)
            self.rows[view, side], self.rows[view, side, "batch"] = n + count, first + -(-count // self.batch_rows)

    def close(self) -> None:
        """The inputs end."""
        for view in self.joins():
            for side in SIDES:
                close_topic(self.spark, f"{self.root}/{view.name}/{side}")

    def work(self) -> None:
        """All joins work off what has come; their queries go on running."""
        for view in self.joins():
            if view.name not in self.queries:
                self.queries[view.name] = started(self.spark, f"{self.root}/{view.name}", split_join(self.app, view.name)[2].spec, steps=self.steps)
            self.queries[view.name].processAllAvailable()

    def shown(self, view: View) -> DataFrame:
        """The mapper after the join: results so far, with the attributes that the join did not carry."""
        *_, join, post = split_join(self.app, view.name)
        at = f"{self.root}/{view.name}"
        pairs = self.spark.read.schema(OUT).parquet(f"{at}/out").toDF("__l", "__r")
        for side in SIDES:
            wire = self.spark.read.option("mergeSchema", True).parquet(f"{at}/{side}-wire").drop("slice")
            row = f"__{side[0]}"
            for shown, c in join.columns:  # attributes that no slice has had yet
                if shown.startswith(f"{side[0]}_") and c not in wire.columns:
                    wire = wire.withColumn(c, F.lit(None).cast("string"))
            pairs = pairs.join(wire.select(*(F.col(c).alias(row if c == "__id" else f"{side[0]}_{c}") for c in wire.columns)), row, "left")
        out = pairs.selectExpr(*(f"{e} as `{c}`" for c, e in post.columns))
        return out.where(view.where) if view.where else out

    def outputs(self) -> dict[str, DataFrame]:
        """Outputs of the joins' results so far, and of views on them."""
        known: dict[str, DataFrame] = {}
        for view in self.app.views:
            if view.is_join:
                known[view.name] = self.shown(view)
            elif view.source in known:
                known[view.name] = mapped(known[view.source], view)
        return {o.name: emitted(o, known[o.source]) for o in self.app.outputs if o.source in known}

    def store(self) -> None:
        """Outputs where they say: ``memory`` is a view of the session, any other name a Parquet table under the root."""
        for o in self.app.outputs:
            df = self.outputs().get(o.name)
            if df is not None and o.storage == "memory":
                df.createOrReplaceTempView(o.name)
            elif df is not None:
                df.write.mode("overwrite").parquet(f"{self.root}/{o.storage}/{o.name}")

    def end(self) -> None:
        for view in list(self.queries):
            self.stop(view)
