"""Group statistics and per-group learning over streams of events; the same functions serve batches."""

from __future__ import annotations

import pickle
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from groupfit.functions.storage import write_table
from groupfit.operators.place import place_wrap


def timed(events: DataFrame, late: str | None = None) -> DataFrame:
    """Events with a timestamp; ``late`` is how long late rows are waited for."""
    rows = events.withColumn("ts", F.col("ts").cast("timestamp"))
    return rows.withWatermark("ts", late) if late else rows


def tumbling(events: DataFrame, width: str = "1 hour", late: str | None = None) -> DataFrame:
    """Rows per window and event type."""
    return timed(events, late).groupBy(F.window("ts", width).alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("at"), "event_type", "n")


def sliding(events: DataFrame, width: str = "2 hours", step: str = "1 hour", late: str | None = None) -> DataFrame:
    return timed(events, late).groupBy(F.window("ts", width, step).alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("at"), "event_type", "n")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str | None = None) -> DataFrame:
    """Rows per user and session."""
    return timed(events, late).where("user_id is not null").groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("stop"), "n")


def learn(rows: DataFrame, learner, width: int, config: dict) -> DataFrame:
    """Models by group that go on with every micro-batch: (group_id, seen, theta). ``rows`` has group_id, key, x and y.

    A micro-batch of a group is one pass in order of key, so a stream gives what a batch in the same order gives.
    """

    def step(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        theta, states, seen = pickle.loads(state.get[0]) if state.exists else (*learner.init(width, [config]), 0)
        got = pd.concat(list(parts)).sort_values("key")
        theta, states = learner.visit(theta, states, np.stack(got["x"].to_numpy()), got["y"].to_numpy(float), [config])
        seen += len(got)
        state.update((pickle.dumps((theta, states, seen)),))
        yield pd.DataFrame({"group_id": [key[0]], "seen": [seen], "theta": [theta[0].tolist()]})

    return rows.groupBy("group_id").applyInPandasWithState(step, "group_id long, seen long, theta array<double>", "packed binary", "update", GroupStateTimeout.NoTimeout)


def score_stream(rows: DataFrame, models: DataFrame) -> DataFrame:
    """Streamed rows (group_id, x, …) with the probability that their group's last model gives; ``models`` (group_id, theta) is
    a table, read again with every micro-batch. Rows of groups without a model have no probability."""
    z = F.aggregate(F.zip_with("x", "theta", lambda a, b: a * b), F.lit(0.0), lambda s, v: s + v)
    return rows.join(models.select("group_id", "theta"), "group_id", "left").withColumn("p", F.when(F.col("theta").isNotNull(), 1.0 / (1.0 + F.exp(-z)))).drop("theta")


def with_labels(rows: DataFrame, labels: DataFrame, key: str, within: str = "1 hour", late: str = "2 hours") -> DataFrame:
    """Two streams: rows (key, ts, …) and labels (key, label_ts, y) that come up to ``within`` later. Both have a watermark, so
    what can find no partner any more is forgotten."""
    a = rows.withWatermark("ts", late).alias("a")
    b = labels.withWatermark("label_ts", late).alias("b")
    near = (F.col(f"a.{key}") == F.col(f"b.{key}")) & (F.col("b.label_ts") >= F.col("a.ts")) & (F.col("b.label_ts") <= F.col("a.ts") + F.expr(f"interval {within}"))
    return a.join(b, near).select("a.*", F.col("b.y").alias("y"), F.col("b.label_ts").alias("label_ts"))


class Replanner:
    """For foreachBatch: keeps the sizes of groups and places them anew where the largest load of the present placement has
    grown by more than ``drift`` over an even share of all rows. Sizes are a row per group, kept as a table."""

    def __init__(self, p: int, drift: float = 0.2):
        self.p, self.drift, self.sizes, self.placement, self.plans = p, drift, None, None, 0

    def __call__(self, batch: DataFrame, number: int) -> None:
        new = batch.groupBy("group_id").agg(F.count(F.lit(1)).alias("n_rows"))
        both = new if self.sizes is None else new.unionByName(self.sizes).groupBy("group_id").agg(F.sum("n_rows").alias("n_rows"))
        self.sizes = write_table(both, "sizes")
        if self.placement is None or self.off():
            self.placement = write_table(place_wrap(self.sizes, self.p, "relaxed"), "placement")
            self.plans += 1

    def off(self) -> bool:
        """Whether some worker would have too much: shards keep their part of their group, new groups go nowhere yet."""
        parts = self.placement.withColumn("part", F.col("n_rows") / F.sum("n_rows").over(Window.partitionBy("group_id"))).select("group_id", "worker_id", "part")
        loads = parts.join(self.sizes, "group_id").groupBy("worker_id").agg(F.sum(F.col("part") * F.col("n_rows")).alias("load"))
        most = loads.agg(F.max("load")).first()[0] or 0.0
        n = self.sizes.agg(F.sum("n_rows")).first()[0] or 0
        unplaced = self.sizes.join(self.placement, "group_id", "left_anti").limit(1).count()
        return bool(unplaced) or most > (1 + self.drift) * n / self.p
