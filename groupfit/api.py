"""Learning over groups as one request, from data frames or from SQL."""

from __future__ import annotations

import json
from dataclasses import dataclass, field, replace
from itertools import product

import numpy as np
from pyspark.sql import DataFrame, Row, SparkSession
from pyspark.sql import functions as F

from groupfit.functions.keys import h32
from groupfit.operators import execute as E
from groupfit.operators.grouping import assign_groups, group_stats
from groupfit.operators.learn import Glm, Logistic
from groupfit.plans import cost as C


def grid(**axes) -> list[dict]:
    """Every combination of the axes' values, with config_id from 1."""
    return [{"config_id": k, **dict(zip(axes, v, strict=True))} for k, v in enumerate(product(*axes.values()), 1)]


@dataclass(frozen=True)
class Cluster:
    """``workers`` of None is the session's parallelism; ``memory`` is a worker's bytes, for the memory guard."""

    workers: int | None = None
    memory: int = 4 << 30


@dataclass(frozen=True)
class Request:
    """What to learn; every method gives a new request. Nothing runs before ``fit``."""

    rows: DataFrame
    keys: tuple[str, ...] = ()
    inputs: tuple[str, ...] = ()
    label: str = ""
    learner: object = field(default_factory=Logistic)
    configs: tuple[dict, ...] = ({"config_id": 1, "rate": 0.5},)
    cluster_: Cluster = Cluster()
    epochs: int = 10
    stop_: E.Stop = E.Stop()
    percent: int = 10

    def by(self, *columns: str) -> Request:
        return replace(self, keys=columns)

    def features(self, *columns: str) -> Request:
        """Numeric columns, to which the constant one is added; or one array column, which is taken as it is."""
        return replace(self, inputs=columns)

    def target(self, column: str) -> Request:
        return replace(self, label=column)

    def using(self, learner: object) -> Request:
        return replace(self, learner=learner)

    def search(self, configs: list[dict] | None = None, **axes) -> Request:
        return replace(self, configs=tuple(configs or grid(**axes)))

    def cluster(self, workers: int | None = None, memory: int = 4 << 30) -> Request:
        return replace(self, cluster_=Cluster(workers, memory))

    def stop(self, epochs: int = 10, tol: float = 0.0, patience: int = 1) -> Request:
        return replace(self, epochs=epochs, stop_=E.Stop(tol, patience))

    def hold_out(self, percent: int) -> Request:
        return replace(self, percent=percent)

    def frame(self) -> DataFrame:
        """(row_key, group_id, x, y, is_valid, keys): a row's key is a hash of all its columns, by which hold-out and order go, so
        rows that are the same in all of them stay together. Rows with a null key, input or label are left out."""
        whole = self.rows.where(F.expr(" and ".join(f"`{c}` is not null" for c in (*self.keys, *self.inputs, self.label))))
        key = F.md5(F.to_json(F.struct(*(F.col(f"`{c}`") for c in sorted(self.rows.columns)))))
        grouped = assign_groups(whole, *self.keys) if self.keys else whole.withColumn("group_id", F.lit(1).cast("long"))
        one = len(self.inputs) == 1 and dict(self.rows.dtypes)[self.inputs[0]].startswith("array")
        x = F.col(f"`{self.inputs[0]}`").cast("array<double>") if one else F.array(*(F.col(f"`{c}`").cast("double") for c in self.inputs), F.lit(1.0))
        rows = grouped.select(key.alias("row_key"), "group_id", x.alias("x"), F.col(f"`{self.label}`").cast("double").alias("y"), *(F.col(f"`{c}`").alias(f"key_{c}") for c in self.keys))
        return rows.withColumn("is_valid", h32(F.concat(F.lit("valid:"), "row_key")) % 100 < self.percent)

    def choose(self, stats: DataFrame) -> str:
        """The mode with the least total cost by the closed forms, of those whose workers can hold their groups."""
        p = self.cluster_.workers or stats.sparkSession.sparkContext.defaultParallelism
        parameters = C.with_parameters(stats, len(self.configs), self.epochs, p, 21, getattr(self.learner, "batch", 32), 5000)
        return C.choose(parameters, self.learner.pattern)

    def explain(self, mode: str = "hybrid") -> str:
        """The request, the placement and what a pass will do, as text; also printed."""
        df = self.frame()
        stats = group_stats(df)
        run = E.Run(df.select("row_key", "group_id", "x", "y", "is_valid"), E.Work(self.learner, list(self.configs), self.epochs, self.stop_), self.choose(stats) if mode == "auto" else mode, self.cluster_.workers or df.sparkSession.sparkContext.defaultParallelism, None, "even" if self.learner.pattern == "sampling" else "wrap", "config", False, True)
        placed = run.placed.groupBy().agg(F.countDistinct("group_id").alias("groups"), F.count(F.lit(1)).alias("shards"), F.count_if("cut").alias("cut"), F.max("n_rows").alias("most")).first()
        told = [
            f"request: {len(self.configs)} configurations of {type(self.learner).__name__} ({self.learner.pattern}) by {', '.join(self.keys) or 'nothing'}, {self.epochs} epochs",
            f"placement ({run.mode}): {placed.groups} groups in {placed.shards} shards, {placed.cut} of them of cut groups, at most {placed.most} rows each, on {run.p} workers",
            f"passes: whole groups in turns, cut groups {'hop in ' + str(run.rounds) + ' rounds an epoch' if self.learner.pattern == 'sequential' else 'by one exchange a pass'}",
        ]
        out = "\n".join(told)
        print(out)
        return out

    def fit(self, mode: str = "hybrid", **kw) -> E.Fitted:
        """See execute.fit; ``auto`` takes the cheapest by the closed forms."""
        df = self.frame()
        if mode == "auto":
            mode = self.choose(group_stats(df))
        return E.fit(df, self.learner, list(self.configs), self.epochs, mode, self.cluster_.workers, stop=self.stop_, **kw)


def learn_over(rows: DataFrame) -> Request:
    return Request(rows)


# SQL: table functions that take tables.


class PlaceWrap:
    """place_wrap_tf(TABLE(groups) WITH SINGLE PARTITION, workers): shards of groups laid end to end, by their sizes alone."""

    def __init__(self):
        self.groups: list[tuple[int, int]] = []
        self.p = 1

    def eval(self, row: Row, p: int):
        self.groups.append((row["group_id"], row["n_rows"]))
        self.p = p

    def terminate(self):
        n, at = sum(k for _, k in self.groups), 0
        for group, size in sorted(self.groups):
            shard = 0
            for w in range(at * self.p // n if n else 0, self.p):
                lo, hi = max(at, w * n // self.p), min(at + size, (w + 1) * n // self.p)
                if lo >= at + size:
                    break
                if hi > lo:
                    yield group, shard, w, lo - at, hi - at, hi - lo
                    shard += 1
            at += size


class GridTable:
    """grid_tf('{"rate": [1, 0.5], "l1": [0.1]}'): configurations as (config_id, parameters)."""

    def eval(self, axes: str):
        for config in grid(**json.loads(axes)):
            yield config.pop("config_id"), {k: float(v) for k, v in config.items()}


class LearnGroups:
    """learn_groups(TABLE(rows) PARTITION BY group_id ORDER BY ..., grid, epochs): models of logistic regression per group.

    ``rows`` has group_id, x, y and is_valid. A group's rows come as they are streamed and are kept as numbers in one task.
    """

    def __init__(self):
        self.x, self.y, self.valid, self.group, self.configs, self.epochs = [], [], [], None, [], 0

    def eval(self, row: Row, axes: str, epochs: int):
        if self.group is None:
            self.group, self.configs, self.epochs = row["group_id"], grid(**json.loads(axes)), epochs
        self.x.append(np.asarray(row["x"], float))
        self.y.append(float(row["y"]))
        self.valid.append(bool(row["is_valid"]))

    def terminate(self):
        if self.group is None:
            return
        x, y, valid = np.stack(self.x), np.array(self.y), np.array(self.valid)
        learner: Glm = Logistic()
        theta, states = learner.init(x.shape[1], self.configs)
        for _ in range(self.epochs):
            grads, _ = learner.partial(theta, x[~valid], y[~valid])
            for c, config in enumerate(self.configs):
                theta[c], states[c] = learner.step(theta[c], states[c], grads[c], int((~valid).sum()), config)
        right = learner.evaluate(theta, x[valid], y[valid])[1]
        for c, config in enumerate(self.configs):
            yield self.group, config["config_id"], int(valid.sum()), int(right[c]), [float(v) for v in theta[c]]


def register_sql(spark: SparkSession) -> None:
    """Make place_wrap_tf, grid_tf and learn_groups known to the session's SQL."""
    for name, kind, shape in (
        ("place_wrap_tf", PlaceWrap, "group_id: bigint, shard_id: int, worker_id: int, lo: bigint, hi: bigint, n_rows: bigint"),
        ("grid_tf", GridTable, "config_id: int, parameters: map<string,double>"),
        ("learn_groups", LearnGroups, "group_id: bigint, config_id: int, n_valid: bigint, n_right: bigint, theta: array<double>"),
    ):
        spark.udtf.register(name, F.udtf(kind, returnType=shape))
