"""Ground truth: one model after the other in one task, by plain code that shares none with the executor or its solvers."""

from __future__ import annotations

from collections.abc import Iterator
from itertools import chain

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from groupfit.operators.blocks import flat, hold, ordered
from groupfit.operators.schedule import hops


def glm(x: np.ndarray, y: np.ndarray, config: dict, epochs: int, solver: str, history: int) -> np.ndarray:
    """Logistic regression by gradient descent, or with an explicit inverse Hessian built from the last steps."""
    n, d = x.shape
    theta, seen = np.zeros(d), []
    l1 = np.r_[np.full(d - 1, config.get("l1", 0.0)), 0.0]
    l2 = np.r_[np.full(d - 1, config.get("l2", 0.0)), 0.0]
    for _ in range(config.get("epochs", epochs)):
        g = ((1.0 / (1.0 + np.exp(-(x @ theta))) - y)[:, None] * x).sum(axis=0) / max(n, 1) + l2 * theta
        slope = np.empty(d)
        for k in range(d):
            sides = [g[k] + l1[k] * t for t in ((1.0, -1.0) if theta[k] == 0 else (np.sign(theta[k]),))]
            slope[k] = sides[0] if len(sides) == 1 or sides[0] < 0 else sides[1] if sides[1] > 0 else 0.0
        seen.append((theta, g))
        inverse = np.eye(d)
        if solver == "lbfgs":
            pairs = [(b[0] - a[0], b[1] - a[1]) for a, b in zip(seen, seen[1:], strict=False)]
            pairs = [(s, r) for s, r in pairs if s @ r > 1e-10][-history:]
            if pairs:
                inverse *= (pairs[-1][0] @ pairs[-1][1]) / (pairs[-1][1] @ pairs[-1][1])
            for s, r in pairs:
                rho = 1.0 / (s @ r)
                v = np.eye(d) - rho * np.outer(r, s)
                inverse = v.T @ inverse @ v + rho * np.outer(s, s)
        q = inverse @ slope
        after = theta.copy()
        for k in range(d):
            if l1[k] and q[k] * slope[k] <= 0:
                continue
            after[k] = theta[k] - config["rate"] * q[k]
            side = np.sign(theta[k]) if theta[k] else -np.sign(slope[k])
            if l1[k] and after[k] * side <= 0:
                after[k] = 0.0
        theta = after
    return theta


def batches(learner, x: np.ndarray, y: np.ndarray, config: dict, epochs: int, order: list[np.ndarray] | None = None, batch: int | None = None) -> np.ndarray:
    """Mini-batch training of one configuration; ``order`` are the index runs that a pass goes through, each with batches of its own."""
    theta = learner.init(x.shape[1], [config])[0][0].copy()
    m, v, t = np.zeros_like(theta), np.zeros_like(theta), 0
    size, found = batch or learner.batch, {}
    for _ in range(config.get("epochs", epochs)):
        for run in order or [np.arange(len(y))]:
            for at in range(0, len(run), size):
                rows = run[at : at + size]
                if len(rows) not in found:
                    found[len(rows)] = learner.at(theta[None], (len(rows), x.shape[1]))
                g = found[len(rows)](x[rows], y[rows])[0] + config.get("l2", 0.0) * theta
                if learner.solver == "sgd":
                    theta -= config["rate"] * g
                    continue
                t += 1
                m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g**2
                # Rounded as learn.Sequential does: over some 100,000 steps another rounding grows to the third decimal.
                first, second = 1 - 0.9**t, (1 - 0.999**t) ** 0.5
                theta -= m / (np.sqrt(v) + 1e-8 * second) * (config["rate"] * (second / first))
    return theta


def fit_shards(rows: DataFrame, cuts: dict[int, list[float]], learner, configs: list[dict], epochs: int) -> DataFrame:
    """group_id, config_id, serial: parameters after mini-batch passes over the shards of each group of ``cuts``, which tells where
    in [0, 1) its shards begin, in the order in which models hop. ``rows`` are from blocks.prepared, with their keys.

    A model is a task of its own that reads its group's rows in order; many features go to a file (see blocks.hold).
    """
    units = [(g, k) for g in sorted(cuts) for k in range(len(configs))]
    if not units:
        return rows.sparkSession.createDataFrame([], "group_id long, config_id int, serial array<double>")

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        met: set[int] = set()

        def pieces() -> Iterator[tuple[np.ndarray, ...]]:
            for part in parts:
                if n := part.num_rows:
                    met.update(part.column(0).unique().to_pylist())
                    yield tuple(flat(part.column(k), n) for k in (1, 2, 3))

        first = next(held := pieces(), None)
        if first is None:
            return
        x, y, u = hold(chain([first], held))
        (unit,) = met
        (group, k), x = units[unit], np.asarray(x)
        los = cuts[group]
        shard = np.searchsorted(los, u, side="right") - 1
        order = [j for step in hops(len(los), len(configs)) for j, chosen in step.items() if k in chosen]
        theta = batches(learner, x, y, configs[k], epochs, [np.flatnonzero(shard == j) for j in order])
        made = [[group], [configs[k]["config_id"]], [theta.tolist()]]
        yield pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(made, (pa.int64(), pa.int32(), pa.list_(pa.float64())), strict=True)], ["group_id", "config_id", "serial"])

    first = F.create_map(*(F.lit(v).cast("long") for k, g in enumerate(sorted(cuts)) for v in (g, k * len(configs))))
    taken = rows.where(F.col("group_id").isin(sorted(cuts)) & ~F.col("is_valid")).withColumn("_first", F.element_at(first, F.col("group_id")).cast("int"))
    taken = taken.select(F.explode(F.sequence("_first", F.col("_first") + len(configs) - 1)).alias("_unit"), "x", "y", (F.col("_drawn") / F.lit(4294967296.0)).alias("_u"), "row_key")
    dealt = taken.repartitionById(len(units), F.col("_unit")).sortWithinPartitions("_u", "row_key").drop("row_key")
    return dealt.mapInArrow(run, "group_id long, config_id int, serial array<double>")


def trees(x: np.ndarray, y: np.ndarray, config: dict, rounds: int, weight: float = 1.0, least: int = 5) -> tuple[list, np.ndarray]:
    """Boosting from the rows themselves, the best leaf first: (leaf values of all trees, margins of the rows)."""
    margin, out = np.zeros(len(y)), []
    for _ in range(config.get("epochs", rounds)):
        p = 1.0 / (1.0 + np.exp(-margin))
        g, h = p - y, p * (1 - p)

        def best(rows: np.ndarray, g=g, h=h) -> tuple | None:
            score = lambda k: g[k].sum() ** 2 / (h[k].sum() + weight)
            found = None
            for f in range(x.shape[1]):
                for b in np.unique(x[rows, f])[:-1]:
                    left = rows[x[rows, f] <= b]
                    right = rows[x[rows, f] > b]
                    if min(len(left), len(right)) >= least:
                        gain = 0.5 * (score(left) + score(right) - score(rows))
                        if gain > 1e-12 and (found is None or gain > found[0] + 1e-12):
                            found = gain, left, right
            return found

        leaves = [(np.arange(len(y)), best(np.arange(len(y))))]
        while len(leaves) < config["leaves"] and any(found for _, found in leaves):
            k = max((k for k, leaf in enumerate(leaves) if leaf[1]), key=lambda k: leaves[k][1][0])
            _, left, right = leaves[k][1]
            leaves[k : k + 1] = [(left, best(left)), (right, best(right))]
        for rows, _ in leaves:
            value = -config["rate"] * g[rows].sum() / (h[rows].sum() + weight)
            margin[rows] += value
            out.append(value)
    return out, margin


def fit_serial(df: DataFrame, learner, configs: list[dict], epochs: int) -> DataFrame:
    """As execute.fit_grouped, of logistic and mini-batch learners; all rows go to one task, which is what this baseline is."""
    from groupfit.operators.execute import RESULT

    if learner.pattern == "sampling" or (learner.pattern == "algebraic" and (learner.family != "logistic" or learner.solver == "newton")):
        raise ValueError("no serial training of this learner")

    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        whole = pd.concat(list(parts))
        for group, rows in whole.groupby("group_id"):
            rows = rows.sort_values(["u", "row_key"])
            x, y, valid = np.stack(rows["x"]), rows["y"].to_numpy(), rows["is_valid"].to_numpy(bool)
            y = np.stack(y) if y.dtype == object else y.astype(float)
            made = []
            for config in configs:
                if learner.pattern == "algebraic":
                    theta = glm(x[~valid], y[~valid], config, epochs, learner.solver, learner.history)
                    z = x @ theta
                else:
                    theta = batches(learner, x[~valid], y[~valid], config, epochs)
                    z = learner.scores(theta[None], x)[:, 0]
                loss, right = np.log1p(np.exp(-np.abs(z))) + np.maximum(z, 0) - y * z, (z > 0) == (y > 0.5)
                n = int((~valid).sum())
                made.append((int(group), config["config_id"], n, float(loss[~valid].mean()) if n else None, int(y[valid].size), int(right[valid].sum()), [float(v) for v in theta]))
            yield pd.DataFrame(made, columns=["group_id", "config_id", "n_train", "loss", "n_valid", "n_right", "theta"])

    return ordered(df.select("row_key", "group_id", "x", "y", "is_valid")).repartition(1).mapInPandas(run, RESULT)
