"""Closed-form costs of each system, term by term, as arithmetic over group statistics."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

SYSTEMS = ("gtp", "mtp", "dp", "hybrid")
PATTERNS = ("algebraic", "sequential", "sampling")
TERMS = ("compute", "io", "network", "idle", "sync_count")


@dataclass(frozen=True)
class Constants:
    """Unit costs and the weights of the total."""

    grad: float = 1.0
    update: float = 1.0
    mem: float = 1.0
    disk: float = 1.0
    network: float = 1.0
    sync: float = 1.0
    alpha: float = 1.0
    beta: float = 1.0
    gamma: float = 1.0
    delta: float = 1.0


def terms(system: str, pattern: str, c: Constants, corrected: bool = False) -> dict[str, Column]:
    """Each term over columns n, n_max, g, s, h, p, m, b, l.

    ``corrected`` departs from the printed forms where the text contradicts them: a group's updates are its own rows by b,
    reloads read each group s - p times, and data parallel input is charged by the memory constant.
    """
    n, big, g, s, h, p, m, b, l = (F.col(x).cast("double") for x in ("n", "n_max", "g", "s", "h", "p", "m", "b", "l"))  # noqa: E741
    steps = n / b if pattern == "sequential" else F.lit(1.0)
    updates = (n / b if corrected else g * n / b) if pattern == "sequential" else g
    compute = s * h * (c.grad * n + c.update * updates)
    over = F.greatest(F.lit(0.0), s - p)
    io = {
        "gtp": c.mem * s * h * n,
        "mtp": c.mem * s * h * n + c.disk * (over * n if corrected else over * s * n),
        "dp": s * h * n * (c.mem if corrected else 1.0),
        "hybrid": s * h * n * (c.mem if corrected else 1.0),
    }[system]
    network = c.network * {
        "gtp": n,
        "mtp": n * p,
        "dp": n + {"algebraic": s * h * g * m, "sequential": s * h * m * n / b, "sampling": s * h * g * l}[pattern],
        "hybrid": n + s * h * m * p,
    }[system]
    one = c.grad * big + c.update * steps
    syncs = {"gtp": F.lit(0.0), "mtp": F.lit(0.0), "dp": s * h * n / b if pattern == "sequential" else s * h * g, "hybrid": h}[system]
    idle = {
        "gtp": c.network * big + c.mem * s * h * big + s * h * one,
        "mtp": c.disk * big + c.mem * h * big + h * one,
        "dp": c.sync * syncs,
        "hybrid": c.sync * syncs,
    }[system]
    return {"compute": compute, "io": io, "network": network, "idle": idle, "sync_count": syncs}


def total(t: dict[str, Column], c: Constants) -> Column:
    return (c.alpha * t["compute"] + c.beta * t["io"] + c.gamma * t["network"]) / F.col("p") + c.delta * t["idle"]


def with_parameters(stats: DataFrame, s: int, h: int, p: int, m: int, b: int, l: int) -> DataFrame:  # noqa: E741
    """One row: the statistics that the costs need, and the parameters."""
    x = stats.agg(F.sum("n_rows").alias("n"), F.max("n_rows").alias("n_max"), F.count(F.lit(1)).alias("g"))
    return x.withColumns({k: F.lit(v) for k, v in (("s", s), ("h", h), ("p", p), ("m", m), ("b", b), ("l", l))})


def costs(parameters: DataFrame, constants: Constants = Constants(), corrected: bool = False, keep: tuple[str, ...] = ()) -> DataFrame:
    """(keep..., system, pattern, term, value), term 'total' included, for every parameter row."""
    rows = []
    for system in SYSTEMS:
        for pattern in PATTERNS:
            t = terms(system, pattern, constants, corrected)
            rows += [F.struct(F.lit(system).alias("system"), F.lit(pattern).alias("pattern"), F.lit(k).alias("term"), v.cast("double").alias("value")) for k, v in (t | {"total": total(t, constants)}).items()]
    return parameters.select(*keep, F.explode(F.array(*rows)).alias("x")).select(*keep, "x.*")


def winners(cost_rows: DataFrame, *point: str) -> DataFrame:
    """The cheapest system per point and pattern; ties go to the first name."""
    w = Window.partitionBy(*point, "pattern").orderBy("value", "system")
    return cost_rows.where("term = 'total'").withColumn("_k", F.row_number().over(w)).where("_k = 1").select(*point, "pattern", "system", "value")


def crossovers(winner_rows: DataFrame, axis: str) -> DataFrame:
    """Points of a sweep where the cheapest system changes."""
    w = Window.partitionBy("pattern").orderBy(axis)
    return winner_rows.withColumn("before", F.lag("system").over(w)).where("before <> system").select("pattern", axis, "before", F.col("system").alias("after"))


def exact_network(placement: DataFrame, s: int, h: int, m: int) -> DataFrame:
    """What the hybrid really ships: a model part per shard of a cut group beyond the first."""
    shards = placement.groupBy("group_id").agg((F.count(F.lit(1)) - 1).alias("extra"), F.sum("n_rows").alias("n"))
    return shards.agg((F.sum("n") + s * h * m * F.sum("extra")).cast("long").alias("moved"))


def derived_costs(stats: DataFrame, large: DataFrame, s: int, h: int, p: int, m: int, constants: Constants = Constants()) -> DataFrame:
    """Totals that are not printed but follow, for algebraic learners: switching parallelism pays data parallelism's terms for
    its large groups (``large``: group_id, is_large) and a task's for the rest; hopping over all workers ships each model to
    each of them and waits once per group and epoch."""
    c = constants
    x = stats.join(large.select("group_id", "is_large"), "group_id").agg(F.sum("n_rows").cast("double").alias("n"), F.count(F.lit(1)).cast("double").alias("g"), F.sum(F.col("is_large")).cast("double").alias("gl"), F.coalesce(F.max(F.when(F.col("is_large") == 0, F.col("n_rows"))), F.lit(0)).cast("double").alias("small"))
    n, g, gl, small = (F.col(k) for k in ("n", "g", "gl", "small"))
    compute, io = s * h * (c.grad * n + c.update * g), c.mem * s * h * n
    told = {
        "sp": (c.network * (n + s * h * gl * m), c.sync * s * h * gl + F.when(small > 0, c.network * small + c.mem * s * h * small + s * h * (c.grad * small + c.update)).otherwise(0.0)),
        "mop": (c.network * (n + s * h * g * m * p), c.sync * h * g),
    }
    rows = [F.struct(F.lit(k).alias("system"), t.alias("network"), i.alias("idle"), ((c.alpha * compute + c.beta * io + c.gamma * t) / p + c.delta * i).alias("total")) for k, (t, i) in told.items()]
    return x.select(F.explode(F.array(*rows)).alias("x")).select("x.*")


def calibrate(measured: list[tuple[float, float, float, float, float]], steps: int = 20_000) -> Constants:
    """Weights from (compute, io, network, idle, minutes), non-negative least squares by projected gradient."""
    data = np.asarray(measured, float)
    a, y = data[:, :4], data[:, 4]
    scale = np.maximum(np.abs(a).max(axis=0), 1e-12)
    a = a / scale
    w, rate = np.zeros(4), 1.0 / max(np.linalg.norm(a.T @ a, 2), 1e-12)
    for _ in range(steps):
        w = np.maximum(0.0, w - rate * (a.T @ (a @ w - y)))
    w = w / scale
    return Constants(alpha=w[0], beta=w[1], gamma=w[2], delta=w[3])


def choose(parameters: DataFrame, pattern: str, constants: Constants = Constants()) -> str:
    """The system with the least total cost."""
    return winners(costs(parameters, constants).where(F.col("pattern") == pattern)).first().system
