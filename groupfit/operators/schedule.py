"""Schedules: simulated for every system, checked against the invariants, and measured."""

from __future__ import annotations

from itertools import permutations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from groupfit.operators.place import list_schedule

SCHEDULE = "system string, epoch int, group_id long, config_id int, worker_id int, start long, stop long, kind string"
SYSTEMS = ("gtp", "mtp", "dp", "sp", "hybrid", "mop")


def hybrid_loads(sizes: list[int], p: int, rule: str) -> list[int]:
    """Rows per worker of a wrapped placement."""
    n, big = sum(sizes), max(sizes)
    wide = rule == "isolated" and big * p > n
    edges = [min(n, k * big) if wide else k * n // p for k in range(p)] + [n]
    return [max(0, b - a) for a, b in zip(edges, edges[1:], strict=False)]


def simulate(system: str, groups: list[tuple[int, int]], s: int, h: int, p: int, load: int = 1, sync: int = 50, pattern: str = "algebraic", b: int = 32, rule: str = "relaxed") -> list[tuple]:
    """Rows of SCHEDULE for groups [(group_id, n_rows)]. A unit of time is one row visited by one configuration.

    ``load`` is the cost of fetching a row, ``sync`` of one synchronisation. Group metadata alone are looped over.
    """
    groups = sorted(groups)
    rows: list[tuple] = []
    if system == "gtp":
        return [(system, 0, g, -1, w, a, z, "work") for g, w, a, z in list_schedule([(g, (load + s * h) * n) for g, n in groups], p)]
    if system == "mtp":
        tasks = [((g, c), (load + h) * n) for g, n in groups for c in range(1, s + 1)]
        return [(system, 0, g, c, w, a, z, "work") for (g, c), w, a, z in list_schedule(tasks, p)]
    if system == "sp":
        ordered = sorted(n for _, n in groups)
        k = len(ordered)
        median = (ordered[(k - 1) // 2] + ordered[k // 2]) / 2
        first = simulate("dp", [x for x in groups if x[1] >= median], s, h, p, load, sync, pattern, b)
        at = max((r[6] for r in first), default=0)
        rest = simulate("gtp", [x for x in groups if x[1] < median], s, h, p, load, sync, pattern, b) if any(n < median for _, n in groups) else []
        return [(system, *r[1:]) for r in first] + [(system, *r[1:5], r[5] + at, r[6] + at, r[7]) for r in rest]
    if system in ("dp", "mop"):
        at = 0
        for g, n in groups:
            part = -(-n // p)
            if system == "dp":
                steps = -(-n // b) if pattern == "sequential" else 1
                work, waits = load * part + s * h * part, s * h * sync * steps
            else:
                work, waits = load * part + h * max(s, p) * part, h * sync
            rows += [(system, 0, g, -1, w, at, at + work, "work") for w in range(p)]
            rows += [(system, 0, g, -1, w, at + work, at + work + waits, "sync") for w in range(p)]
            at += work + waits
        return rows
    if system == "hybrid":
        loads = hybrid_loads([n for _, n in groups], p, rule)
        most, at = max(loads), 0
        rows += [(system, 0, -1, -1, w, 0, load * x, "load") for w, x in enumerate(loads)]
        at = load * most
        for k in range(1, h + 1):
            rows += [(system, k, -1, -1, w, at, at + s * x, "work") for w, x in enumerate(loads)]
            at += s * most
            rows += [(system, k, -1, -1, w, at, at + sync, "sync") for w in range(p)]
            at += sync
        return rows
    raise ValueError(f"no system {system}")


def makespan(rows: list[tuple]) -> int:
    return max((r[6] for r in rows), default=0)


def schedule_frame(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    return spark.createDataFrame(rows, SCHEDULE)


def wrap_schedule(placement: DataFrame, s: int) -> DataFrame:
    """(worker_id, group_id, shard_id, start, stop) of an epoch: on a worker, what goes on from the worker before comes first
    and what is cut at its end last, so that the two halves of a cut group never overlap where groups are isolated."""
    n = F.count(F.lit(1)).over(Window.partitionBy("group_id"))
    rank = F.when((n > 1) & (F.col("shard_id") > 0), 0).when(n > 1, 2).otherwise(1)
    w = Window.partitionBy("worker_id").orderBy("rank", "group_id").rowsBetween(Window.unboundedPreceding, 0)
    return placement.withColumn("rank", rank).select("worker_id", "group_id", "shard_id", (s * (F.sum("n_rows").over(w) - F.col("n_rows"))).alias("start"), (s * F.sum("n_rows").over(w)).alias("stop"))


def rotation(placement: DataFrame, s: int) -> DataFrame:
    """(group_id, step, shard_id, worker_id, config_id): in step r shard j trains configuration (j + r) mod max(s, c)."""
    cut = placement.withColumn("c", F.count(F.lit(1)).over(Window.partitionBy("group_id"))).where("c > 1")
    steps = cut.withColumn("step", F.explode(F.sequence(F.lit(0), F.greatest(F.lit(s), F.col("c")).cast("int") - 1)))
    config = (F.col("shard_id") + F.col("step")) % F.greatest(F.lit(s), F.col("c"))
    return steps.withColumn("config_id", config.cast("int")).where(F.col("config_id") < s).select("group_id", "step", "shard_id", "worker_id", "config_id")


def hops(n_shards: int, s: int) -> list[dict[int, list[int]]]:
    """By round: which of s configurations (by place) each shard of a group trains, as the executor does it.

    Configurations are dealt to as many bundles as there are shards; in a round every shard has another bundle, and after
    n_shards rounds each bundle has been at each shard, as in a rotation whose steps of one bundle are taken together.
    """
    return [{j: [c for c in range(s) if (c % n_shards - r) % n_shards == j] for j in range(n_shards)} for r in range(n_shards)]


RULES = {
    "exclusive": ("a.worker_id = b.worker_id", ["worker_id"]),
    "config_isolation": ("a.worker_id <> b.worker_id", ["group_id", "config_id"]),
    "group_isolation": ("a.worker_id <> b.worker_id and a.config_id <> b.config_id", ["group_id"]),
}


def check_schedule(schedule: DataFrame, rule: str) -> DataFrame:
    """violations: pairs of visits that overlap in time although the rule forbids it; visits of no length are none.

    Visits meet by an equi join on the rule's key and a cell of the time axis, so no key's visits are all paired.
    """
    test, keys = RULES[rule]
    visits = schedule.where("stop > start").select("*", F.xxhash64("worker_id", "group_id", "config_id", "epoch", "start").alias("id"))
    cell = visits.agg(F.greatest(F.max(F.col("stop") - F.col("start")), F.lit(1)).alias("cell"))
    cells = visits.crossJoin(F.broadcast(cell)).withColumn("at", F.explode(F.sequence(F.floor(F.col("start") / F.col("cell")), F.floor((F.col("stop") - 1) / F.col("cell")))))
    a, b = cells.alias("a"), cells.alias("b")
    meet = [F.col(f"a.{k}") == F.col(f"b.{k}") for k in [*keys, "at"]]
    found = a.join(b, meet).where(F.expr(f"{test} and a.id < b.id and a.start < b.stop and b.start < a.stop"))
    return found.select("a.id", F.col("b.id").alias("id2")).distinct().agg(F.count(F.lit(1)).alias("violations"))


def check_sharding(placement: DataFrame, stats: DataFrame) -> DataFrame:
    """violations: groups whose shards do not cover each row exactly once."""
    w = Window.partitionBy("group_id").orderBy("lo")
    gaps = placement.withColumn("gap", F.col("lo") - F.coalesce(F.lag("hi").over(w), F.lit(0))).groupBy("group_id").agg(F.max(F.abs("gap")).alias("gap"), F.max("hi").alias("end"))
    return stats.join(gaps, "group_id", "left").where("gap is null or gap <> 0 or `end` <> n_rows").agg(F.count(F.lit(1)).alias("violations"))


def makespan_exact(sizes: list[int], s: int, p: int) -> int:
    """The least makespan of whole groups with s configurations each, one at a time per worker; a few visits only."""
    visits = [n for n in sizes for _ in range(s)]
    return min(makespan([("", 0, 0, 0, w, a, z, "") for _, w, a, z in list_schedule(list(enumerate(v)), p)]) for v in set(permutations(visits)))


def utilisation(schedule: DataFrame, p: int) -> DataFrame:
    """Per system: makespan, busy share (loading and work over all workers' time), idle and synchronising time."""
    t = F.col("stop") - F.col("start")
    x = schedule.groupBy("system").agg(F.max("stop").alias("makespan"), F.sum(F.when(F.col("kind") != "sync", t).otherwise(0)).alias("busy"), F.sum(F.when(F.col("kind") == "sync", t).otherwise(0)).alias("sync_time"))
    return x.select("system", "makespan", (F.col("busy") / (F.col("makespan") * p)).alias("busy_share"), "sync_time", (F.col("makespan") * p - F.col("busy") - F.col("sync_time")).alias("idle"))


def dips(schedule: DataFrame) -> DataFrame:
    """Per system: how many times all workers wait for one synchronisation."""
    return schedule.where("kind = 'sync' and stop > start").groupBy("system").agg(F.countDistinct("start").alias("dips"))


def gaps(schedule: DataFrame) -> DataFrame:
    """Per system and worker: time between visits, and after the last until the makespan."""
    w = Window.partitionBy("system", "worker_id").orderBy("start", "stop")
    end = F.max("stop").over(Window.partitionBy("system"))
    x = schedule.where("stop > start").withColumn("gap", F.coalesce(F.lead("start").over(w), end) - F.col("stop"))
    return x.groupBy("system", "worker_id").agg(F.sum("gap").alias("idle"))


def network_bytes(stats: DataFrame, p: int, s: int, h: int, m: int) -> DataFrame:
    """Per system: rows and model parts that cross the network, counted from group sizes."""
    x = stats.agg(F.sum("n_rows").alias("n"), F.count(F.lit(1)).alias("g"))
    amount = {"gtp": F.col("n"), "mtp": F.col("n") * p, "dp": F.col("n") + s * h * m * F.col("g"), "hybrid": F.col("n") + s * h * m * p, "mop": F.col("n") + s * h * m * p * F.col("g")}
    return x.select(F.explode(F.array(*(F.struct(F.lit(k).alias("system"), v.cast("long").alias("moved")) for k, v in amount.items()))).alias("x")).select("x.*")


def peak_rows(stats: DataFrame, p: int) -> DataFrame:
    """Per system: the most rows a worker holds at once."""
    x = stats.agg(F.max("n_rows").alias("big"), F.sum("n_rows").alias("n"))
    amount = {"gtp": F.col("big"), "mtp": F.col("n"), "dp": F.ceil(F.col("big") / p), "hybrid": F.ceil(F.col("n") / p)}
    return x.select(F.explode(F.array(*(F.struct(F.lit(k).alias("system"), v.cast("long").alias("rows")) for k, v in amount.items()))).alias("x")).select("x.*")


def memory_guard(stats: DataFrame, worker_bytes: int) -> DataFrame:
    """Per group: whether it fits a worker's memory, which whole-group systems need."""
    return stats.select("group_id", "n_bytes", F.when(F.col("n_bytes") > worker_bytes, "oom").otherwise("ok").alias("verdict"))
