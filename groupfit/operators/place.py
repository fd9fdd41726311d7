"""Where the rows of each group go: wrapped at capacity, split evenly, sharded, copied, or whole."""

from __future__ import annotations

import heapq
from itertools import product

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from groupfit.operators.grouping import overall

#: Group sizes that a greedy placement may bring to the driver; beyond, only heavy groups are, and the rest is wrapped.
DRIVER_GROUPS = 1_000_000
SHARDS = "group_id long, shard_id int, worker_id int, lo long, hi long, n_rows long"


def capacity(stats: DataFrame, p: int, rule: str = "isolated") -> DataFrame:
    """Rows a worker may take: a p-th of all, or the largest group where groups must not run on two workers at once."""
    even = F.sum("n_rows") / p
    return stats.agg(F.lit(p).alias("p"), (F.greatest(even, F.max("n_rows").cast("double")) if rule == "isolated" else even).alias("capacity"))


def _ordered(order: str) -> list[Column]:
    return {"given": [F.col("group_id")], "key": [F.col("group_id")], "size_desc": [F.desc("n_rows"), F.col("group_id")], "size_asc": [F.asc("n_rows"), F.col("group_id")]}[order]


def place_wrap(stats: DataFrame, p: int, rule: str = "isolated", order: str = "given") -> DataFrame:
    """Groups laid end to end and cut at capacity boundaries, as overlaps of group and worker intervals.

    Boundaries are whole rows: the row that straddles a cut goes to the next worker. Workers with no rows do not appear.
    The workers of a group's first and last row follow by division, so a group meets only the workers that have a part of it.
    """
    w = Window.orderBy(*_ordered(order)).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    laid = stats.where("n_rows > 0").select("group_id", "n_rows", (F.sum("n_rows").over(w) - F.col("n_rows")).alias("at"), F.sum("n_rows").over(overall()).alias("n"), F.max("n_rows").over(overall()).alias("big"))
    wide = (F.col("big") * p > F.col("n")) & F.lit(rule == "isolated")
    edge = lambda k: F.when(wide, k * F.col("big")).otherwise(F.floor(k * F.col("n") / p)).cast("long")
    holder = lambda x: F.least(F.when(wide, F.expr(f"({x}) div big")).otherwise(F.expr(f"((({x}) + 1) * {p} - 1) div n")), F.lit(p - 1))
    both = laid.withColumn("worker_id", F.explode(F.sequence(holder("at").cast("int"), holder("at + n_rows - 1").cast("int"))))
    both = both.withColumn("wlo", edge(F.col("worker_id"))).withColumn("whi", F.when(F.col("worker_id") == p - 1, F.col("n")).otherwise(edge(F.col("worker_id") + 1)))
    cut = both.where((F.col("wlo") < F.col("at") + F.col("n_rows")) & (F.col("whi") > F.col("at")) & (F.col("whi") > F.col("wlo")))
    lo, hi = F.greatest("at", "wlo") - F.col("at"), F.least(F.col("at") + F.col("n_rows"), F.col("whi")) - F.col("at")
    shard = (F.row_number().over(Window.partitionBy("group_id").orderBy("worker_id")) - 1).cast("int")
    return cut.select("group_id", shard.alias("shard_id"), "worker_id", lo.alias("lo"), hi.alias("hi"), (hi - lo).alias("n_rows"))


def split_count(p: int) -> Column:
    """Into how many shards a group is cut: its size in capacities to the nearest whole number, halves up, at least one."""
    return F.greatest(F.lit(1), F.expr(f"(2 * n_rows * {p} + n) div (2 * n)")).cast("int")


def split_counts(stats: DataFrame, p: int) -> DataFrame:
    return stats.withColumn("n", F.sum("n_rows").over(overall())).select("group_id", "n_rows", split_count(p).alias("c"))


def _even_cuts(n: int, c: int) -> list[tuple[int, int]]:
    return [(n * j // c, n * (j + 1) // c) for j in range(c)]


def place_even(stats: DataFrame, p: int) -> DataFrame:
    """Groups by size, largest first, in equal shards on the distinct workers that have least."""
    spark = stats.sparkSession
    counts = split_counts(stats, p).withColumn("n", F.sum("n_rows").over(overall()))
    few = counts.count() <= DRIVER_GROUPS
    heavy = counts if few else counts.where(F.col("n_rows") * 2 * p >= F.col("n"))
    loads, rows = [(0.0, w) for w in range(p)], []
    for r in sorted(heavy.collect(), key=lambda r: (-r.n_rows, r.group_id)):
        taken = [heapq.heappop(loads) for _ in range(r.c)]
        for j, ((load, w), (lo, hi)) in enumerate(zip(taken, _even_cuts(r.n_rows, r.c), strict=True)):
            rows.append((r.group_id, j, w, lo, hi, hi - lo))
            heapq.heappush(loads, (load + r.n_rows / r.c, w))
    placed = spark.createDataFrame(rows, SHARDS)
    if few:
        return placed
    # The tail has small groups only: whole groups fill the room that the heavy ones leave, in one pass over prefix sums.
    total = counts.first().n
    room, at, edges = max(total / p, max(x[0] for x in loads)), 0.0, []
    for load, w in sorted(loads):
        edges.append((w, int(at), int(at + room - load)))
        at += room - load
    tail = counts.where(F.col("n_rows") * 2 * p < F.col("n"))
    mid = F.sum("n_rows").over(Window.orderBy("group_id").rowsBetween(Window.unboundedPreceding, 0)) - F.floor(F.col("n_rows") / 2)
    cuts = spark.createDataFrame(edges, "worker_id int, _a long, _b long")
    tail = tail.withColumn("_m", mid).join(F.broadcast(cuts), (F.col("_m") >= F.col("_a")) & (F.col("_m") < F.col("_b")), "left")
    return placed.union(tail.select("group_id", F.lit(0), F.coalesce("worker_id", F.lit(edges[-1][0])), F.lit(0).cast("long"), F.col("n_rows"), F.col("n_rows")))


def place_shards(stats: DataFrame, p: int) -> DataFrame:
    """Each group evenly over all workers; the first take the remainder."""
    workers = stats.sparkSession.range(p).select(F.col("id").cast("int").alias("worker_id"))
    q, r, k = F.expr(f"n_rows div {p}"), F.col("n_rows") % p, F.col("worker_id")
    lo = k * q + F.least(k, r)
    hi = (k + 1) * q + F.least(k + 1, r)
    return stats.crossJoin(F.broadcast(workers)).select("group_id", k.alias("shard_id"), "worker_id", lo.alias("lo"), hi.alias("hi"), (hi - lo).alias("n_rows"))


def place_copies(stats: DataFrame, p: int) -> DataFrame:
    """Every group whole on every worker."""
    workers = stats.sparkSession.range(p).select(F.col("id").cast("int").alias("worker_id"))
    return stats.crossJoin(F.broadcast(workers)).select("group_id", F.lit(0).alias("shard_id"), "worker_id", F.lit(0).cast("long").alias("lo"), F.col("n_rows").alias("hi"), "n_rows")


def list_schedule(tasks: list[tuple[int, int]], p: int) -> list[tuple[int, int, int, int]]:
    """(task, worker, start, stop): each task in turn to the worker that is free first, the lowest of equals."""
    free, out = [(0, w) for w in range(p)], []
    for name, n in tasks:
        at, w = heapq.heappop(free)
        out.append((name, w, at, at + n))
        heapq.heappush(free, (at + n, w))
    return out


def place_exact(sizes: dict[int, int], p: int) -> tuple[int, dict[int, int]]:
    """The least possible largest load, by search; for a few groups only."""
    best: tuple[int, tuple] | None = None
    names = sorted(sizes)
    for way in product(range(p), repeat=len(names)):
        loads = [0] * p
        for g, w in zip(names, way, strict=True):
            loads[w] += sizes[g]
        if best is None or max(loads) < best[0]:
            best = max(loads), way
    return best[0], dict(zip(names, best[1], strict=True))


def place_tasks(stats: DataFrame, p: int, rule: str = "fifo") -> DataFrame:
    """Whole groups to workers: ``fifo`` or ``largest_first`` to the next free one, ``random`` by hash, ``exact`` by search."""
    spark = stats.sparkSession
    if rule == "random":
        return stats.select("group_id", F.lit(0).alias("shard_id"), F.pmod(F.xxhash64("group_id"), F.lit(p)).cast("int").alias("worker_id"), F.lit(0).cast("long").alias("lo"), F.col("n_rows").alias("hi"), "n_rows")
    if stats.count() > DRIVER_GROUPS:
        raise ValueError("too many groups for a greedy placement on the driver; wrap or hash them")
    sizes = {r.group_id: r.n_rows for r in stats.select("group_id", "n_rows").collect()}
    if rule == "exact":
        where = place_exact(sizes, p)[1]
    else:
        order = sorted(sizes, key=(lambda g: g) if rule == "fifo" else (lambda g: (-sizes[g], g)))
        where = {g: w for g, w, _, _ in list_schedule([(g, sizes[g]) for g in order], p)}
    return spark.createDataFrame([(g, 0, w, 0, sizes[g], sizes[g]) for g, w in sorted(where.items())], SHARDS)


def assign_rows(df: DataFrame, placement: DataFrame) -> DataFrame:
    """df (group_id, pos) with worker_id and shard_id: an equi join on the group, then the range of its rows."""
    cuts = placement.select(F.col("group_id").alias("_g"), "worker_id", "shard_id", "lo", "hi")
    return df.join(F.broadcast(cuts), (F.col("group_id") == F.col("_g")) & (F.col("pos") >= F.col("lo")) & (F.col("pos") < F.col("hi"))).drop("_g", "lo", "hi")


def chunk_table(df: DataFrame, rows: int) -> DataFrame:
    """(group_id, chunk_id, n_rows): what a group has in chunks of so many rows by pos; cuts go between chunks."""
    return df.groupBy("group_id", F.floor(F.col("pos") / rows).cast("long").alias("chunk_id")).agg(F.count(F.lit(1)).alias("n_rows"))


def assign_chunks(chunks: DataFrame, p: int) -> DataFrame:
    """Chunks to workers by where their middle falls in the row order; no row is sorted or numbered for it."""
    w = Window.orderBy("group_id", "chunk_id").rowsBetween(Window.unboundedPreceding, 0)
    mid = 2 * F.sum("n_rows").over(w) - F.col("n_rows")
    n = F.sum("n_rows").over(overall())
    return chunks.select("group_id", "chunk_id", "n_rows", F.least(F.floor(mid * p / (2 * n)), F.lit(p - 1)).cast("int").alias("worker_id"))


def placement_quality(placement: DataFrame, p: int) -> DataFrame:
    """max_rows, bound, n_shards, n_cut_groups, empty_workers, replication of one placement of all rows."""
    loads = placement.groupBy("worker_id").agg(F.sum("n_rows").alias("load"))
    groups = placement.groupBy("group_id").agg(F.count(F.lit(1)).alias("shards"), F.max("hi").alias("size"))
    a = loads.agg(F.max("load").alias("max_rows"), (F.lit(p) - F.count_if(F.col("load") > 0)).alias("empty_workers"), F.sum("load").alias("placed"))
    b = groups.agg(F.sum("shards").alias("n_shards"), F.count_if(F.col("shards") > 1).alias("n_cut_groups"), F.sum("size").alias("n"))
    return a.crossJoin(b).select("max_rows", (F.col("n") / p).alias("bound"), "n_shards", "n_cut_groups", "empty_workers", (F.col("placed") / F.col("n")).alias("replication"))


def check_even(placement: DataFrame) -> DataFrame:
    """Groups whose shards are not equal but for one row, or that have two on a worker."""
    return placement.groupBy("group_id").agg((F.max("n_rows") - F.min("n_rows")).alias("spread"), (F.count(F.lit(1)) - F.countDistinct("worker_id")).alias("twice")).where("spread > 1 or twice > 0").agg(F.count(F.lit(1)).alias("violations"))
