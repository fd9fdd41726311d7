"""Rows settled on their workers as packed matrices: the one shuffle of the data, and how tasks read what it left."""

from __future__ import annotations

import tempfile
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import groupby

import numpy as np
import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from groupfit.functions.keys import h32
from groupfit.functions.storage import compiled, write_table

#: Bytes of a block's features at most, and bytes of a group that a task holds in memory; beyond, it works on a local file.
BLOCK_BYTES, HOLD_BYTES = 1 << 20, 1 << 30
#: Placement rows up to which they are the broadcast side of the join that settles rows: two longs, two doubles, three ints each.
BROADCAST_ROWS = 1_000_000
BLOCK = "group_id long, shard_id int, block_id int, n_shards int, worker_id int, turn int, cut boolean, n int, width int, x binary, y binary, valid binary"


def drawn() -> Column:
    """The 32 bits that a row's random place in its group comes from; -1, which is in no shard, without a key."""
    return F.coalesce(h32(F.concat(F.lit("order0:"), "row_key")), F.lit(-1).cast("long"))


def ordered(df: DataFrame) -> DataFrame:
    """df with ``u``, a row's random place in its group in [0, 1): an order without a sort or a shuffle of whole groups."""
    return df.withColumn("u", drawn() / F.lit(4294967296.0))


def prepared(df: DataFrame, exact: bool) -> DataFrame:
    """df as a table that settle takes: what leads to the rows is worked out once, however often they are read. Their keys are
    kept with ``exact`` only, see settle. Rows without a group, features or label are left out where the table is read: a
    filter before would work out labels twice."""
    keys = ["row_key"] if exact else []
    with compiled(df.sparkSession):
        rows = write_table(df.select("group_id", drawn().alias("_drawn"), "x", "y", "is_valid", *keys), "rows")
    return rows.where("group_id is not null and x is not null and y is not null").withColumn("is_valid", F.coalesce(F.col("is_valid").cast("boolean"), F.lit(False)))


def with_turns(placement: DataFrame, turns: int) -> DataFrame:
    """placement with n_shards, cut and turn: whole groups of a worker are dealt to the turns by the rows before them, beside
    the shards of cut groups, which work in every job. All workers wait for a job's last, so groups go to as many turns, from
    the first on, as the jobs take least time with: few where a worker has few groups, which would else stand alone in jobs."""
    own = Window.partitionBy("worker_id")
    before = own.orderBy("group_id", "shard_id").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    shards = placement.withColumn("n_shards", F.count(F.lit(1)).over(Window.partitionBy("group_id")).cast("int")).withColumn("cut", F.col("n_shards") > 1)
    whole = F.when(F.col("cut"), 0).otherwise(F.col("n_rows"))
    shards = shards.withColumn("_before", (F.sum(whole).over(before) - whole) / F.greatest(F.sum(whole).over(own), F.lit(1)))
    used = turns_used(shards, turns) if turns > 1 else 1
    return shards.withColumn("turn", F.when(F.col("cut"), -1).otherwise(_turn(F.lit(used))).cast("int")).drop("_before")


def _turn(used: Column) -> Column:
    return F.least(F.floor(F.col("_before") * used), used - 1)


def turns_used(shards: DataFrame, turns: int) -> int:
    """Of 1, 2, 4, ... and all turns, how many to deal whole groups to: a job lasts as long as its longest worker, which has
    its part of the passes over its shards and, from start to end, the whole groups of the turn."""
    tried = sorted({turns, *(1 << k for k in range(turns.bit_length()) if 1 << k <= turns)})
    parts = shards.where("cut").groupBy("worker_id").agg((F.sum("n_rows") / turns).alias("_part"))
    least = F.lit(parts.agg(F.max("_part")).first()[0] or 0.0)
    jobs = shards.where("not cut").withColumn("_used", F.explode(F.array(*map(F.lit, tried)))).groupBy("_used", _turn(F.col("_used")).alias("_turn"), "worker_id").agg(F.sum("n_rows").alias("_rows"))
    longest = jobs.join(parts, "worker_id", "left").groupBy("_used", "_turn").agg(F.greatest(F.max(F.col("_rows") + F.coalesce("_part", F.lit(0.0))), least).alias("_job"))
    best = longest.groupBy("_used").agg((F.sum("_job") + (turns - F.count(F.lit(1))) * least).alias("_cost")).orderBy("_cost", "_used").first()
    return best["_used"] if best else 1


def settle(df: DataFrame, placed: DataFrame, n_placed: int, p: int, narrow: bool = False, exact: bool = True) -> DataFrame:
    """Blocks of df (group_id, row_key, x, y, is_valid; or from prepared) on the workers of ``placed`` (from with_turns), kept;
    unpersist after use.

    A row's shard is the range that its hash falls in, so cuts are exact up to the hash's evenness and no group is sorted or
    numbered as a whole. The placement has a row per group and one more for each cut; it is broadcast up to BROADCAST_ROWS.
    Rows are sorted by one number, of their shard's place and their own. Two rows of a group may share that number: with
    ``exact`` their keys decide, else, where sums are all that is wanted of a shard, they stay as they come.
    ``narrow`` keeps features in a byte each.
    """
    slot = F.row_number().over(Window.orderBy("group_id", "shard_id")).cast("long")
    cuts = placed.select(F.col("group_id").alias("_g"), slot.alias("_slot"), "worker_id", "shard_id", "n_shards", "turn", "cut", (F.col("lo") / F.col("size")).alias("_lo"), (F.col("hi") / F.col("size")).alias("_hi"))
    cuts = F.broadcast(cuts) if n_placed <= BROADCAST_ROWS else cuts
    rows = df if "_drawn" in df.columns else df.withColumn("_drawn", drawn())
    u = F.col("_drawn") / F.lit(4294967296.0)
    rows = rows.join(cuts, (F.col("group_id") == F.col("_g")) & (u >= F.col("_lo")) & (u < F.col("_hi")))
    at = (F.col("_slot") * F.lit(1 << 32) + F.col("_drawn")).alias("_at")
    keys = ["row_key"] if exact else []
    rows = rows.select("group_id", "shard_id", "n_shards", "worker_id", "turn", "cut", "x", "y", "is_valid", at, *keys)
    rows = rows.repartitionById(p, F.col("worker_id")).sortWithinPartitions("_at", *keys).drop("_at", *keys)
    return rows.mapInArrow(packer(narrow), BLOCK).persist(StorageLevel.MEMORY_AND_DISK)


def flat(column: pa.Array, n: int) -> np.ndarray:
    """A column of numbers, or of lists of one length, as an array with the rows first."""
    if pa.types.is_list(column.type):
        out = column.flatten().to_numpy(zero_copy_only=False).astype(float)
        if n and len(out) % n:
            raise ValueError("rows have vectors of different lengths")
        return out.reshape(n, -1)
    return column.to_numpy(zero_copy_only=False).astype(float)


def packer(narrow: bool):
    kind = "u1" if narrow else "f8"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, block = None, 0
        for batch in batches:
            n = batch.num_rows
            if not n:
                continue
            keys = [batch.column(k).to_numpy(zero_copy_only=False) for k in range(6)]
            x, y, valid = flat(batch.column(6), n), flat(batch.column(7), n), batch.column(8).to_numpy(zero_copy_only=False).astype(bool)
            size = max(1, BLOCK_BYTES // (8 * x.shape[1]))
            edge = np.flatnonzero((keys[0][1:] != keys[0][:-1]) | (keys[1][1:] != keys[1][:-1])) + 1
            made = []
            for a, b in zip([0, *edge], [*edge, n], strict=True):
                for lo in range(a, b, size):
                    hi = min(b, lo + size)
                    key = (int(keys[0][lo]), int(keys[1][lo]))
                    block = block + 1 if key == last else 0
                    last = key
                    made.append((*key, block, *(int(keys[k][lo]) for k in (2, 3, 4)), bool(keys[5][lo]), hi - lo, x.shape[1], x[lo:hi].astype(kind).tobytes(), y[lo:hi].tobytes(), valid[lo:hi].tobytes()))
            yield table(made, BLOCK_SCHEMA)

    return run


def schema_of(ddl: str) -> pa.Schema:
    """The Arrow schema of a DDL string of plain types."""
    kinds = {"long": pa.int64(), "int": pa.int32(), "boolean": pa.bool_(), "binary": pa.binary(), "double": pa.float64(), "string": pa.string(), "array<double>": pa.list_(pa.float64())}
    return pa.schema([(name, kinds[kind]) for name, kind in (x.strip().split(" ") for x in ddl.split(","))])


BLOCK_SCHEMA = schema_of(BLOCK)


def table(rows: list[tuple], schema: pa.Schema) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], f.type) for k, f in enumerate(schema)], schema=schema)


@dataclass
class Head:
    """What is the same in all blocks of a shard."""

    group_id: int
    shard_id: int
    n_shards: int
    worker_id: int
    cut: bool
    width: int
    mail: dict[int, bytes]
    """By configuration: what was sent to this shard."""


Rows = tuple[np.ndarray, np.ndarray, np.ndarray]


def shards(batches: Iterator[pa.RecordBatch], narrow: bool = False) -> Iterator[tuple[Head, Iterator[Rows]]]:
    """The shards of a partition, each with its blocks (x, y, valid) as they come; take them in turn."""
    kind = np.dtype("u1" if narrow else "f8")

    def blocks() -> Iterator[tuple[tuple[int, int], Head, pa.RecordBatch, int]]:
        for batch in batches:
            group, shard = (batch.column(k).to_numpy(zero_copy_only=False) for k in (0, 1))
            for r in range(batch.num_rows):
                yield (int(group[r]), int(shard[r])), batch, r

    def rows(part) -> Iterator[Rows]:
        for _, batch, r in part:
            value = lambda k: batch.column(k)[r]
            n = value(7).as_py()
            x = np.frombuffer(value(9).as_buffer(), kind).reshape(n, -1)
            y = np.frombuffer(value(10).as_buffer(), "f8")
            yield x, y if len(y) == n else y.reshape(n, -1), np.frombuffer(value(11).as_buffer(), bool)

    for key, part in groupby(blocks(), key=lambda b: b[0]):
        first = next(part)
        _, batch, r = first
        mail = batch.column(12)[r].as_py() if batch.num_columns > 12 else None
        head = Head(*key, batch.column(3)[r].as_py(), batch.column(4)[r].as_py(), batch.column(6)[r].as_py(), batch.column(8)[r].as_py(), {m["config_id"]: m["body"] for m in mail or ()})

        def whole(first=first, part=part):
            yield first
            yield from part

        yield head, rows(whole())


def hold(rows: Iterator[Rows], budget: int = HOLD_BYTES) -> Rows:
    """All rows of a shard at once. Beyond ``budget`` bytes the features go to a file of this task alone, which the system pages
    in and out and which is gone when the task lets go of it."""
    xs, ys, vs, size, file, n = [], [], [], 0, None, 0
    for x, y, v in rows:
        size += x.nbytes
        if size > budget and file is None:
            file = tempfile.TemporaryFile()  # noqa: SIM115 - it lives as long as the array that maps it
            for old in xs:
                file.write(old.tobytes())
        if file is not None:
            file.write(x.tobytes())
        xs.append(x if file is None else x[:0])
        ys.append(y)
        vs.append(v)
        n += len(y)
    if file is None:
        return np.concatenate(xs), np.concatenate(ys), np.concatenate(vs)
    file.flush()
    return np.memmap(file, xs[0].dtype, "r", shape=(n, xs[0].shape[1])), np.concatenate(ys), np.concatenate(vs)
