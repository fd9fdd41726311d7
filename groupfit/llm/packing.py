"""Best-fit packing of documents into token sequences of one size."""

from __future__ import annotations

import zlib
from array import array
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import give_back, run_of, write_table
from .tokens import memory

CAPACITY = 4096
END_ID = 1


def token_pieces(docs: DataFrame, vocabulary: str, capacity: int = CAPACITY, end_id: int = END_ID, text: str = "text", ident: str = "doc_id") -> DataFrame:
    """Per piece: doc_id, piece, start, length, ids_crc32. A null text is empty and still has its end id."""
    end = array("I", [end_id]).tobytes()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        give_back()  # what earlier stages of the same worker have freed
        encode, names = memory(vocabulary), ("doc_id", "piece", "start", "length", "ids_crc32")
        for batch in batches:
            rows: list[tuple] = []
            for doc, ids in zip(batch.column(0).to_pylist(), encode.stream(v.as_py() for v in batch.column(1)), strict=True):
                ids += end
                for k, at in enumerate(range(0, len(ids), 4 * capacity)):
                    part = ids[at : at + 4 * capacity]
                    rows.append((doc, k, at // 4, len(part) // 4, zlib.crc32(part)))
            kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], kind) for i, kind in enumerate(kinds)], names=names)

    return docs.select(F.col(f"`{ident}`").cast("long").alias("doc_id"), F.col(f"`{text}`").cast("string").alias("text")).mapInArrow(run, "doc_id long, piece int, start long, length long, ids_crc32 long")


class OpenBins:
    """How many bins are open by remaining capacity, with a segment tree that finds the tightest fit."""

    def __init__(self, capacity: int):
        self.size = 1 << capacity.bit_length()
        self.full = [False] * (2 * self.size)
        self.bins: list[list[tuple[int, int]]] = [[] for _ in range(capacity + 1)]

    def _mark(self, r: int, on: bool) -> None:
        k = r + self.size
        self.full[k] = on
        while k > 1:
            k //= 2
            self.full[k] = self.full[2 * k] or self.full[2 * k + 1]

    def tightest(self, need: int) -> int | None:
        """The least remaining capacity of an open bin that is at least ``need``."""
        k = need + self.size
        if self.full[k]:
            return need
        while k > 1:
            if k % 2 == 0 and self.full[k + 1]:
                k += 1
                while k < self.size:
                    k = 2 * k if self.full[2 * k] else 2 * k + 1
                return k - self.size
            k //= 2
        return None

    def put(self, r: int, first: int, count: int) -> None:
        if r and count:
            self.bins[r].append((first, count))
            self._mark(r, True)

    def take(self, r: int, most: int) -> tuple[int, int]:
        """Up to ``most`` bins with consecutive numbers."""
        first, count = self.bins[r].pop()
        if count > most:
            self.bins[r].append((first + most, count - most))
            count = most
        if not self.bins[r]:
            self._mark(r, False)
        return first, count


def best_fit_plan(counts: dict[int, int], capacity: int) -> list[tuple[int, int, int, int, int, int]]:
    """(length, lo, hi, first, each, offset): items lo to hi of a length go to bins from ``first`` on, ``each`` to a bin.

    The plan that best-fit decreasing gives item by item: equal lengths are placed together, as the bin that took one is the
    tightest for the next as long as it fits. Its size depends on the capacity, not on the number of items.
    """
    opened, plan, bins = 0, [], OpenBins(capacity)
    for length in sorted(counts, reverse=True):
        lo, left = 0, counts[length]
        while left:
            room = bins.tightest(length)
            each = (capacity if room is None else room) // length
            most = max(1, left // each)
            if room is None:
                first, count, room = opened, most, capacity
                opened += most
            else:
                first, count = bins.take(room, most)
            used = min(each, left)
            n = used * count
            plan.append((length, lo, lo + n, first, used, capacity - room))
            bins.put(room - used * length, first, count)
            lo, left = lo + n, left - n
    return plan


def pack(pieces: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """pieces (any columns, with ``length`` from 1 to capacity) with sequence_id and offset.

    Only the counts of each length reach the driver, at most ``capacity`` numbers; the plan made from them has less than
    capacity squared rows, whatever the size of the table, and its size is checked before it is broadcast. An item's
    number within its length comes from run counts, so that no task sees all items of a common length.
    """
    spark, names = pieces.sparkSession, pieces.columns
    rows = write_table(pieces.withColumn("_row", F.monotonically_increasing_id()), "pieces").withColumn("_run", run_of("_row"))
    runs = rows.groupBy("length", "_run").agg(F.count(F.lit(1)).alias("_n"))
    counts = {r[0]: r[1] for r in runs.groupBy("length").agg(F.sum("_n")).collect()}
    plan = best_fit_plan(counts, capacity)
    before = Window.partitionBy("length").orderBy("_run").rowsBetween(Window.unboundedPreceding, -1)
    runs = runs.select(F.col("length").alias("_l"), F.col("_run").alias("_r"), F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_before"))
    ranked = rows.withColumn("_at", F.row_number().over(Window.partitionBy("length", "_run").orderBy("_row")) - 1)
    ranked = ranked.join(runs, (F.col("length") == F.col("_l")) & (F.col("_run") == F.col("_r"))).withColumn("_rank", F.col("_at") + F.col("_before"))
    steps = spark.createDataFrame(plan, "_length long, _lo long, _hi long, _first long, _each long, _offset long")
    if len(plan) <= capacity * capacity // 16:
        steps = F.broadcast(steps)
    x = F.col("_rank") - F.col("_lo")
    placed = ranked.join(steps, (F.col("length") == F.col("_length")) & (F.col("_rank") >= F.col("_lo")) & (F.col("_rank") < F.col("_hi")))
    return placed.select(*(F.col(f"`{c}`") for c in names), (F.col("_first") + F.floor(x / F.col("_each"))).cast("long").alias("sequence_id"), (F.col("_offset") + x % F.col("_each") * F.col("length")).cast("long").alias("offset"))


def pack_documents(docs: DataFrame, vocabulary: str, capacity: int = CAPACITY, end_id: int = END_ID) -> DataFrame:
    """Per piece: doc_id, piece, start, length, ids_crc32, sequence_id, offset; only documents over the capacity are cut.

    Null and empty texts are one end id each; repeated rows are packed each; an empty table gives no rows; other columns of
    docs are not read. Texts of any length are encoded whole.
    """
    return pack(token_pieces(docs, vocabulary, capacity, end_id), capacity)
