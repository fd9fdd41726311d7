"""Token files: Simple-8b words, 64 bits each, in blocks that decode without loops over ids.

A file is segments, a JSON directory, the directory's length (8 bytes) and a mark. A segment renumbers its ids by frequency,
so that common ids are small, and holds: the ids in that order (u32), block offsets (u32), words (u64), escaped numbers (u64).
"""

from __future__ import annotations

import json
import zlib
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import new_path, write_table
from .files import NewFile, open_fs
from .tokens import memory

#: Numbers per word and bits per number by selector; selector 0 marks an escaped number.
COUNTS = np.array([1, 240, 120, 60, 30, 20, 15, 12, 10, 8, 7, 6, 5, 4, 3, 2])
BITS = np.array([60, 0, 0, 1, 2, 3, 4, 5, 6, 7, 8, 10, 12, 15, 20, 30])
#: The widths by which a number's need is told.
WIDTHS = sorted({int(b) for b in BITS[1:]})
LEVELS = np.searchsorted(np.array([1 << b for b in WIDTHS], np.uint64), np.arange(1 << 16, dtype=np.uint64), side="right").astype(np.uint8)
BLOCK = 4096
SEGMENT_IDS, CACHED = 1 << 22, 32 * BLOCK
MARK = b"IDS8B\x00\x01\n"
END_ID = 2


def pack_words(values: np.ndarray, escapes: int = 0) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(words, words before each block, escaped numbers) of unsigned 64-bit values.

    ``escapes`` numbers have been escaped before. Each word takes the selector that packs most of what is next in its block.
    """
    n = len(values)
    blocks = -(-n // BLOCK)
    v = np.zeros((blocks, BLOCK + int(COUNTS.max())), np.uint64)  # behind a block's end stand zeros, so that a last word fills up
    inner = v[:, :BLOCK].reshape(-1) if blocks == 0 else np.zeros(blocks * BLOCK, np.uint64)
    inner[:n] = values
    escaped = inner >= (1 << 59)
    extra = inner[escaped]
    inner[escaped] = np.arange(escapes, escapes + len(extra), dtype=np.uint64)
    if n and inner.max() < LEVELS.size:
        need = LEVELS[inner]
    else:
        need = np.searchsorted(np.array([1 << b for b in WIDTHS], np.uint64), inner, side="right").astype(np.uint8)
    need[escaped] = 255  # fits no selector but 0
    v[:, :BLOCK] = inner.reshape(blocks, BLOCK)
    width = np.minimum(BLOCK, n - np.arange(blocks) * BLOCK)
    choice = np.full((blocks, BLOCK), 16, np.uint8)
    top, have = need.reshape(blocks, BLOCK), 1  # top[:, i]: the most of ``have`` numbers from i on; behind the end they are 0
    rest = np.arange(blocks)
    for s in range(15, 0, -1):  # selectors from few numbers to many: where one fits, all before it did, so each takes one step down
        while have < COUNTS[s]:
            step = min(have, int(COUNTS[s]) - have)
            wider = top.copy()
            np.maximum(wider[:, : BLOCK - step], top[:, step:], out=wider[:, : BLOCK - step])
            top, have = wider, have + step
        fits = top <= WIDTHS.index(int(BITS[s]))
        if rest.size == blocks:
            choice -= fits.view(np.uint8)
        else:
            choice[rest] -= fits.view(np.uint8)
        # Where a selector fits nowhere in a block, none that packs more does.
        on = fits.any(axis=1)
        if not on.all():
            rest, top = rest[on], top[on]
    choice[choice == 16] = 0  # an escape, unless something fits
    jump, heads = COUNTS.astype(np.uint8)[choice].tobytes(), array("q")
    for b in range(blocks):
        at = b * BLOCK
        end = at + int(width[b])
        while at < end:
            heads.append(at)
            at += jump[at]
    owner, start = np.divmod(np.frombuffer(heads, np.int64), BLOCK)
    selector = choice[owner, start]
    words = selector.astype(np.uint64) << np.uint64(60)
    flat = v.reshape(-1)
    where = owner * v.shape[1] + start
    for s in (0, *range(3, 16)):
        mine = np.flatnonzero(selector == s)
        if len(mine):
            at, word = where[mine], words[mine]
            for k in range(COUNTS[s]):
                word |= flat[at + k] << np.uint64(k * BITS[s])
            words[mine] = word
    # Selector 0 holds an index into the escaped numbers (bit 59 set) or a number of 31 to 59 bits; 2**59 and above escape.
    zero = np.flatnonzero(selector == 0)
    words[zero] |= np.where(escaped[owner[zero] * BLOCK + start[zero]], np.uint64(1) << np.uint64(59), np.uint64(0))
    return words, np.searchsorted(owner, np.arange(blocks)).astype(np.uint32), extra


def unpack_words(words: np.ndarray, n: int, offsets: np.ndarray, extra: np.ndarray) -> np.ndarray:
    """The n numbers of consecutive whole blocks; ``offsets`` are the blocks' first words."""
    selector = (words >> np.uint64(60)).astype(np.int64)
    counts = COUNTS[selector]
    block = np.searchsorted(offsets, np.arange(len(words)), side="right") - 1
    ends = np.cumsum(counts)
    first = ends - counts
    place = first - first[offsets[block]] + block * BLOCK if len(words) else first
    out = np.zeros(len(offsets) * BLOCK + 240, np.uint64)
    for s in range(3, 16):
        mine = np.flatnonzero(selector == s)
        if len(mine):
            w, mask = words[mine], np.uint64((1 << int(BITS[s])) - 1)
            limit = (block[mine] + 1) * BLOCK
            for k in range(COUNTS[s]):
                p = place[mine] + k
                good = p < limit
                out[p[good]] = ((w >> np.uint64(k * BITS[s])) & mask)[good]
    zero = np.flatnonzero(selector == 0)
    if len(zero):
        w = words[zero] & np.uint64((1 << 60) - 1)
        far = (w >> np.uint64(59)).astype(bool)
        value = w.copy()
        value[far] = extra[(w[far] & np.uint64((1 << 59) - 1)).astype(np.int64)]
        out[place[zero]] = value
    return out[:n]


class ShardWriter:
    """Writes documents' ids to one file."""

    def __init__(self, uri: str):
        self.file = NewFile(uri)
        self.out = self.file.out
        self.docs: list[tuple] = []
        self.segments: list[dict] = []
        self.waiting: list[bytes] = []
        self.held = self.n_ids = 0

    def add(self, doc_id, ids: bytes) -> None:
        self.docs.append((doc_id, self.n_ids, len(ids) // 4))
        self.n_ids += len(ids) // 4
        self.waiting.append(ids)
        self.held += len(ids)
        if self.held >= 4 * SEGMENT_IDS:
            self.flush()

    def flush(self) -> None:
        ids = np.frombuffer(b"".join(self.waiting), "<u4")
        self.waiting, self.held = [], 0
        for lo in range(0, len(ids), SEGMENT_IDS):
            part = ids[lo : lo + SEGMENT_IDS]
            if int(part.max()) < 1 << 20:
                counts = np.bincount(part)
                known = np.flatnonzero(counts)
                often, back = counts[known], part
            else:
                known, back, often = np.unique(part, return_inverse=True, return_counts=True)
            rank = np.argsort(-often, kind="stable")
            number = np.empty(len(known), np.uint64)
            number[rank] = np.arange(len(known), dtype=np.uint64)
            if back is part:
                table = np.zeros(int(known[-1]) + 1, np.uint64)
                table[known] = number
                number = table
            parts, n_words, n_extra = [], 0, 0
            for a in range(0, len(back), CACHED):  # so many numbers that their arrays stay in the processor's cache
                words, offsets, extra = pack_words(number[back[a : a + CACHED]], n_extra)
                parts.append((words, offsets.astype(np.int64) + n_words, extra))
                n_words, n_extra = n_words + len(words), n_extra + len(extra)
            words, offsets, extra = (np.concatenate(x) for x in zip(*parts, strict=True))
            body = [known[rank].astype("<u4").tobytes(), offsets.astype("<u4").tobytes(), words.astype("<u8").tobytes(), extra.astype("<u8").tobytes()]
            self.segments.append({"at": self.out.tell(), "ids": len(part), "sizes": [len(b) for b in body]})
            for b in body:
                self.out.write(b)

    def close(self) -> int:
        self.flush()
        docs = [array("q", [-1 if d[0] is None else d[0] for d in self.docs]).tobytes(), array("q", [d[2] for d in self.docs]).tobytes()]
        at = self.out.tell()
        for b in docs:
            self.out.write(b)
        directory = json.dumps({"segments": self.segments, "docs_at": at, "docs": len(self.docs), "null_docs": [k for k, d in enumerate(self.docs) if d[0] is None]}).encode()
        self.out.write(directory + len(directory).to_bytes(8, "little") + MARK)
        self.file.publish()
        return self.n_ids


def read_shard(uri: str) -> Iterator[tuple[int | None, int, bytes]]:
    """(doc_id, start within the file, ids) in file order; one segment is held at a time, and what of a document crosses it."""
    fs, path = open_fs(uri)
    with fs.open_input_file(path) as f:
        size = f.size()
        f.seek(size - 16)
        tail = f.read(16)
        if tail[8:] != MARK:
            raise ValueError(f"{uri} is no token file")
        length = int.from_bytes(tail[:8], "little")
        f.seek(size - 16 - length)
        directory = json.loads(f.read(length))
        n = directory["docs"]
        f.seek(directory["docs_at"])
        names, sizes = np.frombuffer(f.read(8 * n), "<i8").tolist(), np.frombuffer(f.read(8 * n), "<i8").tolist()
        for k in directory["null_docs"]:
            names[k] = None
        segments, held, used, start = iter(directory["segments"]), b"", 0, 0
        for name, count in zip(names, sizes, strict=True):
            if len(held) - used >= 4 * count:
                yield name, start, held[used : used + 4 * count]
                used, start = used + 4 * count, start + count
                continue
            parts, have = [held[used:]], len(held) - used
            while have < 4 * count:
                s = next(segments)
                f.seek(s["at"])
                known, offsets, words, extra = (np.frombuffer(f.read(x), kind) for x, kind in zip(s["sizes"], ("<u4", "<u4", "<u8", "<u8"), strict=True))
                parts.append(known[unpack_words(words, s["ids"], offsets.astype(np.int64), extra).astype(np.int64)].tobytes())
                have += len(parts[-1])
            held = b"".join(parts)
            yield name, start, held[: 4 * count]
            used, start = 4 * count, start + count


def write_tokens(docs: DataFrame, vocabulary: str, pattern: str, end_id: int = END_ID, text: str = "text", ident: str = "doc_id") -> DataFrame:
    """Write all documents' ids in ascending doc_id order; returns the written manifest: shard, path, n_ids, base.

    Shards are ranges of doc_id (null first, repeated rows together), in the order of ``shard``; ``base`` counts the ids of
    the shards before. A task that is run again writes the same file anew under the same name.
    """
    spark = docs.sparkSession
    folder, end = new_path(spark, "tokens"), array("I", [end_id]).tobytes()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode, shard = memory(vocabulary, pattern), TaskContext.get().partitionId()
        writer = None
        for batch in batches:
            for doc, ids in zip(batch.column(0).to_pylist(), encode.stream(v.as_py() for v in batch.column(1)), strict=True):
                writer = writer or ShardWriter(f"{folder}/{shard:06d}.ids")
                writer.add(doc, ids + end)
        if writer:
            total = writer.close()
            yield pa.RecordBatch.from_arrays([pa.array([shard], pa.int32()), pa.array([f"{folder}/{shard:06d}.ids"]), pa.array([total], pa.int64())], names=["shard", "path", "n_ids"])

    rows = docs.select(F.col(f"`{ident}`").cast("long").alias("doc_id"), F.col(f"`{text}`").cast("string").alias("text"))
    rows = rows.repartitionByRange("doc_id").sortWithinPartitions("doc_id", "text")
    manifest = write_table(rows.mapInArrow(run, "shard int, path string, n_ids long"), "shards")
    before = Window.orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)  # a row per file
    return manifest.withColumn("base", F.coalesce(F.sum("n_ids").over(before), F.lit(0)))


def read_tokens(manifest: DataFrame) -> DataFrame:
    """Per document, from the files alone: doc_id, start, n_tokens, ids_crc32."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for uri, base in zip(batch.column("path").to_pylist(), batch.column("base").to_pylist(), strict=True):
                rows = [(name, base + start, len(ids) // 4, zlib.crc32(ids)) for name, start, ids in read_shard(uri)]
                yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], pa.int64()) for i in range(4)], names=["doc_id", "start", "n_tokens", "ids_crc32"])

    shards = manifest.select("path", "base", "shard")
    return shards.repartition(max(1, manifest.count()), "shard").select("path", "base").mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long")
