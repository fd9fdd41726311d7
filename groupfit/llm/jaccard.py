"""Links between documents whose shingle sets are alike: a size-aware heavy-light join, exact for any input.

Documents with equal sets are one node. Small sets (the light side) meet by enumerated fixed-size subsets: sets with the
wanted overlap c share a subset of c shingles. Large sets (the heavy side) are met by scanning inverted lists of shingles:
two sets with the wanted overlap share one of each one's first shingles in any common order, here rarest first (shingles
that many documents have come last). Where a cost model finds enumeration cheaper than scanning, a set is small.

Lists are streamed in size order, never held. A first round checks each document against the one before it and against the
first of its size class, and a second against the hub of each list, which joins groups of near copies without their pairs;
a last round checks all pairs that share a list and are not yet connected. Candidates are thinned by an exact bound on bit sketches, then verified.
"""

from __future__ import annotations

import math
from collections.abc import Iterable, Iterator
from dataclasses import dataclass
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import components, give_back, merge_runs, run_of, write_table

#: Buckets that document frequencies are counted in (2**26: 1,024 parts of 65,536), shingles of a run, and the number of
#: frequent buckets that may be broadcast (4 bytes each, whatever the corpus): those above the mean of so many.
PARTS, PART_BUCKETS, RUN_SHINGLES, FREQUENT, LEAST_FREQUENT = 1024, 1 << 16, 1 << 20, 1 << 19, 64
#: Words that a worker remembers the hashes of.
MEMORY = 100_000
MIX = np.uint64(0x9E3779B97F4A7C15)


@dataclass(frozen=True)
class Likeness:
    """Links need ``100 * intersection >= percent * union``; shingles have ``width`` words."""

    width: int = 4
    percent: int = 85

    def overlap(self, a: int, b: int) -> int:
        """The least intersection that links sets of sizes a and b."""
        return -(-self.percent * (a + b) // (100 + self.percent))

    def least_own(self, n):
        """The least intersection that links a set of size n with any other."""
        return -(-self.percent * n // 100)


class WordHashes(dict):
    def __missing__(self, word: bytes) -> int:
        if len(self) >= MEMORY:
            self.clear()
        h = self[word] = xxhash.xxh64_intdigest(word)
        return h


def shingle_sets(texts: Iterable[str | None], width: int) -> Iterator[np.ndarray]:
    """Of each text the sorted 64-bit hashes of its distinct shingles; fewer words than ``width`` are one shingle."""
    known = WordHashes()
    for text in texts:
        words = (text or "").encode().lower().split()
        if not words:
            yield np.zeros(0, np.uint64)
        elif len(words) < width:
            yield np.array([xxhash.xxh64_intdigest(b" ".join(words), seed=len(words))], np.uint64)
        else:
            h = np.fromiter(map(known.__getitem__, words), np.uint64, len(words))
            n = len(h) - width + 1
            x = h[:n].copy()
            for k in range(1, width):
                x *= MIX
                x ^= x >> np.uint64(29)
                x += h[k : k + n]
            x *= MIX
            x ^= x >> np.uint64(32)
            x *= MIX
            x ^= x >> np.uint64(29)
            x.sort()
            yield x[np.concatenate(([True], x[1:] != x[:-1]))]


def buckets(x: np.ndarray) -> np.ndarray:
    return (x >> np.uint64(38)).astype(np.uint32)


def sketch(x: np.ndarray) -> bytes:
    """Parities of the shingles in so many bits as there are shingles, a power of two from 256 up."""
    bits = max(256, 1 << (len(x) - 1).bit_length()) if len(x) else 256
    odd = np.bincount((x & np.uint64(bits - 1)).astype(np.int64), minlength=bits) & 1
    return np.packbits(odd.astype(np.uint8)).tobytes()


def least_difference(a: bytes, b: bytes) -> int:
    """A lower bound of the symmetric difference: the larger sketch is folded, as parities add up."""
    x, y = np.frombuffer(a, np.uint8), np.frombuffer(b, np.uint8)
    while len(x) != len(y):
        if len(x) < len(y):
            x, y = y, x
        # Bit i of the smaller sketch is the parity of bits i and i + half of the larger.
        x = x[: len(x) // 2] ^ x[len(x) // 2 :]
    return int(np.bitwise_count(x ^ y).sum())


def text_rows(docs: DataFrame, ident: str, text: str) -> DataFrame:
    return docs.select(F.col(f"`{ident}`").cast("long").alias("doc_id"), F.col(f"`{text}`").cast("string").alias("text"))


def set_rows(docs: DataFrame, like: Likeness, ident: str, text: str) -> DataFrame:
    """Written rows of two kinds: a document's (doc_id, n, a, b), a and b being a fingerprint of its set; and runs of bucket
    numbers (part, run), which count in how many documents a bucket's shingles stand."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []
        names = ["doc_id", "n", "a", "b", "part", "run"]
        none = lambda n, kind: pa.nulls(n, kind)

        def flush() -> pa.RecordBatch:
            all_ = np.sort(np.concatenate(held)) if held else np.zeros(0, np.uint32)
            held.clear()
            cuts = np.searchsorted(all_ >> 16, np.arange(PARTS + 1))
            low = all_.astype("<u2")
            parts = [(p, low[cuts[p] : cuts[p + 1]].tobytes()) for p in range(PARTS) if cuts[p] < cuts[p + 1]]
            n = len(parts)
            return pa.RecordBatch.from_arrays([none(n, pa.int64()), none(n, pa.int32()), none(n, pa.int64()), none(n, pa.int64()), pa.array([p for p, _ in parts], pa.int32()), pa.array([r for _, r in parts], pa.binary())], names=names)

        waiting = 0
        for batch in batches:
            sizes, prints = [], []
            for x in shingle_sets((v.as_py() for v in batch.column(1)), like.width):
                sizes.append(len(x))
                prints.append(np.frombuffer(xxhash.xxh3_128_digest(x.tobytes()), "<i8"))
                held.append(buckets(x))
                waiting += len(x)
                if waiting >= RUN_SHINGLES:
                    yield flush()
                    waiting = 0
            both = np.array(prints, np.int64).reshape(-1, 2)
            n = len(sizes)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(sizes, pa.int32()), pa.array(both[:, 0]), pa.array(both[:, 1]), none(n, pa.int32()), none(n, pa.binary())], names=names)
        if waiting:
            yield flush()
        give_back()

    return write_table(text_rows(docs, ident, text).mapInArrow(run, "doc_id long, n int, a long, b long, part int, run binary"), "sets")


def frequent_buckets(rows: DataFrame, shingles: int) -> tuple[np.ndarray, float]:
    """(sorted numbers of frequent buckets, mean list length of a shingle in the others).

    A bucket is frequent if more documents than the mean of FREQUENT buckets have it, so there are at most that many.
    """
    least = max(LEAST_FREQUENT, shingles // FREQUENT)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def told(part: int, counts: np.ndarray) -> pa.RecordBatch:
            often = (np.flatnonzero(counts > least) + part * PART_BUCKETS).astype("<u4")
            rest = counts[counts <= least]
            return pa.RecordBatch.from_arrays([pa.array([often.tobytes()], pa.binary()), pa.array([int((rest * rest).sum())]), pa.array([int(rest.sum())])], names=["often", "squares", "total"])

        now, counts = None, None
        for batch in batches:  # in order of part, so that the counts of one part are held at a time
            for part, blob in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                if part != now:
                    if now is not None:
                        yield told(now, counts)
                    now, counts = part, np.zeros(PART_BUCKETS, np.int64)
                counts += np.bincount(np.frombuffer(blob.as_buffer(), "<u2"), minlength=PART_BUCKETS)
        if now is not None:
            yield told(now, counts)

    parts = rows.where("part is not null").select("part", "run").repartition("part").sortWithinPartitions("part")
    found = parts.mapInArrow(run, "often binary, squares long, total long").collect()
    often = np.sort(np.concatenate([np.frombuffer(r[0], "<u4") for r in found] or [np.zeros(0, np.uint32)]))
    total = sum(r[2] for r in found)
    return often, sum(r[1] for r in found) / total if total else 1.0


def light_size(like: Likeness, mean_list: float, most: int = 32) -> int:
    """The greatest size at which enumerating a set's subsets costs no more than scanning the lists of its first shingles."""
    light = 0
    for n in range(1, most):
        own = like.least_own(n)
        if sum(math.comb(n, c) for c in range(own, n + 1)) > (n - own + 1) * (1 + mean_list):
            break
        light = n
    return light


def key_rows(docs: DataFrame, like: Likeness, often: np.ndarray, light: int, ident: str, text: str) -> DataFrame:
    """Per document with shingles: doc_id, n, keys array<long>, subsets (how many of the keys are subsets), sketch."""
    shared = often.tobytes()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        numbers = np.frombuffer(shared, "<u4")
        frequent = np.zeros(PARTS * PART_BUCKETS // 8, np.uint8)  # a bit each
        np.bitwise_or.at(frequent, numbers >> 3, (1 << (numbers & 7)).astype(np.uint8))
        for batch in batches:
            sizes, offsets, keys, subsets, sketches, keep = [], [0], [], [], [], []
            for k, x in enumerate(shingle_sets((v.as_py() for v in batch.column(1)), like.width)):
                n = len(x)
                if not n:
                    continue
                own, mine = like.least_own(n), []
                if n <= light:  # subsets of every overlap that may be wanted
                    mine += [np.array([xxhash.xxh64_intdigest(x[list(c)].tobytes(), seed=size) for size in range(own, n + 1) for c in combinations(range(n), size)], np.uint64)]
                subsets.append(len(mine[0]) if mine else 0)
                if n > light or n >= like.least_own(light + 1):  # first shingles, rarest first
                    b = buckets(x)
                    often_here = (frequent[b >> 3] >> (b & 7).astype(np.uint8) & 1).astype(bool)
                    mine.append(np.concatenate((x[~often_here], x[often_here]))[: n - own + 1])
                keep.append(k)
                sizes.append(n)
                keys.append(np.concatenate(mine))
                offsets.append(offsets[-1] + len(keys[-1]))
                sketches.append(sketch(x))
            flat = np.concatenate(keys).view(np.int64) if keys else np.zeros(0, np.int64)
            lists = pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), pa.array(flat))
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(keep, pa.int64())), pa.array(sizes, pa.int32()), lists, pa.array(subsets, pa.int32()), pa.array(sketches, pa.binary())], names=["doc_id", "n", "keys", "subsets", "sketch"])
        give_back()

    return text_rows(docs, ident, text).mapInArrow(run, "doc_id long, n int, keys array<long>, subsets int, sketch binary")


def shared_lists(keys: DataFrame, like: Likeness) -> DataFrame:
    """(key, doc_id, n, pos, before, first) of the lists with two documents or more, each with the one before it in size order
    and the first of its size class. ``pos`` counts the document's first shingles before the key's. Lists are streamed from sorted
    partitions; only a row is carried from batch to batch."""
    step = math.log(100 / like.percent)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        carry = None  # the last row: key, doc, n, pos, class, first of its class, whether the list has been told before
        for batch in batches:
            if not batch.num_rows:
                continue
            key, doc, n, pos = (c.to_numpy() for c in batch.columns)
            size_class = (np.log(n) / step).astype(np.int64)
            if carry is not None:
                key, doc, n, pos, size_class = (np.concatenate(([c], x)) for c, x in zip(carry[:5], (key, doc, n, pos, size_class), strict=True))
            new_list = np.concatenate(([True], key[1:] != key[:-1]))
            new_class = new_list | np.concatenate(([True], size_class[1:] != size_class[:-1]))
            at = np.arange(len(key))
            first = doc[np.maximum.accumulate(np.where(new_class, at, 0))]
            if carry is not None:
                same = np.maximum.accumulate(new_class[1:]) if len(key) > 1 else np.zeros(0, bool)
                first[0] = carry[5]
                first[1:][~same] = carry[5]
            before = np.concatenate(([-1], doc[:-1]))
            told = ~new_list | np.concatenate((~new_list[1:], [False]))
            if carry is not None and carry[6]:
                told[0] = False
            last = len(key) - 1
            # The last row is told with the next batch, unless it follows one of its own list.
            later = bool(new_list[last]) and not (last == 0 and carry is not None and carry[6])
            carry = (key[last], doc[last], n[last], pos[last], size_class[last], first[last], not later)
            own_before = np.where(new_list, doc, before)
            rows = told
            yield pa.RecordBatch.from_arrays([pa.array(key[rows]), pa.array(doc[rows]), pa.array(n[rows].astype(np.int32)), pa.array(pos[rows].astype(np.int32)), pa.array(own_before[rows]), pa.array(first[rows])], names=["key", "doc_id", "n", "pos", "before", "first"])

    rows = keys.select(F.posexplode("keys").alias("at", "key"), "doc_id", "n", "subsets")
    rows = rows.select("key", "doc_id", "n", F.greatest(F.col("at") - F.col("subsets"), F.lit(0)).alias("pos")).repartition("key").sortWithinPartitions("key", "n", "doc_id")
    return rows.mapInArrow(run, "key long, doc_id long, n int, pos int, before long, first long")


def mixed_lists(lists: DataFrame, links: DataFrame) -> DataFrame:
    """Written (key, doc_id, n, pos, comp) of the lists that hold more than one component of the links so far."""
    found = components(links, "u", "v").withColumnRenamed("node", "doc_id")
    known = lists.select("key", "doc_id", "n", "pos").join(found, "doc_id", "left").select("key", "doc_id", "n", "pos", F.coalesce("component", "doc_id").alias("comp"))
    far = known.groupBy("key").agg(F.min("comp").alias("least"), F.max("comp").alias("most")).where("least <> most").select("key")
    return write_table(known.join(far, "key", "left_semi"), "mixed")


def hub_pairs(mixed: DataFrame) -> DataFrame:
    """(u, v): each document of a list with the list's hub, the one with fewest shingles rarer than the key."""
    hubs = mixed.groupBy("key").agg(F.min(F.struct("pos", F.col("doc_id").alias("hub"), F.col("comp").alias("hub_comp"))).alias("x")).select("key", "x.hub", "x.hub_comp")
    near = mixed.join(hubs, "key").where("comp <> hub_comp")
    return near.select(F.least("hub", "doc_id").alias("u"), F.greatest("hub", "doc_id").alias("v")).distinct()


def open_pairs(mixed: DataFrame, like: Likeness) -> DataFrame:
    """(u, v): all pairs of a list whose components differ, and whose sizes and the key's places in both may link.

    At the first key that two sets share, neither can share more than what follows: each set's size less the place. A pair
    that links passes there, so no link is lost where the same test fails at a later key.
    """
    a, b = (mixed.select("key", F.col("doc_id").alias(x), F.col("n").alias(f"n{x}"), F.col("pos").alias(f"p{x}"), F.col("comp").alias(f"c{x}")) for x in "uv")
    rest = F.least(F.col("nu") - F.col("pu"), F.col("nv") - F.col("pv"))
    fits = (F.col("u") < F.col("v")) & (F.col("cu") != F.col("cv")) & (100 * F.least("nu", "nv") >= like.percent * F.greatest("nu", "nv")) & ((100 + like.percent) * rest >= like.percent * (F.col("nu") + F.col("nv")))
    return a.join(b, "key").where(fits).select("u", "v").distinct()


def thinned(pairs: DataFrame, sketches: DataFrame, like: Likeness) -> DataFrame:
    """The pairs that an exact bound does not rule out, written."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            nu, nv = (batch.column(k).to_pylist() for k in (2, 3))
            good = [k for k, (x, y, a, b) in enumerate(zip(nu, nv, batch.column(4), batch.column(5), strict=True)) if 2 * like.overlap(x, y) <= x + y - least_difference(a.as_buffer(), b.as_buffer())]
            yield batch.select([0, 1]).take(pa.array(good, pa.int64()))

    u, v = (sketches.select(F.col("doc_id").alias(x), F.col("n").alias(f"n{x}"), F.col("sketch").alias(f"s{x}")) for x in "uv")
    both = pairs.join(u, "u").join(v, "v").where(100 * F.least("nu", "nv") >= like.percent * F.greatest("nu", "nv")).select("u", "v", "nu", "nv", "su", "sv")
    return write_table(both.mapInArrow(run, "u long, v long"), "candidates")


def verified(pairs: DataFrame, docs: DataFrame, like: Likeness, ident: str, text: str) -> DataFrame:
    """The pairs that link, written: the sets of the documents in them are made anew from the texts."""
    wanted = pairs.select(F.col("u").alias("doc_id")).union(pairs.select(F.col("v").alias("doc_id"))).distinct()

    def sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [x.tobytes() for x in shingle_sets((v.as_py() for v in batch.column(1)), like.width)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(found, pa.binary())], names=["doc_id", "items"])

    def check(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            good = []
            for k in range(batch.num_rows):
                x, y = (np.frombuffer(batch.column(c)[k].as_buffer(), np.uint64) for c in (2, 3))
                both = x[np.minimum(np.searchsorted(x, y), len(x) - 1)] == y
                if int(both.sum()) >= like.overlap(len(x), len(y)):
                    good.append(k)
            yield batch.select([0, 1]).take(pa.array(good, pa.int64()))

    known = write_table(text_rows(docs, ident, text).join(wanted, "doc_id", "left_semi").mapInArrow(sets, "doc_id long, items binary").dropDuplicates(["doc_id"]), "items")
    u, v = (known.select(F.col("doc_id").alias(x), F.col("items").alias(f"i{x}")) for x in "uv")
    both = pairs.join(u, "u").join(v, "v").select("u", "v", "iu", "iv")
    return write_table(both.mapInArrow(check, "u long, v long"), "links")


def _link(docs: DataFrame, like: Likeness, text: str, ident: str) -> DataFrame:
    """``link_documents`` where a doc_id has one text."""
    rows = set_rows(docs, like, ident, text)
    each = rows.where("part is null").select("doc_id", "n", "a", "b")
    total = each.agg(F.sum(F.col("n").cast("long"))).first()[0] or 0
    often, mean_list = frequent_buckets(rows, total)
    light = light_size(like, mean_list)
    # Equal sets are one node, the least identifier's.
    nodes = each.where("n > 0 and doc_id is not null").withColumnRenamed("n", "size").withColumn("run", run_of("doc_id"))
    same = write_table(merge_runs(nodes, ["a", "b", "size"], F.col("doc_id")).select("doc_id", F.col("best").alias("node")), "nodes")
    first = same.where("doc_id = node").select("doc_id").distinct()
    keys = key_rows(docs, like, often, light, ident, text).where("doc_id is not null").join(first, "doc_id", "left_semi")
    keys = write_table(keys, "keys").dropDuplicates(["doc_id"])
    sketches = keys.select("doc_id", "n", "sketch")
    lists = write_table(shared_lists(keys, like), "lists")
    near = lists.select(F.col("before").alias("x"), F.col("doc_id").alias("y")).union(lists.select(F.col("first").alias("x"), F.col("doc_id").alias("y"))).where("x <> y")
    pairs = near.select(F.least("x", "y").alias("u"), F.greatest("x", "y").alias("v")).distinct()
    links = verified(thinned(pairs, sketches, like), docs, like, ident, text)
    mixed = mixed_lists(lists, links)
    links = links.union(verified(thinned(hub_pairs(mixed), sketches, like), docs, like, ident, text))
    mixed = mixed_lists(mixed, links)
    links = links.union(verified(thinned(open_pairs(mixed, like), sketches, like), docs, like, ident, text))
    # Copies of a node follow its component, so only nodes need the graph.
    found = components(links, "u", "v")
    labels = same.join(found, same["node"] == found["node"], "left").select(same["doc_id"].alias("_id"), F.coalesce("component", same["node"]).alias("_component")).groupBy("_id").agg(F.min("_component").alias("_component"))
    out = each.join(labels, each["doc_id"] == labels["_id"], "left")
    return out.select("doc_id", F.col("n").cast("long").alias("n_shingles"), F.coalesce("_component", "doc_id").alias("component_id"))


def names_repeat(docs: DataFrame, text: str, ident: str) -> bool:
    """Whether any doc_id stands for different texts."""
    h = F.xxhash64(F.coalesce(F.col(f"`{text}`"), F.lit("")))
    return not docs.where(F.col(f"`{ident}`").isNotNull()).groupBy(F.col(f"`{ident}`")).agg(F.min(h).alias("low"), F.max(h).alias("high")).where("low <> high").limit(1).isEmpty()


def with_nodes(docs: DataFrame, text: str, ident: str) -> DataFrame:
    """docs with ``_node``, a number of doc_id and text together; null where doc_id is."""
    return docs.withColumn("_node", F.when(F.col(f"`{ident}`").isNotNull(), F.xxhash64(F.col(f"`{ident}`"), F.coalesce(F.col(f"`{text}`"), F.lit("")))))


def named(nodes: DataFrame, found: DataFrame, ident: str) -> tuple[DataFrame, DataFrame]:
    """((_node, name, n_shingles, _part) of each node, (_part, least: the least name and node) of each component)."""
    names = nodes.where("_node is not null").select("_node", F.col(f"`{ident}`").cast("long").alias("name")).distinct()
    each = found.where("doc_id is not null").select(F.col("doc_id").alias("_node"), "n_shingles", F.col("component_id").alias("_part")).distinct().join(names, "_node")
    return each, each.groupBy("_part").agg(F.min(F.struct("name", "_node")).alias("least"))


def link_documents(docs: DataFrame, like: Likeness = Likeness(), text: str = "text", ident: str = "doc_id") -> DataFrame:
    """Per row: doc_id, n_shingles, component_id (the least doc_id that links reach).

    Null texts and texts without words have no shingles and link with nothing. Rows with a null doc_id stand alone and have a
    null component. Rows that repeat a doc_id and its text are one node of the graph; rows that share a doc_id but differ in text
    are nodes of their own. Other columns are not read; an empty table gives no rows. There is no cap on lists or candidates.
    """
    if not names_repeat(docs, text, ident):
        return _link(docs, like, text, ident)
    nodes = with_nodes(docs, text, ident)
    found = write_table(_link(nodes, like, text, "_node"), "named")
    each, least = named(nodes, found, ident)
    labels = each.join(least, "_part").select("_node", "name", F.col("least.name").alias("component_id"))
    return found.withColumnRenamed("doc_id", "_node").drop("component_id").join(labels, "_node", "left").select(F.col("name").alias("doc_id"), "n_shingles", "component_id")


def keep_one_each(docs: DataFrame, like: Likeness = Likeness(), text: str = "text", ident: str = "doc_id") -> DataFrame:
    """The rows of docs that stand alone or are the least of their component (by doc_id, then text), with all their columns."""
    if names_repeat(docs, text, ident):
        nodes = with_nodes(docs, text, ident)
        each, least = named(nodes, write_table(_link(nodes, like, text, "_node"), "named"), ident)
        gone = each.join(least, "_part").where("_node <> least._node").select(F.col("_node").alias("_gone"))
        return nodes.join(gone, F.col("_node") == F.col("_gone"), "left_anti").drop("_node")
    found = _link(docs, like, text, ident).where("doc_id is not null and component_id <> doc_id").select(F.col("doc_id").alias("_gone")).distinct()
    return docs.join(found, F.col(f"`{ident}`") == F.col("_gone"), "left_anti")
