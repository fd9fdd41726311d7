"""Byte-level BPE by tree reduction: halves are encoded, neighbours joined at their seam."""

from __future__ import annotations

import base64
import hashlib
import re
from collections.abc import Iterator
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Code points of a leaf, and of the first window at a seam.
LEAF, SEAM = 64, 16

#: Between these two characters every match of the pattern ends, whatever stands before or after, and the next begins.
STABLE = re.compile(r"(?<=[\w!-~])(?=[ \n])")


class TreeBPE:
    """encode(text) equals a left-to-right encoding; ``leaf(text)`` encodes a short text, ``tokens[i]`` is id i's bytes."""

    def __init__(self, leaf, tokens: dict[int, bytes], leaf_size: int = LEAF, seam: int = SEAM):
        self.leaf, self.tokens, self.leaf_size, self.seam = leaf, tokens, leaf_size, seam

    def encode(self, text: str) -> list[int]:
        return self._span(text, 0, len(text))

    def _span(self, text: str, lo: int, hi: int) -> list[int]:
        if hi - lo <= self.leaf_size:
            return self.leaf(text[lo:hi])
        mid = (lo + hi) // 2
        return self._join(text, lo, mid, hi, self._span(text, lo, mid), self._span(text, mid, hi))

    def _join(self, text: str, lo: int, mid: int, hi: int, left: list[int], right: list[int]) -> list[int]:
        """The ids of text[lo:hi] from those of its halves.

        The window at the seam grows until it holds a stable cut on either side, or ends with the span. Ids outside the
        cuts are the same with any neighbour, so only those between them are made anew.
        """
        size = self.seam
        while True:
            start, stop = max(lo, mid - size), min(hi, mid + size)
            # A cut needs the character before it, which must belong to the same half.
            before = [m.start() for m in STABLE.finditer(text, start, mid) if m.start() > start]
            after = next((m.start() for m in STABLE.finditer(text, mid, stop) if m.start() > mid), None)
            if (before or start == lo) and (after is not None or stop == hi):
                break
            size *= 4
        a, b = before[-1] if before else lo, hi if after is None else after
        keep, skip = len(left) - len(self.leaf(text[a:mid])), len(self.leaf(text[mid:b]))
        return left[:keep] + self.leaf(text[a:b]) + right[skip:]

    def decode(self, ids: list[int]) -> bytes:
        """Bytes of the halves, concatenated up the tree."""
        if len(ids) <= self.leaf_size:
            return b"".join(map(self.tokens.__getitem__, ids))
        mid = len(ids) // 2
        return self.decode(ids[:mid]) + self.decode(ids[mid:])


@lru_cache(maxsize=4)
def load(ranks_path: str, pattern: str) -> TreeBPE:
    import tiktoken

    with open(ranks_path, "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    own = tiktoken.Encoding("ranks", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})
    return TreeBPE(own.encode_ordinary, {i: b for b, i in ranks.items()})


def encode_digests(docs: DataFrame, ranks_path: str, pattern: str, text: str = "text", ident: str = "doc_id") -> DataFrame:
    """Per row: doc_id, n_tokens, ids_sha256, decoded_sha256.

    Null texts are empty, and so is the list of their ids; repeated rows are encoded each; other columns are not read; an
    empty table gives an empty result. A text is encoded whole, in one task, by a tree whose depth grows with its logarithm.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = load(ranks_path, pattern)
        digits = {i: str(i) for i in bpe.tokens}
        for batch in batches:
            counts, ids_sha, decoded_sha = [], [], []
            for value in batch.column(1):
                ids = bpe.encode(value.as_py() or "")
                counts.append(len(ids))
                ids_sha.append(hashlib.sha256(",".join(map(digits.__getitem__, ids)).encode()).hexdigest())
                decoded_sha.append(hashlib.sha256(bpe.decode(ids)).hexdigest())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(counts, pa.int64()), pa.array(ids_sha, pa.string()), pa.array(decoded_sha, pa.string())], names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return docs.select(F.col(f"`{ident}`").cast("long").alias("doc_id"), F.col(f"`{text}`").cast("string").alias("text")).mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")


def encode_ids(docs: DataFrame, ranks_path: str, pattern: str, text: str = "text", ident: str = "doc_id") -> DataFrame:
    """Per row: doc_id, ids array<int>; the operator's own output. Nulls, repeats and other columns as in encode_digests."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = load(ranks_path, pattern)
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([bpe.encode(v.as_py() or "") for v in batch.column(1)], pa.list_(pa.int32()))], names=["doc_id", "ids"])

    return docs.select(F.col(f"`{ident}`").cast("long").alias("doc_id"), F.col(f"`{text}`").cast("string").alias("text")).mapInArrow(run, "doc_id long, ids array<int>")
