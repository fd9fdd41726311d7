"""WARC records in ZIP packages: stored members, an index beside them, and a reader that fetches ranges only.

A package has ``archive/data.warc.gz``, whose records are a gzip member each, ``indexes/index.cdxj``, a list of pages and a
manifest with the digests of the other members, all stored. The reader parses the end records, the central directory and
their ZIP64 forms itself, takes any archive members that the stored indexes name, and never extracts a member.
"""

from __future__ import annotations

import base64
import hashlib
import json
import struct
import zipfile
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import merge_runs, new_path, run_of, write_table
from .files import NewFile, open_fs

#: Bytes of records after which a package is closed, and bytes that one range read asks for at least.
PACKAGE_BYTES, READ_BYTES = 64 << 20, 4 << 20
DATA, INDEX, PAGES, MANIFEST = "archive/data.warc.gz", "indexes/index.cdxj", "pages/pages.jsonl", "datapackage.json"
DATE, STAMP = "2024-01-01T00:00:00Z", "20240101000000"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"


def name_of(page_id: int | None) -> str:
    return f"<urn:page:{'none' if page_id is None else page_id}>"


def page_of(name: str | None) -> int | None:
    inner = (name or "").removeprefix("<urn:page:").removesuffix(">")
    return None if inner in ("", "none") else int(inner)


def target(url: str) -> str:
    """A URL as it stands in a header: only what would end the header's line is escaped."""
    return url.replace("\r", "%0D").replace("\n", "%0A")


def sort_key(url: str | None) -> str:
    """The key of an index line: host labels from the last to the first, then the rest; ``-`` for no URL."""
    if not url:
        return "-"
    _, found, rest = target(url).replace(" ", "%20").partition("://")
    if not found:
        return target(url).replace(" ", "%20")
    stop = next((k for k, c in enumerate(rest) if c in "/?#"), len(rest))
    host = rest[:stop].lower().removeprefix("www.")
    return f"{','.join(reversed(host.split('.')))}){rest[stop:].partition('#')[0] or '/'}"


def record(page_id: int | None, url: str | None, payload: bytes, refers_to: tuple[int | None] | None) -> bytes:
    """A response, or with ``refers_to`` a revisit, whose block has the HTTP head alone."""
    digest = base64.b32encode(hashlib.sha1(payload).digest()).decode()
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = http if refers_to else http + payload
    head = ["WARC/1.1", f"WARC-Type: {'revisit' if refers_to else 'response'}", f"WARC-Record-ID: {name_of(page_id)}", f"WARC-Date: {DATE}"]
    if url is not None:
        head.append("WARC-Target-URI: " + target(url))
    if refers_to:
        head += [f"WARC-Refers-To: {name_of(refers_to[0])}", f"WARC-Profile: {PROFILE}"]
    head += [f"WARC-Payload-Digest: sha1:{digest}", "Content-Type: application/http;msgtype=response", f"Content-Length: {len(block)}"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


@dataclass
class Record:
    page_id: int | None
    url: str | None
    kind: str
    refers_to: int | None
    payload_bytes: int
    digest: str
    payload: bytes | None


def parse_record(packed: bytes) -> Record:
    raw = zlib.decompress(packed, 31)
    head, _, rest = raw.partition(b"\r\n\r\n")
    lines = head.decode().split("\r\n")
    if not lines[0].startswith("WARC/"):
        raise ValueError("no WARC record")
    fields = {k.lower(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:])}
    block = rest[: int(fields["content-length"])]
    if rest[len(block) :] != b"\r\n\r\n":
        raise ValueError("a WARC record has the wrong length")
    http, _, payload = block.partition(b"\r\n\r\n")
    size = next(int(x.split(b":")[1]) for x in http.split(b"\r\n") if x.lower().startswith(b"content-length:"))
    digest, kind = fields["warc-payload-digest"].removeprefix("sha1:"), fields["warc-type"]
    if kind == "response" and (len(payload) != size or base64.b32encode(hashlib.sha1(payload).digest()).decode() != digest):
        raise ValueError("a payload does not match its digest")
    return Record(page_of(fields["warc-record-id"]), fields.get("warc-target-uri"), kind, page_of(fields.get("warc-refers-to")), size, digest, payload if kind == "response" else None)


class PackageWriter:
    """Adds records to one ZIP package, whose members are stored.

    Index lines are held until the package is closed, to be sorted: as many as PACKAGE_BYTES of records have.
    """

    def __init__(self, uri: str):
        self.file = NewFile(uri)
        self.zip = zipfile.ZipFile(self.file.out, "w", zipfile.ZIP_STORED, allowZip64=True)
        self.data = self.zip.open(zipfile.ZipInfo(DATA, (2024, 1, 1, 0, 0, 0)), "w", force_zip64=True)
        self.lines: list[str] = []
        self.pages = [json.dumps({"format": "json-pages-1.0", "id": "pages", "title": "Pages"})]
        self.at, self.sum = 0, hashlib.sha256()

    def add(self, page_id: int | None, url: str | None, raw: bytes, revisit: bool, digest: bytes) -> None:
        squeeze = zlib.compressobj(1, zlib.DEFLATED, 31)
        raw = squeeze.compress(raw) + squeeze.flush()
        self.data.write(raw)
        self.sum.update(raw)
        link = "" if url is None else target(url)
        told = {"url": link, "mime": "warc/revisit" if revisit else "text/html", "status": "200", "digest": f"sha1:{base64.b32encode(digest).decode()}", "length": str(len(raw)), "offset": str(self.at), "filename": DATA.partition("/")[2]}
        self.lines.append(f"{sort_key(url)} {STAMP} {json.dumps(told, ensure_ascii=False)}")
        if not revisit:
            self.pages.append(json.dumps({"id": name_of(page_id), "url": link, "ts": DATE}, ensure_ascii=False))
        self.at += len(raw)

    def close(self) -> None:
        self.data.close()
        made = [(DATA, self.at, self.sum.hexdigest())]
        for name, lines in ((INDEX, sorted(self.lines)), (PAGES, self.pages)):
            body = "".join(f"{x}\n" for x in lines).encode()
            self.zip.writestr(zipfile.ZipInfo(name, (2024, 1, 1, 0, 0, 0)), body)
            made.append((name, len(body), hashlib.sha256(body).hexdigest()))
        told = {"profile": "data-package", "wacz_version": "1.1.1", "created": DATE, "resources": [{"name": n.rpartition("/")[2], "path": n, "bytes": size, "hash": f"sha256:{h}"} for n, size, h in made]}
        self.zip.writestr(zipfile.ZipInfo(MANIFEST, (2024, 1, 1, 0, 0, 0)), json.dumps(told))
        self.zip.close()
        self.file.publish()


class Package:
    """A ZIP file by its directories alone: ``members`` maps names to (method, size, offset of the local header)."""

    def __init__(self, file: object):
        self.file = file
        self.size = file.size()
        tail_at = max(0, self.size - 65_557)
        tail = self.range(tail_at, self.size - tail_at)
        k = tail.rfind(b"PK\x05\x06")
        if k < 0:
            raise ValueError("no ZIP end record")
        _, _, _, count, size, at = struct.unpack("<HHHHII", tail[k + 4 : k + 20])
        if count == 0xFFFF or size == 0xFFFFFFFF or at == 0xFFFFFFFF:
            locator = self.range(tail_at + k - 20, 20)
            if locator[:4] != b"PK\x06\x07":
                raise ValueError("no ZIP64 locator")
            end = self.range(struct.unpack("<Q", locator[8:16])[0], 56)
            if end[:4] != b"PK\x06\x06":
                raise ValueError("no ZIP64 end record")
            count, size, at = struct.unpack("<QQQ", end[32:56])
        self.members: dict[str, tuple[int, int, int]] = {}
        directory, p = self.range(at, size), 0
        for _ in range(count):
            if directory[p : p + 4] != b"PK\x01\x02":
                raise ValueError("a broken ZIP directory")
            method, packed, full = struct.unpack("<H8xII", directory[p + 10 : p + 28])[0:3]
            n_name, n_extra, n_note = struct.unpack("<HHH", directory[p + 28 : p + 34])
            local = struct.unpack("<I", directory[p + 42 : p + 46])[0]
            name = directory[p + 46 : p + 46 + n_name].decode()
            extra = directory[p + 46 + n_name : p + 46 + n_name + n_extra]
            while len(extra) >= 4:
                kind, length = struct.unpack("<HH", extra[:4])
                if kind == 1:  # ZIP64: those of the three that do not fit, in this order
                    wide = iter(struct.unpack(f"<{length // 8}Q", extra[4 : 4 + length // 8 * 8]))
                    full = next(wide) if full == 0xFFFFFFFF else full
                    packed = next(wide) if packed == 0xFFFFFFFF else packed
                    local = next(wide) if local == 0xFFFFFFFF else local
                extra = extra[4 + length :]
            self.members[name] = (method, packed, local)
            p += 46 + n_name + n_extra + n_note

    def range(self, at: int, length: int) -> bytes:
        self.file.seek(at)
        return self.file.read(length)

    def data_start(self, name: str) -> int:
        """Where a stored member's bytes begin."""
        method, _, local = self.members[name]
        if method:
            raise ValueError(f"{name} is compressed, so it cannot be read in ranges")
        head = self.range(local, 30)
        if head[:4] != b"PK\x03\x04":
            raise ValueError("a broken ZIP member")
        return local + 30 + sum(struct.unpack("<HH", head[26:30]))

    def index(self) -> dict[str, list[dict]]:
        """Lines of all stored indexes by the archive member that they point to, in the order of their offsets."""
        found: dict[str, list[dict]] = {}
        for name in sorted(n for n in self.members if n.startswith("indexes/") and n.endswith((".cdxj", ".cdx"))):
            for line in self.range(self.data_start(name), self.members[name][1]).decode().splitlines():
                told = json.loads(line[line.index("{") :]) | {"key": line.split(" ", 1)[0]}
                member = f"archive/{told['filename']}"
                if member not in self.members:
                    raise ValueError(f"an index names {member}, which is not in the package")
                found.setdefault(member, []).append(told | {"offset": int(told["offset"]), "length": int(told["length"])})
        for lines in found.values():
            lines.sort(key=lambda x: x["offset"])
        return found

    def records(self) -> Iterator[Record]:
        """All records, by the indexes, with range reads that neighbours share."""
        for member, lines in sorted(self.index().items()):
            start, size = self.data_start(member), self.members[member][1]
            held, at = b"", 0
            for x in lines:
                if not at <= x["offset"] <= x["offset"] + x["length"] <= at + len(held):
                    at = x["offset"]
                    held = self.range(start + at, min(max(READ_BYTES, x["length"]), size - at))
                yield parse_record(held[x["offset"] - at : x["offset"] - at + x["length"]])

    def find(self, url: str) -> Iterator[Record]:
        """The records of one URL, each by a range read of its own."""
        key = sort_key(url)
        for member, lines in sorted(self.index().items()):
            for x in lines:
                if x["key"] == key and x["url"] == target(url):
                    yield parse_record(self.range(self.data_start(member) + x["offset"], x["length"]))


def revisits(pages: DataFrame, least: int, ident: str, html: str) -> DataFrame:
    """(page_id, digest, refers_to) of pages that repeat the payload of a page with a smaller identifier."""
    payload = F.coalesce(F.col(f"`{html}`"), F.lit(""))
    rows = pages.select(F.col(f"`{ident}`").cast("long").alias("page_id"), F.unhex(F.sha1(payload)).alias("digest"), F.octet_length(payload).alias("size"), F.monotonically_increasing_id().alias("row"))
    rows = write_table(rows.where(F.col("size") >= least), "payloads").withColumn("run", run_of("row"))
    best = F.struct(F.col("page_id").isNull().alias("none"), F.col("page_id").alias("id"), F.col("row").alias("row"))
    merged = merge_runs(rows, ["digest", "size"], best).where("n > 1 and row <> best.row")
    # Of rows that repeat an identifier as well, one may be the response itself: the writer tells them apart.
    return merged.select("page_id", "digest", F.struct(F.col("best.id").alias("id"), F.col("page_id").eqNullSafe(F.col("best.id")).alias("own")).alias("refers_to")).distinct()


def write_archives(pages: DataFrame, least: int = 0, ident: str = "page_id", url: str = "url", html: str = "html") -> DataFrame:
    """Write a record per row to packages in the shared folder; returns the written manifest: path, n_records.

    Null html is an empty payload, a null url gives no target header, null identifiers come last among equal payloads.
    Payloads of at least ``least`` bytes that equal that of a smaller page_id are revisits. Rows that repeat identifier and
    payload: the first is the response, the others revisit it. Other columns are not read.
    """
    spark = pages.sparkSession
    folder = new_path(spark, "warc")
    payload = F.coalesce(F.col(f"`{html}`"), F.lit(""))
    rows = pages.select(F.col(f"`{ident}`").cast("long").alias("page_id"), F.col(f"`{url}`").cast("string").alias("url"), payload.alias("html"), F.unhex(F.sha1(payload)).alias("digest"))
    again = revisits(pages, least, ident, html).select(F.col("page_id").alias("_id"), F.col("digest").alias("_digest"), "refers_to")
    rows = rows.join(again.hint("merge"), F.col("page_id").eqNullSafe(F.col("_id")) & (F.col("digest") == F.col("_digest")), "left")
    rows = rows.select("page_id", "url", "html", "digest", "refers_to").sortWithinPartitions("page_id", "digest", "url")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, writer, made, last = TaskContext.get().partitionId(), None, [], None

        def close() -> None:
            nonlocal writer
            if writer:
                writer.close()
            writer = None

        for batch in batches:
            for page, link, text, digest, refers in zip(*(batch.column(k).to_pylist() for k in range(5)), strict=True):
                if writer is None:
                    made.append([f"{folder}/{part:06d}-{len(made):05d}.wacz", 0])
                    writer = PackageWriter(made[-1][0])
                first = last != (page, digest)
                last = (page, digest)
                to = None if refers is None or (refers["own"] and first) else (refers["id"],)
                writer.add(page, link, record(page, link, text.encode(), to), to is not None, digest)
                made[-1][1] += 1
                if writer.at >= PACKAGE_BYTES:
                    close()
        close()
        yield pa.RecordBatch.from_arrays([pa.array([m[0] for m in made], pa.string()), pa.array([m[1] for m in made], pa.int64())], names=["path", "n_records"])

    return write_table(rows.mapInArrow(run, "path string, n_records long"), "packages")


def read_archives(manifest: DataFrame) -> DataFrame:
    """Per record, from the packages alone: page_id, payload_bytes, payload_digest, record_type, refers_to."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64())
        for batch in batches:
            for uri in batch.column(0).to_pylist():
                fs, path = open_fs(uri)
                with fs.open_input_file(path) as f:
                    rows = [(r.page_id, r.payload_bytes, r.digest, r.kind, r.refers_to) for r in Package(f).records()]
                yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], k) for i, k in enumerate(kinds)], names=["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to"])

    return manifest.select("path").repartition(max(1, manifest.count()), "path").mapInArrow(run, "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long")
