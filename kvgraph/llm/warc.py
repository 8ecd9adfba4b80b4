"""WARC archives with a two-level capture index.

Tasks write one gzip member a record into archives in the shared folder. Pages whose payloads are equal keep
one response (the least page id); the others are revisit records that refer to it. The index sorts
reversed-host URL keys into compressed blocks of lines; each index part ends in a sparse directory of its
blocks, and a small table has one row a part. A lookup binary-searches the parts, then one part's directory,
and reads one block and the records by byte ranges. Files are opened through pyarrow's file systems, in a
folder that all executors and the driver see; a file belongs to one task attempt, and only those that a
finished attempt reported are ever read, so lost executors and repeated tasks do no harm.

Defined cases: null html is an empty payload, equal to other empty ones; a null url has the empty key; rows
repeated with page id and payload are each a record, all responses if they are the first; a null page id is
less than none (it is the first only where all are null); an empty table gives no archive and an empty index;
other columns are ignored, whatever their names.
"""

from __future__ import annotations

import base64
import bisect
import gzip
import hashlib
import json
from collections.abc import Iterator
from urllib.parse import quote, urlsplit

import pyarrow as pa
from pyarrow import fs
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import fresh_path, stage

REVISIT = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
SAFE = "%/:?#[]@!$&'()*+,;=-._~"
ENTRIES = "key string, page_id long, url string, file string, offset long, length long, digest string, kind string, refers_to long"
PARTS = "file string, first_key string, last_key string, directory_offset long, directory_length long, blocks long, records long"


def url_key(url: str | None) -> str:
    """The host's labels reversed, then path and query: https://www.Example.com:443/a?b is com,example,www)/a?b."""
    if not url:
        return ""
    try:
        parts = urlsplit(url.strip())
        host, port = (parts.hostname or "").rstrip("."), parts.port
    except ValueError:
        return quote(url, safe=SAFE)
    at = ",".join(reversed(host.split("."))) + (f":{port}" if port and port not in (80, 443) else "")
    return f"{at}){quote(parts.path or '/', safe=SAFE)}" + (f"?{quote(parts.query, safe=SAFE)}" if parts.query else "")


def base32_sha1(data: bytes) -> str:
    return base64.b32encode(hashlib.sha1(data).digest()).decode()


def opened(root: str) -> tuple[fs.FileSystem, str]:
    return fs.FileSystem.from_uri(root)


def record(page_id: int | None, url: str | None, payload: bytes, digest: str, refers_to: int | None, revisit: bool, date: str) -> bytes:
    """One record, as a gzip member. A revisit has the HTTP header of the full payload, but not the payload."""
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = http if revisit else http + payload
    head = ["WARC/1.1", f"WARC-Type: {'revisit' if revisit else 'response'}", f"WARC-Record-ID: <urn:x-page:{page_id}>", f"WARC-Date: {date}", f"WARC-Target-URI: {quote(url or 'urn:x-none:', safe=SAFE)}", f"WARC-Payload-Digest: sha1:{digest}"]
    if revisit:
        head += [f"WARC-Profile: {REVISIT}", f"WARC-Refers-To: <urn:x-page:{refers_to}>"]
    head += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}"]
    return gzip.compress("\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n", 6, mtime=0)


def parse(member: bytes) -> tuple[dict[str, str], dict[str, str], bytes]:
    """The record's header, its HTTP header, and its payload (empty for a revisit)."""
    raw = gzip.decompress(member)
    head, _, rest = raw.partition(b"\r\n\r\n")
    fields = dict(line.split(": ", 1) for line in head.decode().split("\r\n")[1:])
    block = rest[: int(fields["Content-Length"])]
    http, _, payload = block.partition(b"\r\n\r\n")
    return fields, dict(line.split(": ", 1) for line in http.decode().split("\r\n")[1:]), payload


def decide(pages: DataFrame, least_bytes: int = 0) -> DataFrame:
    """pages (page_id, url, html) with their sha1, and first: the page that is response for their payload."""
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), "url", F.coalesce("html", F.lit("")).alias("html"))
    rows = rows.withColumn("sha1", F.sha1(F.col("html").cast("binary")))
    narrow = rows.select("page_id", "sha1", F.octet_length("html").alias("bytes"))
    first = narrow.groupBy("sha1", "bytes").agg(F.min("page_id").alias("first"))
    decided = narrow.distinct().join(first, ["sha1", "bytes"]).select(F.col("page_id").alias("p"), F.col("sha1").alias("s"), F.when(F.col("bytes") >= least_bytes, F.col("first")).otherwise(F.col("page_id")).alias("first"))
    # Whole payloads move once, by page and not by payload: a hot payload stays spread.
    return rows.join(decided, rows.page_id.eqNullSafe(decided.p) & (rows.sha1 == decided.s)).select("page_id", "url", "html", "first")


def write_archives(pages: DataFrame, root: str, least_bytes: int = 0, date: str = "2024-01-01T00:00:00Z", roll: int = 1 << 30) -> DataFrame:
    """Write a record per page; the entries of all records, staged: ENTRIES."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        system, base = opened(root)
        task, nth, out, name, at = TaskContext.get(), 0, None, "", 0
        try:
            for b in batches:
                found = []
                for page_id, url, html, first in zip(*(b.column(k).to_pylist() for k in range(4)), strict=True):
                    if out is None or at >= roll:
                        if out is not None:
                            out.close()
                        name, at = f"{task.partitionId():06d}-{task.taskAttemptId()}-{nth}.warc.gz", 0
                        system.create_dir(base, recursive=True)
                        out, nth = system.open_output_stream(f"{base}/{name}", compression=None), nth + 1
                    payload = html.encode()
                    digest, revisit = base32_sha1(payload), page_id != first
                    member = record(page_id, url, payload, digest, first, revisit, date)
                    out.write(member)
                    found.append((url_key(url), page_id, url, name, at, len(member), digest, "revisit" if revisit else "response", first if revisit else None))
                    at += len(member)
                kinds = (pa.string(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64())
                cols = [pa.array(c, k) for c, k in zip(zip(*found, strict=True) if found else [[]] * 9, kinds, strict=True)]
                yield pa.RecordBatch.from_arrays(cols, ["key", "page_id", "url", "file", "offset", "length", "digest", "kind", "refers_to"])
        finally:
            if out is not None:
                out.close()

    return stage(decide(pages, least_bytes).mapInArrow(run, ENTRIES), "entries")


def write_index(entries: DataFrame, root: str, lines: int = 512) -> DataFrame:
    """Sort entries into compressed blocks in the shared folder; one row a part, staged: PARTS."""
    n = int(entries.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    dealt = entries.repartitionByRange(n, "key", "page_id").sortWithinPartitions("key", "page_id")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        system, base = opened(root)
        task, out, name, at, records = TaskContext.get(), None, "", 0, 0
        blocks: list[dict] = []
        held: list[dict] = []

        def flush() -> None:
            nonlocal at
            if held:
                packed = gzip.compress("\n".join(json.dumps(x) for x in held).encode(), 6, mtime=0)
                out.write(packed)
                blocks.append({"first": held[0]["key"], "last": held[-1]["key"], "offset": at, "length": len(packed), "n": len(held)})
                at += len(packed)
                held.clear()

        for b in batches:
            for row in b.to_pylist():
                if out is None:
                    name = f"index-{task.partitionId():06d}-{task.taskAttemptId()}.gz"
                    system.create_dir(base, recursive=True)
                    out = system.open_output_stream(f"{base}/{name}", compression=None)
                held.append(row)
                records += 1
                if len(held) >= lines:
                    flush()
        if out is None:
            return
        flush()
        packed = gzip.compress(json.dumps(blocks).encode(), 6, mtime=0)
        out.write(packed)
        out.close()
        yield pa.RecordBatch.from_pylist([{"file": name, "first_key": blocks[0]["first"], "last_key": blocks[-1]["last"], "directory_offset": at, "directory_length": len(packed), "blocks": len(blocks), "records": records}])

    return stage(dealt.mapInArrow(run, PARTS), "parts")


class Reader:
    """Range reads of the archives and index under a folder; keeps a bounded number of files open."""

    def __init__(self, root: str, most: int = 64):
        self.system, self.base = opened(root)
        self.most, self.files = most, {}

    def bytes(self, name: str, offset: int, length: int) -> bytes:
        if name not in self.files:
            if len(self.files) >= self.most:
                self.files.pop(next(iter(self.files))).close()
            self.files[name] = self.system.open_input_file(f"{self.base}/{name}")
        return self.files[name].read_at(length, offset)

    def directory(self, part) -> list[dict]:
        return json.loads(gzip.decompress(self.bytes(part["file"], part["directory_offset"], part["directory_length"])))

    def block(self, file: str, offset: int, length: int) -> list[dict]:
        return [json.loads(x) for x in gzip.decompress(self.bytes(file, offset, length)).split(b"\n")]


def lookup(parts: list, root: str, url: str) -> list[dict]:
    """The captures of one url, least page id first: binary searches over parts, then blocks, then lines.

    parts are the rows of the parts' table, sorted by first_key (one row an index file).
    """
    key, reader, found = url_key(url).encode(), Reader(root), []
    p = max(0, bisect.bisect_left(parts, key, key=lambda r: r["last_key"].encode()))
    while p < len(parts) and parts[p]["first_key"].encode() <= key:
        blocks = reader.directory(parts[p])
        b = bisect.bisect_left(blocks, key, key=lambda x: x["last"].encode())
        while b < len(blocks) and blocks[b]["first"].encode() <= key:
            lines = reader.block(parts[p]["file"], blocks[b]["offset"], blocks[b]["length"])
            i = bisect.bisect_left(lines, key, key=lambda x: x["key"].encode())
            while i < len(lines) and lines[i]["key"].encode() == key:
                found.append(lines[i] | {"payload": parse(reader.bytes(lines[i]["file"], lines[i]["offset"], lines[i]["length"]))[2]})
                i += 1
            b += 1
        p += 1
    return found


def read_archives(parts: DataFrame, root: str) -> DataFrame:
    """Every record, read back through the index: page_id, payload_bytes, payload_digest, record_type, refers_to."""
    spark = parts.sparkSession

    def listed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        reader = Reader(root)
        for b in batches:
            rows = [(p["file"], x["offset"], x["length"]) for p in b.to_pylist() for x in reader.directory(p)]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True) if rows else [[]] * 3, (pa.string(), pa.int64(), pa.int64()), strict=True)], ["file", "offset", "length"])

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        reader = Reader(root)
        for b in batches:
            for x in b.to_pylist():
                out = []
                for e in sorted(reader.block(x["file"], x["offset"], x["length"]), key=lambda e: (e["file"], e["offset"])):
                    fields, http, payload = parse(reader.bytes(e["file"], e["offset"], e["length"]))
                    digest = fields["WARC-Payload-Digest"].removeprefix("sha1:")
                    if fields["WARC-Type"] == "response" and base32_sha1(payload) != digest:
                        raise ValueError(f"{e['file']} at {e['offset']}: the payload doesn't have its digest")
                    ids = [None if s in (None, "None") else int(s) for s in (fields[h].strip("<>").rpartition(":")[2] if h in fields else None for h in ("WARC-Record-ID", "WARC-Refers-To"))]
                    out.append((ids[0], int(http["Content-Length"]), digest, fields["WARC-Type"], ids[1]))
                cols = [pa.array(c, k) for c, k in zip(zip(*out, strict=True) if out else [[]] * 5, (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64()), strict=True)]
                yield pa.RecordBatch.from_arrays(cols, ["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to"])

    blocks = parts.mapInArrow(listed, "file string, offset long, length long")
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    return blocks.repartition(n).mapInArrow(read, "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long")


def archive_pages(pages: DataFrame, least_bytes: int = 0) -> DataFrame:
    """Write archives and index of the pages, and read all records back."""
    spark: SparkSession = pages.sparkSession
    root = fresh_path(spark, "warc")
    return read_archives(write_index(write_archives(pages, root, least_bytes), root), root)


ORACLE = """
with p as (select page_id, coalesce(html, '') as html from pages),
f as (select page_id, html, min(page_id) over (partition by html) as first from p),
h as (select *, sha1(html) as hex, octet_length(encode(html)) as bytes from f),
b as (select *, list_reduce(list_transform(range(0, 32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567',
    1 + cast(list_reduce(list_transform(range(0, 5), lambda k:
      cast(substr(list_reduce(list_transform(range(0, 40), lambda j: substr('0000000100100011010001010110011110001001101010111100110111101111',
        1 + 4 * (strpos('0123456789abcdef', substr(hex, cast(j + 1 as bigint), 1)) - 1), 4)), lambda x, y: x || y), cast(5 * i + k + 1 as bigint), 1) as integer) * (16 >> cast(k as integer))), lambda x, y: x + y) as bigint), 1)), lambda x, y: x || y) as b32 from h)
select page_id, bytes as payload_bytes, b32 as payload_digest, case when page_id = first then 'response' else 'revisit' end as record_type,
  case when page_id <> first then first end as refers_to from b
"""
