"""WARC archives with a two-level capture index.

Archives are gzip members, one record each, written by executors into the shared folder through
``pyarrow.fs`` (file, HDFS, S3, GCS). A task writes under fresh names and only what its finished attempt
returns enters the index, so lost or repeated tasks leave unused files and nothing else. Index entries are
sorted by reversed-host key and page into compressed blocks; the directory keeps one key a block and never
more than ``DIRECTORY_CAP`` keys, as blocks grow with the captures. A lookup searches the directory, reads
the byte range of one block, searches that, and reads the byte range of one record.

Edge cases: a null payload is empty, a null url has an empty key, control characters in urls are escaped;
rows that repeat a page id are records of their own; a null page id is always a response; an empty table
gives an empty index; other columns are ignored.
"""

from __future__ import annotations

import base64
import bisect
import hashlib
import re
import uuid
import zlib

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tally.llm.common import scratch, stored, width

DIRECTORY_CAP = 200_000
ARCHIVE_BYTES = 64 << 20
ENTRY = "key string, file string, offset long, length long"
RECORD = "page_id long, url string, record_type string, payload_bytes long, payload_digest string, refers_to long"


def surt(url: str | None) -> str:
    """Reversed-host key: scheme, user, port 80/443, leading www and fragment are dropped."""
    m = re.match(r"(?i)^(?:[a-z][a-z0-9+.-]*:)?//(?:[^/?#@]*@)?([^/?#:]*)(?::(\d*))?([^#]*)", url or "")
    if not m:
        return (url or "").partition("#")[0]
    host = m[1].lower().removeprefix("www.")
    port = f":{m[2]}" if m[2] not in (None, "", "80", "443") else ""
    return ",".join(reversed(host.split("."))) + port + ")" + (m[3] or "/")


def capture_key(url: str | None, page_id: int | None) -> str:
    """Keys are unique and sort by address, then page."""
    return f"{re.sub(r'[\x00-\x20\x7f]', lambda c: f'%{ord(c[0]):02X}', surt(url))} {'-' if page_id is None else f'{page_id + (1 << 63):020d}'}"


def base32_sha1(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def make_record(page_id: int | None, url: str | None, payload: bytes, refers_to: int | None) -> bytes:
    """One uncompressed record; a revisit has the HTTP header only."""
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    block = http if refers_to is not None else http + payload
    address = re.sub(r"[\x00-\x20\x7f]", lambda c: f"%{ord(c[0]):02X}", url or "")
    head = ["WARC/1.1", f"WARC-Type: {'response' if refers_to is None else 'revisit'}", f"WARC-Record-ID: <urn:page:{page_id}>", "WARC-Date: 1970-01-01T00:00:00Z", f"WARC-Target-URI: {address}", f"WARC-Payload-Digest: sha1:{base32_sha1(payload)}"]
    if refers_to is not None:
        head += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: <urn:page:{refers_to}>"]
    head += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def parse_record(data: bytes) -> dict:
    """Fields of one record; a response's payload is measured, not believed."""
    head, _, rest = data.partition(b"\r\n\r\n")
    lines = head.decode().split("\r\n")
    if not lines[0].startswith("WARC/"):
        raise ValueError("not a WARC record")
    field = {k.lower(): v for k, _, v in (x.partition(": ") for x in lines[1:])}
    block = rest[: int(field["content-length"])]
    http, _, payload = block.partition(b"\r\n\r\n")
    page = lambda x: None if x == "<urn:page:None>" else int(x[len("<urn:page:") : -1])
    kind = field["warc-type"]
    told = int(re.search(rb"Content-Length: (\d+)", http)[1])
    if kind == "response" and (len(payload) != told or f"sha1:{base32_sha1(payload)}" != field["warc-payload-digest"]):
        raise ValueError("payload differs from its digest or length")
    return {"page_id": page(field["warc-record-id"]), "url": field["warc-target-uri"], "record_type": kind, "payload_bytes": told, "payload_digest": field["warc-payload-digest"][5:], "refers_to": page(field["warc-refers-to"]) if kind == "revisit" else None, "payload": payload}


def packed(data: bytes, level: int = 1) -> bytes:
    z = zlib.compressobj(level, zlib.DEFLATED, 31)
    return z.compress(data) + z.flush()


class Writer:
    """Appends byte strings to files of bounded size under fresh names."""

    def __init__(self, root: str, suffix: str, most: int = ARCHIVE_BYTES):
        from pyarrow import fs

        self.fs, self.path = fs.FileSystem.from_uri(root)
        self.suffix, self.most, self.out, self.at = suffix, most, None, 0

    def add(self, data: bytes) -> tuple[str, int, int]:
        if self.out is None or self.at >= self.most:
            self.close()
            self.fs.create_dir(self.path, recursive=True)
            self.name, self.at = f"{uuid.uuid4().hex}{self.suffix}", 0
            self.out = self.fs.open_output_stream(f"{self.path}/{self.name}", compression=None)
        self.out.write(data)
        self.at += len(data)
        return self.name, self.at - len(data), len(data)

    def close(self) -> None:
        if self.out is not None:
            self.out.close()
            self.out = None


def write_archives(pages: DataFrame, root: str, min_bytes: int = 0, id_col: str = "page_id", url_col: str = "url", payload_col: str = "html") -> DataFrame:
    """Write one record a row under root; returns the entries (ENTRY), stored.

    Of equal payloads of at least min_bytes, the one with the largest page id is the response.
    """
    rows = pages.select(F.col(id_col).cast("long").alias("page"), F.col(url_col).alias("url"), F.coalesce(F.col(payload_col).cast("binary"), F.lit(b"")).alias("body"))
    rows = rows.withColumn("sha", F.sha1("body"))
    last = rows.filter(F.octet_length("body") >= min_bytes).groupBy("sha").agg(F.max("page").alias("last"), F.min("page").alias("first")).filter("first < last").select("sha", "last")
    rows = rows.join(last, "sha", "left").select("page", "url", "body", F.when((F.col("page") < F.col("last")) & (F.octet_length("body") >= min_bytes), F.col("last")).alias("refers_to"))

    def write(batches):
        out = Writer(root, ".warc.gz")
        try:
            for batch in batches:
                got = {"key": [], "file": [], "offset": [], "length": []}
                for p, u, b, r in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                    name, at, n = out.add(packed(make_record(p, u, b, r)))
                    for k, v in zip(got, (capture_key(u, p), name, at, n), strict=True):
                        got[k].append(v)
                yield pa.RecordBatch.from_arrays([pa.array(got["key"], pa.string()), pa.array(got["file"], pa.string()), pa.array(got["offset"], pa.int64()), pa.array(got["length"], pa.int64())], names=list(got))
        finally:
            out.close()

    return stored(rows.mapInArrow(write, ENTRY), "warc-entries")


class CaptureIndex:
    """Sorted compressed blocks of entries, and the sparse directory over them."""

    def __init__(self, spark: SparkSession, root: str, directory: list[tuple[str, str, int, int]]):
        self.spark, self.root, self.directory = spark, root, directory

    @classmethod
    def build(cls, entries: DataFrame, root: str, block_entries: int = 512) -> CaptureIndex:
        spark = entries.sparkSession
        each = max(block_entries, -(-2 * entries.count() // DIRECTORY_CAP))
        parts = min(width(spark, 1), DIRECTORY_CAP // 2)

        def blocks(batches):
            out = Writer(root, ".cdx.gz")
            held: list[str] = []
            found = {"key": [], "file": [], "offset": [], "length": []}

            def flush():
                name, at, n = out.add(packed("\n".join(held).encode(), 6))
                for k, v in zip(found, (held[0].split("\t")[0], name, at, n), strict=True):
                    found[k].append(v)
                held.clear()

            try:
                for batch in batches:
                    for k, f, o, n in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                        held.append(f"{k}\t{f}\t{o}\t{n}")
                        if len(held) >= each:
                            flush()
                if held:
                    flush()
            finally:
                out.close()
            yield pa.RecordBatch.from_arrays([pa.array(found["key"], pa.string()), pa.array(found["file"], pa.string()), pa.array(found["offset"], pa.int64()), pa.array(found["length"], pa.int64())], names=list(found))

        directory = stored(entries.repartitionByRange(parts, "key").sortWithinPartitions("key").mapInArrow(blocks, ENTRY), "warc-directory")
        return cls(spark, root, sorted(tuple(r) for r in directory.collect()))

    def find(self, keys: DataFrame) -> DataFrame:
        """Entries (ENTRY) of the capture keys in column ``key``; each key that is present gives one row an entry."""
        held = self.spark.sparkContext.broadcast(self.directory)
        root = self.root

        def to_block(batches):
            first = [d[0] for d in held.value]
            for batch in batches:
                ks = batch.column(0).to_pylist()
                # equal keys may reach back into the block before
                spans = [(max(bisect.bisect_left(first, k) - 1, 0), bisect.bisect_right(first, k)) for k in ks]
                out = [(b, k) for k, (lo, hi) in zip(ks, spans, strict=True) for b in range(lo, hi)]
                yield pa.RecordBatch.from_arrays([pa.array([x[0] for x in out], pa.int32()), pa.array([x[1] for x in out], pa.string())], names=["block", "key"])

        def in_block(batches):
            from pyarrow import fs

            store, path = fs.FileSystem.from_uri(root)
            at, lines, first = -1, [], []
            for batch in batches:
                got = []
                for b, k in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                    if b != at:
                        _, name, offset, length = held.value[b]
                        with store.open_input_file(f"{path}/{name}") as f:
                            lines = zlib.decompress(f.read_at(length, offset), 31).decode().split("\n")
                        at, first = b, [x.partition("\t")[0] for x in lines]
                    for i in range(bisect.bisect_left(first, k), bisect.bisect_right(first, k)):
                        got.append(lines[i].split("\t"))
                yield pa.RecordBatch.from_arrays([pa.array([x[0] for x in got], pa.string()), pa.array([x[1] for x in got], pa.string()), pa.array([int(x[2]) for x in got], pa.int64()), pa.array([int(x[3]) for x in got], pa.int64())], names=["key", "file", "offset", "length"])

        hits = keys.select("key").distinct().mapInArrow(to_block, "block int, key string")
        return hits.repartitionByRange(width(self.spark, 1), "block", "key").sortWithinPartitions("block", "key").mapInArrow(in_block, ENTRY)

    def read(self, entries: DataFrame, payload: bool = False) -> DataFrame:
        """The records (RECORD, and payload on demand) behind entries, read in order of place."""
        root = self.root
        names = [x.split()[0] for x in RECORD.split(", ")] + ["payload"] * payload
        kinds = [pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string(), pa.int64()] + [pa.binary()] * payload

        def fetch(batches):
            from pyarrow import fs

            store, path = fs.FileSystem.from_uri(root)
            name, f = None, None
            for batch in batches:
                rows = []
                for n, o, size in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                    if n != name:
                        if f is not None:
                            f.close()
                        name, f = n, store.open_input_file(f"{path}/{n}")
                    rows.append(parse_record(zlib.decompress(f.read_at(size, o), 31)))
                yield pa.RecordBatch.from_arrays([pa.array([r[c] for r in rows], k) for c, k in zip(names, kinds, strict=True)], names=names)
            if f is not None:
                f.close()

        # ranges of (file, offset): neighbours are read together, and no file is one task's burden
        placed = entries.select("file", "offset", "length").repartitionByRange(width(self.spark, 1), "file", "offset").sortWithinPartitions("file", "offset")
        return placed.mapInArrow(fetch, RECORD + (", payload binary" if payload else ""))


def capture_keys(pages: DataFrame, id_col: str = "page_id", url_col: str = "url") -> DataFrame:
    def keys(batches):
        for batch in batches:
            yield pa.RecordBatch.from_arrays([pa.array([capture_key(u, p) for p, u in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True)], pa.string())], names=["key"])

    return pages.select(F.col(id_col).cast("long"), F.col(url_col)).mapInArrow(keys, "key string")


def archive_round_trip(pages: DataFrame, min_bytes: int = 0) -> DataFrame:
    """Write all pages, index them, look every page up by its key, and read its record back (RECORD)."""
    root = scratch(pages.sparkSession, "warc")
    index = CaptureIndex.build(write_archives(pages, root, min_bytes), root)
    return index.read(index.find(capture_keys(pages)))
