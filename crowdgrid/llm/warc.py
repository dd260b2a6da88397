"""Deterministic sharded WARC writer and reader.

Pages are dealt to shards by page id ranges that depend on the data only (``shards.plan_ranges``), sorted by id, and
written as one gzip member per record; a file is rolled when its compressed size reaches ``roll``. Headers, block and
payload digests are made anew, with a fixed date, so equal input gives equal bytes. A file is written under a temporary
name and renamed; a retried task replaces it by the same bytes. The manifest is a table that exists only when all tasks
succeeded, and readers see only what it lists.

Records: of pages with equal payloads of at least ``min_bytes`` bytes, the one with the largest id is a ``response``; the
others are ``revisit`` records without payload that refer to it and keep its HTTP header. All other pages are responses.
Equal payloads are found by digest, with partial aggregation; only those pages that revisit are joined, by their light
columns, and each page's payload is moved once.

Edge cases: null html is an empty payload; null url becomes a ``urn:page`` one, and characters that a header can't hold
are percent-encoded; among repeated rows (same id and payload) the first is the response and the others revisit it; null
ids come first, and are responses unless a page with an id has their payload; an empty table makes no file.
"""

from __future__ import annotations

import base64
import gzip
import hashlib
import re
from collections.abc import Iterator

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from crowdgrid.llm.common import fresh_folder, open_store
from crowdgrid.llm.shards import one_task_each, plan_ranges, task_tag

TARGET = 128 << 20  # payload bytes of a range
ROLL = 64 << 20  # compressed bytes at which a file is closed
DATE = "2024-01-01T00:00:00Z"
MANIFEST = "at long, path string, records long, bytes long, sha256 string"
_UNSAFE = re.compile(r"[^\x21-\x7e]")


def base32_sha1(data: bytes) -> str:
    return base64.b32encode(hashlib.sha1(data).digest()).decode()


def safe_uri(url: str | None, page: int | None) -> str:
    if not url:
        return f"urn:page:{page}"
    return _UNSAFE.sub(lambda m: "".join(f"%{b:02X}" for b in m[0].encode("utf-8", "surrogatepass")), url)


def record(page: int | None, url: str | None, payload: bytes, digest: str, refers: int | None, copy: int, revisit: bool) -> bytes:
    """One record, not compressed."""
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = http if revisit else http + payload
    lines = [
        "WARC/1.1",
        f"WARC-Type: {'revisit' if revisit else 'response'}",
        f"WARC-Record-ID: <urn:page:{page}:{digest}{f':copy{copy}' if copy else ''}>",
        f"WARC-Date: {DATE}",
        f"WARC-Target-URI: {safe_uri(url, page)}",
        "Content-Type: application/http; msgtype=response",
        f"WARC-Payload-Digest: sha1:{digest}",
        f"WARC-Block-Digest: sha1:{base32_sha1(block)}",
    ]
    if revisit:
        lines += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: <urn:page:{refers}:{digest}>"]
    return "\r\n".join([*lines, f"Content-Length: {len(block)}", "", ""]).encode() + block + b"\r\n\r\n"


def member(data: bytes, level: int = 4) -> bytes:
    return gzip.compress(data, compresslevel=level, mtime=0)


class RollingFiles:
    """Writes members to numbered files of a shard; each is renamed when complete."""

    def __init__(self, folder: str, roll: int):
        self.folder, self.roll, self.tag = folder, roll, task_tag()
        self.store, self.base = open_store(folder)
        self.store.create_dir(self.base, recursive=True)
        self.shard, self.out, self.done = None, None, []

    def _open(self) -> None:
        self.name = f"{self.shard:06d}-{self.part:04d}.warc.gz"
        self.temp = f"{self.base}/_tmp-{self.tag}-{self.name}"
        self.out, self.size, self.records, self.sum = self.store.open_output_stream(self.temp, compression=None), 0, 0, hashlib.sha256()
        self._put(member(b"WARC/1.1\r\nWARC-Type: warcinfo\r\n" + f"WARC-Record-ID: <urn:file:{self.name}>\r\nWARC-Date: {DATE}\r\nWARC-Filename: {self.name}\r\n".encode() + b"Content-Type: application/warc-fields\r\nContent-Length: 21\r\n\r\nsoftware: crowdgrid\r\n\r\n\r\n"))

    def _put(self, data: bytes) -> None:
        self.out.write(data)
        self.sum.update(data)
        self.size += len(data)

    def close(self) -> None:
        if self.out:
            self.out.close()
            self.store.move(self.temp, f"{self.base}/{self.name}")
            self.done.append((self.shard * 10000 + self.part, f"{self.folder}/{self.name}", self.records, self.size, self.sum.hexdigest()))
            self.out = None

    def add(self, shard: int, data: bytes) -> None:
        if shard != self.shard:
            self.close()
            self.shard, self.part = shard, 0
        elif self.out and self.size >= self.roll:
            self.close()
            self.part += 1
        if not self.out:
            self._open()
        self._put(data)
        self.records += 1


def write_archive(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", min_bytes: int = 0, folder: str | None = None, target: int = TARGET, roll: int = ROLL) -> DataFrame:
    """Write the files and return the manifest: ``at, path, records, bytes, sha256``."""
    spark = pages.sparkSession
    folder = folder or fresh_folder(spark, "warc")
    payload = F.coalesce(F.col(html_col).cast("binary"), F.lit(b""))
    rows = pages.select(F.col(id_col).cast("long").alias("page"), F.col(url_col).cast("string").alias("url"), payload.alias("payload"))
    rows = rows.withColumn("digest", F.unhex(F.sha1("payload")))
    light = rows.select("page", "digest", F.octet_length("payload").cast("long").alias("n"))
    groups = light.where(F.col("n") >= min_bytes).groupBy("digest").agg(F.max("page").alias("top"), F.count("*").alias("c")).where("c > 1 and top is not null").select("digest", "top")
    marks = light.where(F.col("n") >= min_bytes).join(groups, "digest").where(~F.col("page").eqNullSafe(F.col("top"))).select("page", "digest", "top").distinct()
    deal = plan_ranges(light.select("page", (F.col("n") + 300).alias("w")), "page", F.col("w"), target, tie=["page", "digest"])
    none = lambda kind: F.lit(None).cast(kind)
    # A mark precedes its page: both have the same id and digest, so they meet in one shard, next to each other.
    both = marks.select("page", "digest", F.lit(0).alias("is_page"), none("string").alias("url"), none("binary").alias("payload"), "top").unionByName(
        rows.select("page", "digest", F.lit(1).alias("is_page"), "url", "payload", none("long").alias("top"))
    )
    dealt = deal(both, "page", ["digest", "is_page", "url"]).select("_shard", "page", "digest", "is_page", "url", "payload", "top")

    def write(batches: Iterator) -> Iterator:
        import pyarrow as pa

        files, seen, mark, copy = RollingFiles(folder, roll), None, None, 0
        for batch in batches:
            for shard, page, digest, is_page, url, data, top in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if seen != (page, digest):
                    seen, mark, copy = (page, digest), None, 0
                if not is_page:
                    mark = top
                    continue
                again = mark is not None or copy > 0 and page is not None and len(data) >= min_bytes
                files.add(shard, member(record(page, url, data, base64.b32encode(digest).decode(), page if mark is None else mark, copy, again)))
                copy += 1
        files.close()
        kinds = (pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string())
        yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in files.done], kind) for k, kind in enumerate(kinds)], names=["at", "path", "records", "bytes", "sha256"])

    dealt.mapInArrow(write, MANIFEST).write.parquet(f"{folder}/manifest")  # Spark commits it by renaming, after all tasks
    return spark.read.parquet(f"{folder}/manifest")


def records_in(stream) -> Iterator[tuple[dict[str, str], bytes]]:
    """Headers and block of each record of an open file."""
    with gzip.GzipFile(fileobj=stream) as data:
        while line := data.readline():
            if line != b"WARC/1.1\r\n":
                raise ValueError(f"no record begins with {line[:40]!r}")
            head: dict[str, str] = {}
            while (line := data.readline()) not in (b"\r\n", b""):
                name, _, value = line.decode().partition(":")
                head[name.lower()] = value.strip()
            block = data.read(int(head["content-length"]))
            if data.read(4) != b"\r\n\r\n":
                raise ValueError("a record's end is missing")
            yield head, block


def read_archive(manifest: DataFrame) -> DataFrame:
    """Per record: ``page_id, url, payload_bytes, payload_digest, record_type, refers_to, payload`` (null for revisits); digests are verified."""

    def read(batches: Iterator) -> Iterator:
        import pyarrow as pa

        names = ["page_id", "url", "payload_bytes", "payload_digest", "record_type", "refers_to", "payload"]
        kinds = (pa.int64(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.binary())
        number = lambda s: None if s == "None" else int(s)
        for batch in batches:
            for path in batch.column("path").to_pylist():
                folder, _, name = path.rpartition("/")
                store, base = open_store(folder)
                rows, held = [], 0
                with store.open_input_stream(f"{base}/{name}", compression=None) as stream:
                    for head, block in records_in(stream):
                        if head["warc-type"] == "warcinfo":
                            continue
                        http, _, body = block.partition(b"\r\n\r\n")
                        digest = head["warc-payload-digest"].removeprefix("sha1:")
                        response = head["warc-type"] == "response"
                        if head["warc-block-digest"] != "sha1:" + base32_sha1(block) or response and digest != base32_sha1(body):
                            raise ValueError(f"a digest of {head['warc-record-id']} is wrong")
                        size = int(re.search(rb"Content-Length: (\d+)", http)[1])
                        refers = None if response else number(head["warc-refers-to"].split(":")[2])
                        rows.append((number(head["warc-record-id"].split(":")[2]), head["warc-target-uri"], size, digest, head["warc-type"], refers, body if response else None))
                        held += len(block)
                        if held > 4 << 20 or len(rows) >= 2000:
                            yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], kind) for k, kind in enumerate(kinds)], names=names)
                            rows, held = [], 0
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], kind) for k, kind in enumerate(kinds)], names=names)

    return one_task_each(manifest).mapInArrow(read, "page_id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long, payload binary")

