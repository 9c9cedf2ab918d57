"""WARC archives with an index written first, and range reads driven by the index.

Payload digests come first: equal payloads of at least ``least`` bytes are grouped on their
digest, the smallest page id of a group is its response and the others revisit it.  Each task
writes one archive of gzip members, one per record, and emits the index (file, offset, length,
URL, digest) of what it wrote; the index is the commit.  Reading sorts the selected index rows
by file and offset and coalesces neighbouring ranges into single reads.
"""

from __future__ import annotations

import base64
import hashlib
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F


from blockgraph.llm.files import open_input, open_output
from blockgraph.storage import materialize, work_path


@dataclass(frozen=True)
class WarcParams:
    """least: payload bytes from which equal payloads become revisits; gap, run: bytes of a coalesced read."""

    least: int = 0
    level: int = 3
    gap: int = 1 << 16
    run: int = 8 << 20


PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"


def record_bytes(page_id: int | None, url: str, payload: bytes, digest: str, kind: str, refers_to: int | None) -> bytes:
    """One WARC/1.1 record; a revisit has no block of its own but keeps its payload's digest and size."""
    block = payload if kind == "response" else b""
    lines = [
        "WARC/1.1",
        f"WARC-Type: {kind}",
        f"WARC-Record-ID: <urn:page:{'' if page_id is None else page_id}>",
        "WARC-Date: 1970-01-01T00:00:00Z",
        "WARC-Target-URI: " + url.replace("\r", "%0D").replace("\n", "%0A"),
        f"WARC-Payload-Digest: sha1:{digest}",
        f"X-Payload-Length: {len(payload)}",
        "Content-Type: text/html; charset=utf-8",
    ]
    if kind == "revisit":
        lines += [f"WARC-Refers-To: <urn:page:{refers_to}>", f"WARC-Profile: {PROFILE}"]
    lines.append(f"Content-Length: {len(block)}")
    return "\r\n".join(lines).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def parse_record(raw: bytes) -> tuple[dict[str, str], bytes]:
    head, _, rest = raw.partition(b"\r\n\r\n")
    lines = head.decode().split("\r\n")
    fields = dict(line.split(": ", 1) if ": " in line else (line.rstrip(":"), "") for line in lines[1:])
    return fields, rest[: int(fields["Content-Length"])]


def digest32(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


HOT = 10_000
INDEX = "page_id long, url string, payload_digest string, record_type string, file string, offset long, length long"


def write_archives(pages: DataFrame, p: WarcParams = WarcParams(), folder: str | None = None) -> DataFrame:
    """Write a record per row of pages(page_id, url, html); returns the index.

    A null html is an empty payload, a null url an empty target.  Rows without a page_id are
    responses and nothing refers to them.  Repeated rows of the responding page are responses
    too, since they carry its id.  An empty table gives an empty index.
    """
    spark = pages.sparkSession
    folder = folder or work_path(spark, "warc")
    base = pages.select(
        F.col("page_id").cast("long").alias("page_id"), F.coalesce(F.col("url").cast("string"), F.lit("")).alias("url"), F.encode(F.coalesce(F.col("html").cast("string"), F.lit("")), "utf-8").alias("payload")
    ).withColumn("digest", F.sha1("payload"))
    # digests and counts are few bytes a row; a digest with over a HOT-th of all rows (by counting
    # there are fewer than HOT) is looked up by broadcast, so no task holds all payloads of one digest
    groups = base.where(f"page_id is not null and octet_length(payload) >= {p.least}").groupBy("digest").agg(F.min("page_id").alias("first"), F.count("*").alias("n"))
    seen = Observation()
    equal = materialize(groups.observe(seen, F.sum("n").alias("rows")).where("n > 1"), "equal-digests")
    limit = max(1, (seen.get["rows"] or 0) // HOT)
    hot = equal.where(F.col("n") > limit).select("digest", F.col("first").alias("hot_first"))
    cold = equal.where(F.col("n") <= limit).select(F.col("digest").alias("key"), F.col("first").alias("cold_first"))
    salt = F.concat(F.lit("-"), F.xxhash64("page_id", "url").cast("string"))
    known = base.join(F.broadcast(hot), "digest", "left").withColumn("key", F.when(F.col("hot_first").isNull(), F.col("digest")).otherwise(salt)).join(cold, "key", "left")
    first = F.coalesce("hot_first", "cold_first")
    marked = known.select("page_id", "url", "payload", F.when((F.octet_length("payload") >= p.least) & (first < F.col("page_id")), first).alias("refers_to"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out, uri, at = None, "", 0
        for batch in batches:
            rows: list[list] = [[] for _ in range(7)]
            for page_id, url, payload, refers_to in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if out is None:
                    out, uri = open_output(folder, "archive.warc.gz")
                kind = "response" if refers_to is None else "revisit"
                digest = digest32(payload)
                packer = zlib.compressobj(p.level, zlib.DEFLATED, 31)
                member = packer.compress(record_bytes(page_id, url, payload, digest, kind, refers_to)) + packer.flush()
                out.write(member)
                for column, value in zip(rows, (page_id, url, digest, kind, uri, at, len(member)), strict=True):
                    column.append(value)
                at += len(member)
            kinds = [pa.int64(), pa.string(), pa.string(), pa.string(), pa.string(), pa.int64(), pa.int64()]
            yield pa.RecordBatch.from_arrays([pa.array(v, k) for v, k in zip(rows, kinds, strict=True)], names=["page_id", "url", "payload_digest", "record_type", "file", "offset", "length"])
        if out is not None:
            out.close()

    return materialize(marked.mapInArrow(run, INDEX), "warc-index")


RECORD = "page_id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long, payload binary"


def read_records(index: DataFrame, p: WarcParams = WarcParams()) -> DataFrame:
    """The records of the selected index rows, read back from their archives.

    Digest and length of a response are those of the bytes read; a mismatch with its header is
    an error.  A revisit's payload is null: its digest and size come from its header.  An index
    row that occurs twice is read twice; an empty index gives no record.
    """
    spark = index.sparkSession
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    ordered = index.select("file", "offset", "length").repartitionByRange(n, "file", "offset").sortWithinPartitions("file", "offset")

    def number(urn: str) -> int | None:
        inner = urn[len("<urn:page:") : -1]
        return int(inner) if inner else None

    def parse(raw: bytes) -> tuple:
        fields, block = parse_record(zlib.decompress(raw, 31))
        digest, size = fields["WARC-Payload-Digest"][5:], int(fields["X-Payload-Length"])
        refers_to = None
        if fields["WARC-Type"] == "response":
            if len(block) != size or digest32(block) != digest:
                raise ValueError(f"damaged record {fields['WARC-Record-ID']}")
        else:
            block, refers_to = None, number(fields["WARC-Refers-To"])
        return number(fields["WARC-Record-ID"]), fields["WARC-Target-URI"], size, digest, fields["WARC-Type"], refers_to, block

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = [pa.int64(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.binary()]
        names = ["page_id", "url", "payload_bytes", "payload_digest", "record_type", "refers_to", "payload"]
        opened, handle = None, None
        for batch in batches:
            spans = list(zip(*(c.to_pylist() for c in batch.columns), strict=True))
            i = 0
            while i < len(spans):
                file, start, length = spans[i]
                end, j = start + length, i + 1
                while j < len(spans) and spans[j][0] == file and spans[j][1] - end <= p.gap and spans[j][1] + spans[j][2] - start <= p.run:
                    end = max(end, spans[j][1] + spans[j][2])
                    j += 1
                if file != opened:
                    if handle is not None:
                        handle.close()
                    opened, handle = file, open_input(file)
                handle.seek(start)
                raw = handle.read(end - start)
                rows = [parse(raw[o - start : o - start + k]) for _, o, k in spans[i:j]]
                yield pa.RecordBatch.from_arrays([pa.array(v, k) for v, k in zip(zip(*rows, strict=True), kinds, strict=True)], names=names)
                i = j
        if handle is not None:
            handle.close()

    return ordered.mapInArrow(run, RECORD)
