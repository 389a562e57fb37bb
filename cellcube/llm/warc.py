"""WARC archives: writing with segmentation and revisits, reading with reassembly.

Writing.  Each page becomes an HTTP response in chunked transfer framing.  Of
pages with equal payloads of at least ``least`` bytes the one with the largest
id is stored, the others become ``revisit`` records that refer to it.  A block
longer than ``segment`` bytes is split: the first record carries
``WARC-Segment-Number: 1``, the rest are ``continuation`` records with the
origin's id, their number, and the total length in the last one.  Records are
packed into archive bodies of bounded size, one file each, by Spark's own text
writer (commit protocol, any file system); the separator after the last record
is the writer's line end.

Reading.  Files are parsed record by record by Content-Length.  Segments are
grouped by origin id, ordered by number, checked for gaps and for the total
length, and joined; chunked framing is then decoded and the payload digest
compared with the one in the header.

Record ids name the page, its payload and the written row, so that repeated
rows stay apart; a revisit refers to page and payload.

Defined cases: null html is an empty payload; empty tables give empty
archives; repeated rows of a page give one record each, all of the kind that
one would have; a page without an id comes back without one (it revisits a
page with an id where there is one, else it is a response); a group of segments that is
incomplete or of wrong length, broken framing or a wrong digest gives a row
with ``problem`` set and no payload; other columns are not read.
"""

from __future__ import annotations

import hashlib
import re
import uuid
from collections.abc import Iterator

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import shared_dir, slices

CRLF = b"\r\n"
#: Bytes after which a task begins another archive.
ARCHIVE_BYTES = 16 << 20
RECORD = pa.schema([("record_id", pa.string()), ("kind", pa.string()), ("origin", pa.string()), ("segment", pa.int64()), ("total", pa.int64()), ("uri", pa.string()), ("refers_to", pa.string()), ("digest", pa.string()), ("payload_bytes", pa.int64()), ("block", pa.binary())])
RECORD_DDL = "record_id string, kind string, origin string, segment bigint, total bigint, uri string, refers_to string, digest string, payload_bytes bigint, block binary"
_HTTP = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nTransfer-Encoding: chunked\r\n\r\n"
_HTTP_SAME = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n\r\n"


def chunked(payload: bytes, size: int = 4096) -> bytes:
    parts = [payload[i : i + size] for i in range(0, len(payload), size)]
    return b"".join(b"%x\r\n%b\r\n" % (len(p), p) for p in parts) + b"0\r\n\r\n"


def dechunk(body: bytes) -> bytes:
    out, at = [], 0
    while True:
        end = body.index(CRLF, at)
        size = int(body[at:end].split(b";")[0], 16)
        at = end + 2
        if not size:
            return b"".join(out)
        if len(body) < at + size + 2 or body[at + size : at + size + 2] != CRLF:
            raise ValueError("a chunk is cut short")
        out.append(body[at : at + size])
        at += size + 2


def http_payload(block: bytes) -> bytes:
    head, sep, body = block.partition(CRLF * 2)
    if not sep:
        raise ValueError("no end of the HTTP head")
    return dechunk(body) if re.search(rb"(?im)^transfer-encoding:\s*chunked\s*$", head.replace(CRLF, b"\n")) else body


def record(kind: str, record_id: str, block: bytes, **fields: object) -> bytes:
    names = {"uri": "WARC-Target-URI", "refers_to": "WARC-Refers-To", "digest": "WARC-Payload-Digest", "origin": "WARC-Segment-Origin-ID", "segment": "WARC-Segment-Number", "total": "WARC-Segment-Total-Length", "profile": "WARC-Profile", "payload_bytes": "X-Identical-Payload-Length"}
    lines = ["WARC/1.1", f"WARC-Type: {kind}", f"WARC-Record-ID: <{record_id}>", "WARC-Date: 2024-01-01T00:00:00Z"]
    lines += [f"{names[k]}: {v}" for k, v in fields.items() if v is not None]
    lines += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}"]
    return "\r\n".join(lines).encode("utf-8", "surrogatepass") + CRLF * 2 + block + CRLF * 2


def page_records(page_id: object, uri: str | None, payload: bytes, digest: str, same_as: object, segment: int, row: str = "0") -> Iterator[bytes]:
    """The record of a page, or its segments; ``same_as`` is the page a revisit refers to, ``row`` tells rows of a page apart."""
    name, uri = f"urn:page:{'' if page_id is None else page_id}:{digest}:{row}", re.sub(r"[\r\n]", "", uri) if uri else None
    if same_as is not None:
        yield record("revisit", name, _HTTP_SAME, uri=uri, refers_to=f"<urn:page:{same_as}:{digest}>", digest=f"sha1:{digest}", payload_bytes=len(payload), profile="http://netpreserve.org/warc/1.1/revisit/identical-payload-digest")
        return
    block = _HTTP + chunked(payload)
    if len(block) <= segment:
        yield record("response", name, block, uri=uri, digest=f"sha1:{digest}")
        return
    yield record("response", name, block[:segment], uri=uri, digest=f"sha1:{digest}", segment=1)
    last = (len(block) - 1) // segment + 1
    for k in range(2, last + 1):
        yield record("continuation", f"{name}:segment:{k}", block[(k - 1) * segment : k * segment], uri=uri, origin=f"<{name}>", segment=k, total=len(block) if k == last else None)


def parse(data: bytes) -> Iterator[tuple]:
    """Rows of ``RECORD`` from the bytes of one archive."""
    at = 0
    while True:
        while data.startswith(CRLF, at):
            at += 2
        if at >= len(data):
            return
        end = data.index(CRLF * 2, at)
        lines = data[at:end].decode("utf-8", "surrogatepass").split("\r\n")
        if not lines[0].startswith("WARC/"):
            raise ValueError(f"no record at byte {at}")
        h = {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:])}
        size = int(h["content-length"])
        block = data[end + 4 : end + 4 + size]
        if len(block) != size:
            raise ValueError(f"the record at byte {at} is cut short")
        number = lambda k: int(h[k]) if k in h else None
        bare = lambda k: h[k].strip("<>") if k in h else None
        yield bare("warc-record-id"), h["warc-type"], bare("warc-segment-origin-id"), number("warc-segment-number"), number("warc-segment-total-length"), h.get("warc-target-uri"), bare("warc-refers-to"), (h.get("warc-payload-digest") or "").removeprefix("sha1:") or None, number("x-identical-payload-length"), block
        at = end + 4 + size


def mark_revisits(pages: DataFrame, *, least: int = 1000) -> DataFrame:
    """page_id, url, html as bytes, sha1, and same_as: the largest page_id with the same payload, null for that page itself.

    Only pages with an equal twin take part in the second exchange's matches; a payload that a third of all pages
    share is one row of the grouped side, and the join's other side splits by size at run time.
    """
    base = pages.select("page_id", "url", F.coalesce(F.col("html"), F.lit("")).cast("binary").alias("payload")).withColumn("digest", F.sha1("payload"))
    twins = base.filter(F.octet_length("payload") >= least).groupBy("digest").agg(F.max("page_id").alias("stored"), F.count("*").alias("n")).filter("n > 1").drop("n")
    long_enough = F.octet_length("payload") >= least
    return base.join(twins, "digest", "left").withColumn("same_as", F.when(long_enough & ~F.col("stored").eqNullSafe(F.col("page_id")), F.col("stored"))).drop("stored")


def write_archives(marked: DataFrame, path: str, *, segment: int = 1 << 20, compression: str = "gzip") -> None:
    def pack(batches):
        held, size, n, task = [], 0, 0, TaskContext.get().partitionId()
        for b in batches:
            for row in zip(*(b.column(i) for i in range(5)), strict=True):
                page_id, url, payload, digest, same_as = (x.as_py() for x in row)
                n += 1
                for r in page_records(page_id, url, payload, digest, same_as, segment, f"{task}-{n}"):
                    held.append(r)
                    size += len(r)
                    if size >= ARCHIVE_BYTES:
                        yield pa.RecordBatch.from_arrays([pa.array([b"".join(held)[:-4]], pa.binary())], ["body"])
                        held, size = [], 0
        if held:
            yield pa.RecordBatch.from_arrays([pa.array([b"".join(held)[:-4]], pa.binary())], ["body"])

    bodies = marked.select("page_id", "url", "payload", "digest", "same_as").mapInArrow(pack, "body binary")
    bodies.select(F.col("body").cast("string").alias("value")).write.option("lineSep", "\r\n\r\n").option("maxRecordsPerFile", 1).option("compression", compression).text(path)


def read_records(spark: SparkSession, path: str) -> DataFrame:
    """All records of the archives below ``path`` (plain or gzip), one row each."""

    def run(batches):
        import gzip

        for b in batches:
            for x in b.column(0):
                data = x.as_py()
                data = gzip.decompress(data) if data[:2] == b"\x1f\x8b" else data
                rows, size = [], 0
                for r in parse(data):
                    rows.append(r)
                    size += len(r[-1])
                    if size >= 4 << 20:
                        yield _batch(rows)
                        rows, size = [], 0
                if rows:
                    yield _batch(rows)

    files = spark.read.format("binaryFile").option("recursiveFileLookup", "true").option("pathGlobFilter", "part-*").load(path)
    return files.select("content").mapInArrow(run, RECORD_DDL)


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), RECORD, strict=True)], schema=RECORD)


def reassemble(records: DataFrame) -> DataFrame:
    """One row per origin: record_id, kind, uri, refers_to, digest, payload, payload_bytes, problem.

    Whole records pass by; only segments are exchanged, grouped by origin (a group is one block).
    """
    whole = F.col("segment").isNull()
    parts = records.filter(~whole).groupBy(F.coalesce("origin", "record_id").alias("record_id")).agg(
        F.max(F.when(F.col("segment") == 1, F.struct("kind", "uri", "refers_to", "digest"))).alias("first"),
        F.max("total").alias("total"),
        F.sort_array(F.collect_list(F.struct("segment", "block"))).alias("parts"),
    )
    joined = parts.select(
        "record_id", "first.*", F.lit(None).cast("bigint").alias("payload_bytes"),
        F.when(F.transform("parts", lambda p: p.segment) != F.sequence(F.lit(1).cast("bigint"), F.size("parts").cast("bigint")), "missing or repeated segment")
        .when(F.aggregate("parts", F.lit(0).cast("bigint"), lambda n, p: n + F.octet_length(p.block)) != F.coalesce("total", F.lit(-1)), "wrong total length").alias("problem"),
        F.expr("aggregate(parts, cast('' as binary), (a, p) -> concat(a, p.block))").alias("block"),
    )
    rows = records.filter(whole).select("record_id", "kind", "uri", "refers_to", "digest", "payload_bytes", F.lit(None).cast("string").alias("problem"), "block").unionByName(joined)

    def decode(batches):
        for b in (part for whole in batches for part in slices(whole, "block")):
            out = []
            for r in b.to_pylist():
                payload, problem, n = None, r["problem"], r["payload_bytes"]
                if problem is None and r["kind"] == "response":
                    try:
                        payload = http_payload(r["block"])
                        n = len(payload)
                        if r["digest"] and hashlib.sha1(payload).hexdigest() != r["digest"]:
                            payload, problem = None, "wrong digest"
                    except ValueError as e:
                        problem = str(e)[:200]
                out.append((r["record_id"], r["kind"], r["uri"], r["refers_to"], r["digest"], payload, n, problem))
            cols = list(zip(*out, strict=True)) or [()] * 8
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, [pa.string()] * 5 + [pa.binary(), pa.int64(), pa.string()], strict=True)], ["record_id", "kind", "uri", "refers_to", "digest", "payload", "payload_bytes", "problem"])

    return rows.mapInArrow(decode, "record_id string, kind string, uri string, refers_to string, digest string, payload binary, payload_bytes bigint, problem string")


def round_trip(pages: DataFrame, *, segment: int = 1 << 20, least: int = 1000) -> DataFrame:
    """Writes archives of ``pages`` into the shared folder, reads them back and reports each page."""
    spark = pages.sparkSession
    path = f"{shared_dir(spark)}/archives-{uuid.uuid4().hex}"
    write_archives(mark_revisits(pages, least=least), path, segment=segment)
    page = lambda c: F.regexp_extract(c, r"^urn:page:(-?\d*):", 1).try_cast("bigint")
    return reassemble(read_records(spark, path)).select(
        page("record_id").alias("page_id"), "payload_bytes", F.col("digest").alias("payload_digest"), F.col("kind").alias("record_type"),
        F.when(F.col("refers_to").isNotNull(), page("refers_to")).alias("refers_to"), "problem",
    )
