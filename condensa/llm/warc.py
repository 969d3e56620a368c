"""WARC archives: written with an index first, read back by coalesced byte ranges.

Each writing task makes archives of its own, a gzip member a record, and returns one index row a record: file,
offset, length, URL and digest. The index is a written table; files of failed attempts are in no index row and are
never read. Reading sorts the selected index rows by file and offset, merges ranges that lie close together into
one read, and parses the records out of it. Archives are opened through pyarrow's filesystems (local, S3, GCS, HDFS).

Defined results: a null payload is an empty one; a null URL is written as an empty one; line breaks in a URL are
percent-encoded in the archive (the index has the URL as it was); equal payloads under ``least_bytes`` are all
responses; of rows that share both the smallest id and the payload, all are responses.
"""

from __future__ import annotations

import gzip
import hashlib
import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .bpe import pieces
from .common import new_path, table, written

INDEX = "page_id bigint, url string, digest string, record_type string, file string, offset bigint, length bigint"
RECORD = "page_id bigint, url string, record_type string, refers_to bigint, declared_digest string, declared_bytes bigint, payload binary"
#: Bytes of archives that a reading task takes, and at the least.
REGION, LEAST_REGION = 64 << 20, 1 << 20


def record(page_id, url: str, payload: bytes, digest: str, refers_to=None, date: str = "2024-01-01T00:00:00Z") -> bytes:
    """One WARC/1.1 record: a response, or a revisit of the record that ``refers_to`` names."""
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = http if refers_to is not None else http + payload
    safe = "".join(c if c > " " and c != "\x7f" else f"%{ord(c):02X}" for c in url)
    head = [
        "WARC/1.1", f"WARC-Type: {'response' if refers_to is None else 'revisit'}", f"WARC-Record-ID: <urn:page:{'' if page_id is None else page_id}>",
        f"WARC-Date: {date}", f"WARC-Target-URI: {safe}", f"WARC-Payload-Digest: sha256:{digest}", "Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}",
    ]
    if refers_to is not None:
        head[2:2] = ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: <urn:page:{refers_to}>"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def parse(raw: bytes) -> tuple:
    """(page_id, url, record_type, refers_to, declared digest, declared payload bytes, payload or None) of a record."""
    head, _, rest = raw.partition(b"\r\n\r\n")
    version, *lines = head.decode().split("\r\n")
    fields = dict(line.split(": ", 1) if ": " in line else (line.rstrip(":"), "") for line in lines)
    if not version.startswith("WARC/") or rest[int(fields["Content-Length"]) :] != b"\r\n\r\n":
        raise ValueError(f"not a whole WARC record: {head[:80]!r}")
    http, _, payload = rest[:-4].partition(b"\r\n\r\n")
    size = int(next(x for x in http.decode().split("\r\n") if x.lower().startswith("content-length:")).split(":")[1])
    number = lambda name: int(x) if (x := fields.get(name, "<urn:page:>")[10:-1]) else None
    kind = fields["WARC-Type"]
    digest = fields["WARC-Payload-Digest"].split(":")[1]
    if kind == "response" and (len(payload) != size or hashlib.sha256(payload).hexdigest() != digest):
        raise ValueError(f"a payload that is not its digest's: {head[:80]!r}")
    return number("WARC-Record-ID"), fields["WARC-Target-URI"], kind, number("WARC-Refers-To"), digest, size, payload if kind == "response" else None


def _filesystem(root: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(root)


def write_archives(rows: DataFrame, root: str, *, archive_bytes: int = 1 << 30, level: int = 6) -> DataFrame:
    """Write rows (page_id, url, payload binary, digest, refers_to) as archives under ``root``; the written index."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        files, base = _filesystem(root)
        files.create_dir(base, recursive=True)
        sink, name, at = None, "", 0
        try:
            for b in batches:
                for part in pieces(b):
                    made = []
                    for page_id, url, payload, digest, refers_to in zip(*(c.to_pylist() for c in part.columns)):
                        if sink is None or at >= archive_bytes:
                            if sink:
                                sink.close()
                            name, at = f"{uuid.uuid4().hex}.warc.gz", 0
                            sink = files.open_output_stream(f"{base}/{name}", compression=None)
                        packer = zlib.compressobj(level, zlib.DEFLATED, 31)
                        packed = packer.compress(record(page_id, url or "", payload or b"", digest, refers_to)) + packer.flush()
                        sink.write(packed)
                        made.append((page_id, url, digest, "response" if refers_to is None else "revisit", name, at, len(packed)))
                        at += len(packed)
                    if made:
                        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*made), (pa.int64(), pa.string(), pa.string(), pa.string(), pa.string(), pa.int64(), pa.int64()))], [f.split()[0] for f in INDEX.split(", ")])
        finally:
            if sink:
                sink.close()

    return written(rows.select("page_id", "url", "payload", "digest", "refers_to").mapInArrow(run, INDEX), "warc-index")


def read_archives(index: DataFrame, root: str, *, gap: int = 64 << 10, span: int = 8 << 20) -> DataFrame:
    """The records that ``index`` (all of it, or a selection) names. Tasks take regions of archives, as many as their bytes ask for: what
    an index row weighs says nothing of its record."""

    def ranges(batches: Iterator[pa.RecordBatch]) -> Iterator[list[tuple[str, int, int]]]:
        run: list[tuple[str, int, int]] = []
        for b in batches:
            for x in zip(*(c.to_pylist() for c in b.columns)):
                if run and (x[0] != run[-1][0] or x[1] - (run[-1][1] + run[-1][2]) > gap or x[1] + x[2] - run[0][1] > span):
                    yield run
                    run = []
                run.append(x)
        if run:
            yield run

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        files, base = _filesystem(root)
        source, name = None, None
        types = (pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string(), pa.int64(), pa.binary())
        for wanted in ranges(batches):
            if wanted[0][0] != name:
                if source:
                    source.close()
                name = wanted[0][0]
                source = files.open_input_file(f"{base}/{name}")
            first = wanted[0][1]
            source.seek(first)
            data = memoryview(source.read(wanted[-1][1] + wanted[-1][2] - first))
            got = [parse(gzip.decompress(data[o - first : o - first + n])) for _, o, n in wanted]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*got), types)], [f.split()[0] for f in RECORD.split(", ")])
        if source:
            source.close()

    total = int(index.agg(F.sum("length")).first()[0] or 0)
    tasks = max(-(-total // REGION), min(4 * index.sparkSession.sparkContext.defaultParallelism, total // LEAST_REGION), 1)
    region = F.lit(max(LEAST_REGION, total // (4 * tasks)))
    rows = index.select("file", "offset", "length").repartition(tasks, "file", F.floor(F.col("offset") / region)).sortWithinPartitions("file", "offset")
    return rows.mapInArrow(run, RECORD)


def with_revisits(pages: DataFrame, *, least_bytes: int = 100) -> DataFrame:
    """page_id, url, payload, digest, and refers_to: the smallest page_id with an equal payload of at least
    ``least_bytes``, null for that page itself. Payloads move once, by page; digests decide beforehand."""
    whole = pages.select("page_id", "url", F.coalesce(F.col("html").cast("binary"), F.lit(b"")).alias("payload")).withColumn("digest", F.sha2("payload", 256))
    facts = written(whole.where(F.octet_length("payload") >= least_bytes).select("page_id", "digest"), "payload-digests")
    firsts = written(facts.groupBy("digest").agg(F.min("page_id").alias("refers_to"), F.count("*").alias("n")).where("n > 1").drop("n"), "first-payloads")
    revisits = written(facts.join(firsts, "digest").where(~F.col("page_id").eqNullSafe(F.col("refers_to"))).distinct(), "revisits").select(F.col("page_id").alias("again"), F.col("digest").alias("same"), "refers_to")
    return whole.join(revisits, F.col("page_id").eqNullSafe(F.col("again")) & (F.col("digest") == F.col("same")), "left").drop("again", "same")


def op4_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    root = new_path(spark, "warc")
    index = write_archives(with_revisits(table(spark, sf_dir, "pages")), root)
    back = read_archives(index, root)
    return back.select("page_id", F.coalesce(F.octet_length("payload").cast("long"), "declared_bytes").alias("payload_bytes"), F.coalesce(F.sha2("payload", 256), "declared_digest").alias("payload_digest"), "record_type", "refers_to")
