"""WARC archives: writing pages as records in segments, and putting them together again.

Each task writes gzipped archives of its own, one gzip member per record. A page's payload is an
HTTP message with chunked transfer framing. Of pages with equal payloads the one with
the smallest page_id is a response record and the others are revisit records without payload. A message longer
than a segment goes on in continuation records, which lie in another archive. Reading
groups segments by their origin's id in a shuffle, orders them by number, checks that
none is missing and that the total length is right, and decodes the framing.
"""

from __future__ import annotations

import base64
import gzip
import hashlib
import io
import re
import uuid

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from condchain.llm.common import filesystem, n_shuffle, shared_folder

VERSION = b"WARC/1.1"
RECORDS = "record_id string, origin string, number long, total long, type string, page_id long, refers_to long, digest string, payload_bytes long, block binary"


def digest(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def chunked(payload: bytes, size: int) -> bytes:
    """The payload in the framing of chunked transfer."""
    parts = [b"%x\r\n%s\r\n" % (len(payload[i:i + size]), payload[i:i + size]) for i in range(0, len(payload), size)]
    return b"".join([*parts, b"0\r\n\r\n"])


def dechunked(body: bytes) -> bytes:
    """The payload of chunked transfer framing; extensions and trailers are passed over. Broken framing is an error."""
    out, at = [], 0
    while True:
        end = body.index(b"\r\n", at)
        size = int(body[at:end].split(b";")[0], 16)
        if size < 0 or end + 2 + size + (2 if size else 0) > len(body):
            raise ValueError("a chunk is cut short")
        if not size:
            return b"".join(out)
        at = end + 2 + size
        if body[at:at + 2] != b"\r\n":
            raise ValueError("a chunk is longer than it says")
        out.append(body[end + 2:at])
        at += 2


def http_payload(message: bytes) -> bytes:
    """The decoded body of an HTTP message."""
    head, _, body = message.partition(b"\r\n\r\n")
    return dechunked(body) if re.search(rb"\r\ntransfer-encoding:[^\r]*chunked", b"\r\n" + head, re.I) else body


def record(headers: list[tuple[str, str]], block: bytes) -> bytes:
    lines = [VERSION, *(f"{k}: {v}".encode() for k, v in headers), b"Content-Length: %d" % len(block)]
    return b"\r\n".join(lines) + b"\r\n\r\n" + block + b"\r\n\r\n"


def records(stream):
    """(headers by lower-case name, block) of each record of an open archive."""
    while True:
        line = stream.readline()
        while line in (b"\r\n", b"\n"):
            line = stream.readline()
        if not line:
            return
        if not line.startswith(b"WARC/"):
            raise ValueError(f"no record begins with {line[:40]!r}")
        headers = {}
        while (line := stream.readline()).strip():
            k, _, v = line.decode().partition(":")
            headers[k.strip().lower()] = v.strip()
        n = int(headers["content-length"])
        block = stream.read(n)
        if len(block) != n:
            raise ValueError("a record is cut short")
        yield headers, block


def write_pages(pages: DataFrame, folder: str | None = None, least: int = 0, segment: int = 32 << 10, chunk: int = 8 << 10, date: str = "1970-01-01T00:00:00Z") -> str:
    """Writes a record per row of (page_id, url, html) and returns the folder.

    Null html is an empty payload and a null url about:blank. Payloads of fewer than ``least`` bytes
    are always responses. Rows that share the smallest page_id of a payload are all responses; a
    row with a null page_id is a response too. An empty table gives no archives.
    """
    spark = pages.sparkSession
    folder = folder or shared_folder(spark)
    filesystem(folder)[0].create_dir(filesystem(folder)[1])
    plain = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.coalesce(F.col("html").cast("string"), F.lit("")).alias("html"))
    marked = plain.select("page_id", F.sha1("html").alias("sha"), F.octet_length("html").alias("n")).where(F.col("n") >= least)
    first = marked.groupBy("sha", "n").agg(F.min("page_id").alias("refers_to"), F.max("page_id").alias("last")).where("last != refers_to").drop("last")
    again = marked.join(first, ["sha", "n"]).where("page_id != refers_to").select("page_id", "sha", "refers_to")
    # A page_id may have several rows with other payloads, so the checksum is in the key.
    joined = plain.withColumn("sha", F.sha1("html")).join(again.distinct(), ["page_id", "sha"], "left").select("page_id", "url", "html", "refers_to")
    schema = pa.schema([("name", pa.string()), ("n_records", pa.int64())])

    def run(batches):
        fs, path = filesystem(folder)
        part, row, name, files, counts = TaskContext.get().partitionId(), 0, uuid.uuid4().hex, {}, {}

        def put(kind, headers, block):
            if kind not in files:
                files[kind], counts[kind] = fs.open_output_stream(f"{path}/{name}-{kind}.warc.gz", compression=None), 0
                counts[kind] += 1
                files[kind].write(gzip.compress(record([("WARC-Type", "warcinfo"), ("WARC-Record-ID", f"<urn:uuid:{uuid.uuid4()}>"), ("WARC-Date", date), ("Content-Type", "application/warc-fields")], b"format: WARC File Format 1.1\r\n"), 1))
            counts[kind] += 1
            files[kind].write(gzip.compress(record(headers, block), 1))

        for batch in batches:
            for i, url, html, refers_to in zip(*(c for c in batch.columns)):
                i, refers_to, payload = i.as_py(), refers_to.as_py(), html.as_py().encode()
                uri = re.sub(r"[\x00-\x20\x7f]", lambda m: f"%{ord(m[0]):02X}", url.as_py() or "about:blank")
                own = f"<urn:page:{'' if i is None else i}:{part}:{row}>"
                headers = [("WARC-Record-ID", own), ("WARC-Date", date), ("WARC-Target-URI", uri), ("WARC-Payload-Digest", f"sha1:{digest(payload)}"), ("Content-Type", "application/http; msgtype=response")]
                row += 1
                if refers_to is not None:
                    head = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
                    put("pages", [("WARC-Type", "revisit"), *headers, ("WARC-Profile", "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"), ("WARC-Refers-To", f"<urn:page:{refers_to}>")], head)
                    continue
                message = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nTransfer-Encoding: chunked\r\n\r\n" + chunked(payload, chunk)
                blocks = [message[k:k + segment] for k in range(0, len(message), segment)]
                put("pages", [("WARC-Type", "response"), *headers, *([("WARC-Segment-Number", "1")] if len(blocks) > 1 else [])], blocks[0])
                for k, block in enumerate(blocks[1:], 2):
                    total = [("WARC-Segment-Total-Length", str(len(message)))] if k == len(blocks) else []
                    put("more", [("WARC-Type", "continuation"), ("WARC-Record-ID", f"<urn:uuid:{uuid.uuid4()}>"), ("WARC-Date", date), ("WARC-Target-URI", uri), ("WARC-Segment-Origin-ID", own), ("WARC-Segment-Number", str(k)), *total], block)
        for f in files.values():
            f.close()
        yield pa.RecordBatch.from_pydict({"name": [f"{name}-{k}.warc.gz" for k in files], "n_records": list(counts.values())}, schema=schema)

    joined.mapInArrow(run, "name string, n_records long").write.parquet(f"{folder}/archives")
    return folder


def read_records(spark: SparkSession, folder: str) -> DataFrame:
    """Every record of the archives but their own descriptions, as it stands there (see RECORDS)."""
    archives = spark.read.schema("name string, n_records long").parquet(f"{folder}/archives")
    schema = pa.schema([("record_id", pa.string()), ("origin", pa.string()), ("number", pa.int64()), ("total", pa.int64()), ("type", pa.string()), ("page_id", pa.int64()), ("refers_to", pa.int64()), ("digest", pa.string()), ("payload_bytes", pa.int64()), ("block", pa.binary())])

    def page(uri):
        found = re.match(r"<urn:page:(-?\d+)", uri or "")
        return int(found[1]) if found else None

    def number(headers, key):
        return int(headers[key]) if key in headers else None

    def run(batches):
        fs, path = filesystem(folder)
        for batch in batches:
            for name in batch.column(0).to_pylist():
                rows, size = [], 0
                with fs.open_input_stream(f"{path}/{name}", compression=None) as raw, gzip.GzipFile(fileobj=raw) as plain:
                    for h, block in records(io.BufferedReader(plain, 1 << 20)):
                        if h["warc-type"] == "warcinfo":
                            continue
                        own, revisit = h["warc-record-id"], h["warc-type"] == "revisit"
                        length = re.search(rb"\r\ncontent-length: *(\d+)", block, re.I) if revisit else None
                        rows.append((own, h.get("warc-segment-origin-id", own), number(h, "warc-segment-number"), number(h, "warc-segment-total-length"), h["warc-type"], page(own), page(h.get("warc-refers-to")), h.get("warc-payload-digest", "")[5:] or None, int(length[1]) if length else None, block))
                        size += len(block)
                        if size > 8 << 20:
                            yield pa.RecordBatch.from_pydict(dict(zip(schema.names, zip(*rows))), schema=schema)
                            rows, size = [], 0
                if rows:
                    yield pa.RecordBatch.from_pydict(dict(zip(schema.names, zip(*rows))), schema=schema)

    return archives.repartition(n_shuffle(spark), "name").select("name").mapInArrow(run, RECORDS)


def reassemble(records: DataFrame) -> DataFrame:
    """Whole records: page_id, record_type, refers_to, payload_digest, payload_bytes, payload (null for revisits).

    A record with a missing or doubled segment, a total length or a digest that doesn't match, or broken framing stops the job.
    """
    alone = records.where("number is null").select("type", "page_id", "refers_to", "digest", "payload_bytes", "total", F.array(F.struct(F.lit(1).cast("long").alias("number"), "block")).alias("segments"))
    parts = records.where("number is not null").groupBy("origin").agg(
        F.max(F.when(F.col("number") == 1, F.struct("type", "page_id", "refers_to", "digest", "payload_bytes"))).alias("r"),
        F.max("total").alias("total"), F.array_sort(F.collect_list(F.struct("number", "block"))).alias("segments"))
    whole = alone.union(parts.select("r.*", "total", "segments"))
    names = ["page_id", "record_type", "refers_to", "payload_digest", "payload_bytes", "payload"]

    def run(batches):
        for batch in batches:
            found = []
            for kind, page_id, refers_to, said, n, total, segments in zip(*(c for c in batch.columns)):
                segments = segments.as_py()
                if [s["number"] for s in segments] != list(range(1, len(segments) + 1)):
                    raise ValueError(f"segments of page {page_id}: {[s['number'] for s in segments]}")
                message = b"".join(s["block"] for s in segments)
                if (total.as_py() or len(message)) != len(message) or len(segments) > 1 and total.as_py() is None:
                    raise ValueError(f"page {page_id} has {len(message)} bytes, not {total}")
                payload = None
                if kind.as_py() != "revisit":
                    payload = http_payload(message)
                    if digest(payload) != said.as_py():
                        raise ValueError(f"the payload of page {page_id} does not match its digest")
                found.append((page_id.as_py(), kind.as_py(), refers_to.as_py(), said.as_py(), n.as_py() if payload is None else len(payload), payload))
            kinds = [pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64(), pa.binary()]
            yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in found], kind) for k, kind in enumerate(kinds)], names=names)

    return whole.mapInArrow(run, "page_id long, record_type string, refers_to long, payload_digest string, payload_bytes long, payload binary")
