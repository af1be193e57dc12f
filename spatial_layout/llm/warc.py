"""WARC archives, index first: write offset, length, URL and digest of each record, then read sorted byte ranges, coalesced.

Each writing task fills one file of single-record gzip members, named for its attempt, and returns
the index rows; only files that the index names count, so a task that runs again after a lost
executor leaves nothing but an unnamed file. The files go where all executors reach, through
pyarrow's file systems. Of records with equal payloads of SHARED bytes or more the one with the
largest page_id carries the payload, the others are revisits of it.

Defined cases: null html is an empty payload; null URLs are written as empty ones; rows with a null
page_id are responses, refer to nothing unless a row with an id has their payload, and are never
referred to; rows that repeat the largest page_id are responses each; no rows give no files; payloads of
any length are one record each; other columns are ignored.
"""

from __future__ import annotations

import base64
import hashlib
import math
import re
import uuid
import zlib

import pyarrow as pa
import pyarrow.fs as pafs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, shared_dir

SHARED = 1000
INDEX = "page_id long, url string, file string, offset long, length long, payload_digest string, record_type string, refers_to long"
GAP, RANGE = 1 << 16, 1 << 23
#: Bytes of archives that a task reads, about.
TASK = 1 << 24
DATE = "2024-01-01T00:00:00Z"  # fixed value: archives of equal rows are equal
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"  # fixed value of the format


def record(page_id: int | None, url: str, payload: bytes, refers_to: int | None, revisit: bool) -> bytes:
    digest = base64.b32encode(hashlib.sha1(payload).digest()).decode()
    block = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    head = [
        "WARC/1.1",
        f"WARC-Type: {'revisit' if revisit else 'response'}",
        f"WARC-Record-ID: <urn:page:{'' if page_id is None else page_id}>",
        f"WARC-Date: {DATE}",
        "WARC-Target-URI: " + re.sub(r"[\r\n]+", " ", url),
        f"WARC-Payload-Digest: sha1:{digest}",
        "Content-Type: application/http; msgtype=response",
    ]
    if revisit:
        head += [f"WARC-Profile: {PROFILE}", f"WARC-Refers-To: <urn:page:{refers_to}>"]
    else:
        block += payload
    head.append(f"Content-Length: {len(block)}")
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def parsed(raw: bytes) -> dict:
    """Fields of one uncompressed record; payload is None for revisits."""
    head, _, rest = raw.partition(b"\r\n\r\n")
    lines = head.decode().split("\r\n")
    if not lines[0].startswith("WARC/"):
        raise ValueError("not the start of a WARC record")
    of = dict(line.split(": ", 1) if ": " in line else (line.rstrip(":"), "") for line in lines[1:])
    block = rest[: int(of["Content-Length"])]
    http, _, payload = block.partition(b"\r\n\r\n")
    size = int(re.search(rb"Content-Length: (\d+)", http)[1])
    page = lambda s: int(m[1]) if (m := re.search(r"urn:page:(-?\d+)", s)) else None
    revisit = of["WARC-Type"] == "revisit"
    digest = base64.b32decode(of["WARC-Payload-Digest"].removeprefix("sha1:")).hex()
    if not revisit and (len(payload) != size or hashlib.sha1(payload).hexdigest() != digest):
        raise ValueError("payload and digest differ")
    return {"page_id": page(of["WARC-Record-ID"]), "url": of["WARC-Target-URI"], "payload_bytes": size, "payload_digest": digest, "record_type": of["WARC-Type"], "refers_to": page(of.get("WARC-Refers-To", "")), "payload": None if revisit else payload}


def write_archives(pages: DataFrame, folder: str | None = None) -> DataFrame:
    """Write all pages (page_id, url, html); returns the index, itself a stage table."""
    folder = folder or f"{shared_dir(pages.sparkSession)}/warc-{uuid.uuid4().hex}"
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), F.coalesce(F.col("url").cast("string"), F.lit("")).alias("url"), F.coalesce(F.col("html").cast("string"), F.lit("")).alias("html"))
    # payloads that can't be shared go to no join, so that empty pages meet nowhere and stay where they are
    large = F.octet_length("html") >= SHARED
    keyed = rows.where(large).withColumn("digest", F.sha1(F.encode("html", "UTF-8")))
    shared = keyed.groupBy("digest").agg(F.max("page_id").alias("keeper"), F.count("*").alias("n")).where("n > 1").drop("n")
    rows = keyed.join(shared, "digest", "left").drop("digest").union(rows.where(~large).withColumn("keeper", F.lit(None).cast("long")))

    def write(batches):
        from pyspark import TaskContext

        at = f"{folder}/part-{TaskContext.get().partitionId():05d}-{uuid.uuid4().hex}.warc.gz"
        out, offset = None, 0
        for batch in batches:
            index = []
            for page_id, url, html, keeper in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if out is None:
                    fs, path = pafs.FileSystem.from_uri(at)
                    fs.create_dir(path.rsplit("/", 1)[0], recursive=True)
                    out = fs.open_output_stream(path, compression=None)
                revisit = keeper is not None and keeper != page_id
                payload = html.encode("utf-8", "surrogatepass")
                pack = zlib.compressobj(3, zlib.DEFLATED, 31)
                body = pack.compress(record(page_id, url, payload, keeper, revisit)) + pack.flush()
                out.write(body)
                index.append((page_id, url, at, offset, len(body), hashlib.sha1(payload).hexdigest(), "revisit" if revisit else "response", keeper if revisit else None))
                offset += len(body)
            kinds = (pa.int64(), pa.string(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64())
            columns = list(zip(*index, strict=True)) or [()] * 8
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], [f.split()[0] for f in INDEX.split(", ")])
        if out is not None:
            out.close()

    return cut(rows.select("page_id", "url", "html", "keeper").mapInArrow(write, INDEX), "warc-index")


def read_records(index: DataFrame, payloads: bool = True) -> DataFrame:
    """Records that the (selected) index rows name: page_id, url, payload_bytes, payload_digest, record_type, refers_to, payload."""
    # a task reads archives, not index rows: its share follows the bytes that the rows name
    total = index.agg(F.sum("length")).first()[0] or 0
    near = index.select("file", "offset", "length").repartitionByRange(max(1, math.ceil(total / TASK)), "file", "offset").sortWithinPartitions("file", "offset")
    names = ["page_id", "url", "payload_bytes", "payload_digest", "record_type", "refers_to", "payload"]
    kinds = [pa.int64(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.binary()]

    def read(batches):
        name, source = None, None
        for batch in batches:
            rows = list(zip(*(c.to_pylist() for c in batch.columns), strict=True))
            i = 0
            while i < len(rows):
                j, (file, start, length) = i + 1, rows[i]
                end = start + length
                while j < len(rows) and rows[j][0] == file and rows[j][1] - end <= GAP and rows[j][1] + rows[j][2] - start <= RANGE:
                    end, j = max(end, rows[j][1] + rows[j][2]), j + 1
                if file != name:
                    fs, path = pafs.FileSystem.from_uri(file)
                    name, source = file, fs.open_input_file(path)
                data = source.read_at(end - start, start)
                got = [parsed(zlib.decompress(data[o - start : o - start + n], 31)) for _, o, n in rows[i:j]]
                if not payloads:
                    got = [g | {"payload": None} for g in got]
                yield pa.RecordBatch.from_arrays([pa.array([g[c] for g in got], k) for c, k in zip(names, kinds, strict=True)], names)
                i = j

    return near.mapInArrow(read, "page_id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long, payload binary")


def round_trip(pages: DataFrame) -> DataFrame:
    """page_id, payload_bytes, payload_digest, record_type, refers_to as read back from written archives."""
    return read_records(write_archives(pages), payloads=False).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")
