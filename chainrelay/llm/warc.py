"""WARC archives with an index first: a row of path, offset, length, URL and digest for each record as it is written.

Each record is a gzip member of its own. Each writing task makes archives of its own, under a name of its own attempt, by a temporary name and a rename; only a finished
task's rows are in the index, so a repeated task leaves at most an unread file. Reading selects index rows, deals them by stretch of
archive, sorts them by offset, joins ranges that lie near each other and reads each joined range once.

A record's payload is the html in UTF-8 (null: empty). Among rows with equal payloads of 100 bytes or more, those with the
smallest page_id are responses and others revisit it; rows that repeat the smallest page_id are responses too. A null page_id counts as
larger than any number. Line breaks in URLs are percent-encoded; a null URL is empty. An empty table gives an empty index.
"""

from __future__ import annotations

import gzip
import hashlib
import uuid
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chainrelay.llm.common import shared_dir, store_of

LEAST = 100
ROLL = 256 << 20
STRETCH = 32 << 20
GAP = 64 << 10
LEVEL = 4
JOINED = 8 << 20
INDEX = "path string, offset long, length long, url string, payload_digest string, record_type string, page_id long, refers_to long"
_DATE = "2024-01-01T00:00:00Z"


def record(page_id, url, payload: bytes, digest: str, kind: str, refers_to) -> bytes:
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    body = http + payload if kind == "response" else http
    head = [
        "WARC/1.1", f"WARC-Type: {kind}", f"WARC-Record-ID: <urn:page:{'' if page_id is None else page_id}>", f"WARC-Date: {_DATE}",
        f"WARC-Target-URI: {(url or '').replace(chr(13), '%0D').replace(chr(10), '%0A')}", f"WARC-Payload-Digest: sha256:{digest}",
    ]
    if kind == "revisit":
        head += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: <urn:page:{refers_to}>"]
    head += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(body)}"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + body + b"\r\n\r\n"


def parsed(raw: bytes) -> dict:
    """A record's fields, the payload's length and digest; a response's payload is checked against its digest."""
    head, _, rest = raw.partition(b"\r\n\r\n")
    lines = head.decode().split("\r\n")
    fields = dict(x.split(": ", 1) if ": " in x else (x.rstrip(": "), "") for x in lines[1:])
    body = rest[: int(fields["Content-Length"])]
    if lines[0] != "WARC/1.1" or rest[len(body) :] != b"\r\n\r\n":
        raise ValueError("not a whole WARC record")
    http, _, payload = body.partition(b"\r\n\r\n")
    size = int(http.rpartition(b"Content-Length: ")[2])
    digest = fields["WARC-Payload-Digest"].removeprefix("sha256:")
    number = lambda k: int(v) if (v := fields.get(k, "")[10:-1]) else None
    if fields["WARC-Type"] == "response" and (len(payload) != size or hashlib.sha256(payload).hexdigest() != digest):
        raise ValueError(f"payload of {fields['WARC-Record-ID']} doesn't fit its digest")
    return {"page_id": number("WARC-Record-ID"), "url": fields["WARC-Target-URI"], "payload_bytes": size, "payload_digest": digest, "record_type": fields["WARC-Type"], "refers_to": number("WARC-Refers-To"), "payload": payload}


def _written(root: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, base = store_of(root)
        store.create_dir(base, recursive=True)
        out, name, at = None, "", 0
        for batch in batches:
            rows = []
            for page_id, url, html, digest, kind, refers_to in zip(*batch.columns, strict=True):
                if out is None:
                    name, at = f"{uuid.uuid4().hex}.warc.gz", 0
                    out = store.open_output_stream(f"{base}/{name}.tmp")
                page_id, url, digest, kind, refers_to = (x.as_py() for x in (page_id, url, digest, kind, refers_to))
                raw = gzip.compress(record(page_id, url, (html.as_py() or "").encode(), digest, kind, refers_to), LEVEL, mtime=0)
                out.write(raw)
                rows.append((f"{root}/{name}", at, len(raw), url, digest, kind, page_id, refers_to))
                at += len(raw)
                if at >= ROLL:
                    out.close()
                    store.move(f"{base}/{name}.tmp", f"{base}/{name}")
                    out = None
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), _TYPES, strict=True)], names=_NAMES) if rows else pa.RecordBatch.from_arrays([pa.array([], t) for t in _TYPES], names=_NAMES)
        if out is not None:
            out.close()
            store.move(f"{base}/{name}.tmp", f"{base}/{name}")

    return run


_NAMES = [x.split()[0] for x in INDEX.split(", ")]
_TYPES = [pa.string() if x.endswith("string") else pa.int64() for x in INDEX.split(", ")]


def write_archives(pages: DataFrame, root: str) -> DataFrame:
    """Writes every row of (page_id, url, html) below root; the index, read back from root/index."""
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), "url", "html", F.sha2(F.coalesce("html", F.lit("")), 256).alias("digest"))
    large = F.octet_length(F.coalesce("html", F.lit(""))) >= LEAST
    firsts = rows.where(large).groupBy("digest").agg(F.min("page_id").alias("first"), F.count("*").alias("n")).where("n > 1").select(F.col("digest").alias("_d"), "first")
    both = rows.join(firsts, F.col("digest") == F.col("_d"), "left")
    again = F.col("first").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("first"))
    marked = both.select("page_id", "url", "html", "digest", F.when(again, "revisit").otherwise("response").alias("kind"), F.when(again, F.col("first")).alias("refers_to"))
    marked.mapInArrow(_written(f"{root}/archives"), INDEX).write.mode("overwrite").parquet(f"{root}/index")
    return pages.sparkSession.read.schema(INDEX).parquet(f"{root}/index")


def _read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    names = ["page_id", "url", "payload_bytes", "payload_digest", "record_type", "refers_to", "payload"]
    kinds = [pa.int64(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.binary()]
    path, file = None, None
    for batch in batches:
        paths, offsets, lengths = (batch.column(c).to_pylist() for c in ("path", "offset", "length"))
        i = 0
        while i < len(paths):
            j, end = i + 1, offsets[i] + lengths[i]
            while j < len(paths) and paths[j] == paths[i] and 0 <= offsets[j] - end <= GAP and offsets[j] + lengths[j] - offsets[i] <= JOINED:
                end, j = offsets[j] + lengths[j], j + 1
            if paths[i] != path:
                path = paths[i]
                store, name = store_of(path)
                file = store.open_input_file(name)
            raw = file.read_at(end - offsets[i], offsets[i])
            found = [parsed(gzip.decompress(raw[offsets[k] - offsets[i] : offsets[k] - offsets[i] + lengths[k]])) for k in range(i, j)]
            yield pa.RecordBatch.from_arrays([pa.array([x[n] for x in found], t) for n, t in zip(names, kinds, strict=True)], names=names)
            i = j


def read_records(index: DataFrame) -> DataFrame:
    """The records of the given index rows: page_id, url, payload_bytes, payload_digest, record_type, refers_to, payload (empty for revisits)."""
    asked = index.select("path", "offset", "length").withColumn("stretch", F.expr(f"offset div {STRETCH}"))
    dealt = asked.repartition("path", "stretch").sortWithinPartitions("path", "offset").drop("stretch")
    return dealt.mapInArrow(_read, "page_id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long, payload binary")


def op7_warc(spark, sf_dir: str) -> DataFrame:
    from chainrelay.llm.common import table

    root = f"{shared_dir(spark).rstrip('/')}/warc-{uuid.uuid4().hex}"
    index = write_archives(table(spark, sf_dir, "pages"), root)
    return read_records(index).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


OP7_SQL = """
WITH p AS (SELECT page_id, encode(coalesce(html, '')) AS b FROM pages),
x AS (SELECT page_id, octet_length(b) AS n, sha256(b) AS h FROM p),
f AS (SELECT h, min(page_id) AS first FROM x WHERE n >= 100 GROUP BY h)
SELECT page_id, CAST(n AS BIGINT) AS payload_bytes, h AS payload_digest, CASE WHEN first IS NOT NULL AND page_id IS DISTINCT FROM first THEN 'revisit' ELSE 'response' END AS record_type,
  CASE WHEN first IS NOT NULL AND page_id IS DISTINCT FROM first THEN first END AS refers_to FROM x LEFT JOIN f USING (h)
"""
