"""WARC writing with revisit records, and reading back.

Headers alone are shuffled by payload digest and decide which rows are revisits. Payloads
stay in their tasks: rows that a Bloom filter of the revisits does not hold are written where
they are read, and its few false positives (known exactly from the headers) in a second pass.
A record is one gzip member, its closing line ends included. Spark's text writer puts an
empty member between records, so files appear only when Spark commits them, in any store
Spark can write.
"""

from __future__ import annotations

import base64
import gzip
import uuid
import zlib
from datetime import datetime, timezone

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Bloom, _written, forget, held, save, shared_dir, small_batches

_BETWEEN = gzip.compress(b"", 9, mtime=0)
#: Payload sizes that share a file, and the rows a file of each may hold: no file passes 256 MB of payload (one larger payload is a file).
_TIERS = ((16 << 10, 16384), (256 << 10, 1024), (4 << 20, 64), (64 << 20, 4), (None, 1))


def _clean(url) -> str:
    return "".join(c if 32 < ord(c) < 127 else "".join(f"%{b:02X}" for b in c.encode()) for c in url or "urn:unknown")


def headers(pages: DataFrame, id_col: str = "page_id", text_col: str = "html", url_col: str | None = None) -> DataFrame:
    """``page_id, url, payload_bytes, payload_digest`` of every row: the payload itself stays where it is."""
    payload = F.coalesce(F.col(text_col), F.lit("")).cast("binary")
    url = F.col(url_col).cast("string") if url_col else F.lit(None).cast("string")
    return pages.select(F.col(id_col).cast("long").alias("page_id"), url.alias("url"), F.octet_length(payload).cast("long").alias("payload_bytes"), F.sha1(payload).alias("payload_digest"))


def originals(heads: DataFrame, least_bytes: int = 1000) -> DataFrame:
    """Digests of payloads that several records share, with the largest page id of each and its url."""
    big = heads.where(F.col("payload_bytes") >= least_bytes)
    return big.groupBy("payload_digest").agg(F.max("page_id").alias("original"), F.max_by("url", "page_id").alias("original_url"), F.count("*").alias("n")).where("n > 1 and original is not null").drop("n")


def _record_id(page_id, digest) -> str:
    """Rows of one id and payload share a record id; they are the same record."""
    return f"<urn:page:{'' if page_id is None else page_id}:{digest}>"


def _member(page_id, url, kind, digest, refers_to, refers_url, payload, date) -> bytes:
    lines = ["WARC/1.1", f"WARC-Type: {kind}", f"WARC-Record-ID: {_record_id(page_id, digest)}", f"WARC-Date: {date}", f"WARC-Target-URI: {_clean(url)}"]
    lines.append(f"WARC-Payload-Digest: sha1:{base64.b32encode(bytes.fromhex(digest)).decode()}")
    http = "HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n"
    if kind == "revisit":
        lines += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: {_record_id(refers_to, digest)}"]
        lines += [f"WARC-Refers-To-Target-URI: {_clean(refers_url)}", f"WARC-Refers-To-Date: {date}"]
        block = (http + "\r\n").encode()
    else:
        block = f"{http}Content-Length: {len(payload)}\r\n\r\n".encode() + payload
    lines += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}", "", ""]
    return gzip.compress("\r\n".join(lines).encode() + block + b"\r\n\r\n", 6, mtime=0)


def _key(id_col: str):
    return F.xxhash64("payload_digest", F.coalesce(F.col(id_col), F.lit(-1)), F.col(id_col).isNull())


def _responses(date: str):
    def kernel(batches):
        for b in batches:
            out = [_member(*(b.column(k)[i].as_py() for k in (1, 2)), "response", b.column(3)[i].as_py(), None, None, b.column(4)[i].as_py(), date) for i in range(b.num_rows)]
            yield pa.RecordBatch.from_arrays([pa.array(out, pa.binary())], names=["value"])

    return kernel


def _write(members: DataFrame, path: str, per_file: int) -> None:
    lines = members.select(F.col("value").cast("string").alias("value"))
    lines.write.option("encoding", "ISO-8859-1").option("lineSep", _BETWEEN.decode("latin-1")).option("maxRecordsPerFile", per_file).text(path)


def write_archives(pages: DataFrame, path: str, id_col: str = "page_id", url_col: str = "url", text_col: str = "html", least_bytes: int = 1000, date: str | None = None) -> None:
    """Write a record per row of ``pages`` under ``path``; equal payloads become revisits of one response.

    Of rows with equal payloads of at least ``least_bytes`` the largest page id (and any
    repeated row of it) is the response. Null payloads are empty, null ids are the smallest,
    null urls become ``urn:unknown``; extra columns are ignored.
    """
    spark = pages.sparkSession
    small_batches(spark)
    date = date or datetime.now(timezone.utc).strftime("%Y-%m-%dT%H:%M:%SZ")
    heads = save(headers(pages, id_col, text_col, url_col), "headers")
    best = save(originals(heads, least_bytes), "originals")
    revisits = heads.join(best, "payload_digest").where(~F.col("page_id").eqNullSafe(F.col("original")))
    revisits = save(revisits.select(_key("page_id").alias("key"), "page_id", "url", "payload_digest", "original", "original_url"), "revisits")

    def visits(batches):
        for b in batches:
            rows = zip(*(c.to_pylist() for c in b.columns))
            out = [_member(i, url, "revisit", digest, original, other, None, date) for _, i, url, digest, original, other in rows]
            yield pa.RecordBatch.from_arrays([pa.array(out, pa.binary())], names=["value"])

    n = revisits.count()
    if n:
        _write(revisits.mapInArrow(visits, "value binary"), f"{path}/revisits", _TIERS[0][1])
    bloom = spark.sparkContext.broadcast(Bloom(revisits.select("key").distinct(), n))
    payload = F.coalesce(F.col(text_col), F.lit("")).cast("binary")
    size, kind = F.octet_length(payload), "key long, page_id long, url string, payload_digest string, payload binary"
    rows = pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url_col).cast("string").alias("url"), payload.alias("payload"), F.sha1(payload).alias("payload_digest"), size.alias("size"))
    rows = rows.select(_key("page_id").alias("key"), "page_id", "url", "payload_digest", "payload", "size")
    edges = [t for t, _ in _TIERS if t]
    tier = lambda c: sum((F.when(F.col(c) > e, 1).otherwise(0) for e in edges), F.lit(0))
    used = [r["t"] for r in heads.select(tier("payload_bytes").alias("t")).distinct().collect()]
    for t in sorted(used) or [0]:
        mine = rows.where(tier("size") == t).drop("size").mapInArrow(held(bloom, False), kind)
        _write(mine.mapInArrow(_responses(date), "value binary"), f"{path}/responses-{t}", _TIERS[t][1])
    if n:  # responses that the filter took for revisits
        again = heads.select(_key("page_id").alias("key"), "page_id", "payload_digest").mapInArrow(held(bloom, True), "key long, page_id long, payload_digest string")
        wrong = save(again.join(revisits.select("key"), "key", "left_anti").select("key").distinct(), "wrong")
        m = wrong.count()
        if m:
            second = spark.sparkContext.broadcast(Bloom(wrong, m))
            mine = rows.drop("size").mapInArrow(held(second, True), kind).join(wrong, "key", "left_semi")
            _write(mine.mapInArrow(_responses(date), "value binary"), f"{path}/responses-again", 1)
    forget(best, revisits, heads)


def _records(data: bytes):
    """Each record of an archive: what its gzip member holds, without the closing line ends."""
    view, at = memoryview(data), 0
    while at < len(view):
        d = zlib.decompressobj(31)
        part = []
        while not d.eof:
            step = view[at : at + 65536]
            if not len(step):
                raise ValueError("the archive ends inside a record")
            part.append(d.decompress(step))
            at += len(step) - len(d.unused_data)
        text = b"".join(part)
        if text:
            if not text.endswith(b"\r\n\r\n"):
                raise ValueError("a record does not end in two line ends")
            yield text[:-4]


def _parse(record: bytes):
    import hashlib

    head, _, block = record.partition(b"\r\n\r\n")
    fields = dict(x.split(": ", 1) for x in head.decode().split("\r\n")[1:])
    if len(block) != int(fields["Content-Length"]):
        raise ValueError(f"{fields['WARC-Record-ID']}: the block has {len(block)} bytes")
    digest = base64.b32decode(fields["WARC-Payload-Digest"].removeprefix("sha1:")).hex()
    number = lambda x: int(x) if (x := fields.get(x, "<urn:page::>")[10:-1].split(":")[0]) else None
    size = None
    if fields["WARC-Type"] == "response":
        payload = block.partition(b"\r\n\r\n")[2]
        size = len(payload)
        if hashlib.sha1(payload).hexdigest() != digest:
            raise ValueError(f"{fields['WARC-Record-ID']}: the payload does not have its digest")
    return number("WARC-Record-ID"), size, digest, fields["WARC-Type"], number("WARC-Refers-To")


def read_archives(spark: SparkSession, path: str) -> DataFrame:
    """Records of the archives under ``path``; lengths and digests are checked on the way."""
    names = ["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to"]
    kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64()]

    def kernel(batches):
        for b in batches:
            for i in range(b.num_rows):
                rows = [_parse(r) for r in _records(b.column(0)[i].as_py())]
                yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], kind) for k, kind in enumerate(kinds)], names=names)

    files = spark.read.format("binaryFile").option("pathGlobFilter", "part-*").option("recursiveFileLookup", "true").load(path).select("content")
    return files.mapInArrow(kernel, "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long")


def resolve(records: DataFrame) -> DataFrame:
    """Revisit records joined to the responses they refer to, which give the payload's size."""
    records = save(records, "records")
    whole = save(records.where("record_type = 'response'").groupBy(F.col("page_id").alias("refers_to")).agg(F.max("payload_bytes").alias("size")), "sizes")
    return records.join(whole, "refers_to", "left").select("page_id", F.coalesce("payload_bytes", "size").alias("payload_bytes"), "payload_digest", "record_type", "refers_to")


def round_trip(pages: DataFrame, path: str | None = None, **options) -> DataFrame:
    """Write ``pages`` as archives, read them back and resolve the revisits."""
    spark = pages.sparkSession
    if path is None:
        path = f"{shared_dir(spark)}/warc-{uuid.uuid4().hex}"
        _written.append((spark, path))
    write_archives(pages, path, **options)
    return resolve(read_archives(spark, path))


ORACLE = """
WITH h AS (SELECT page_id, octet_length(encode(coalesce(html, '')))::BIGINT AS payload_bytes, sha1(coalesce(html, '')) AS payload_digest FROM pages),
b AS (SELECT payload_digest, max(page_id) AS original FROM h WHERE payload_bytes >= 1000 GROUP BY 1 HAVING count(*) > 1)
SELECT page_id, payload_bytes, h.payload_digest,
       CASE WHEN original IS NOT NULL AND page_id IS DISTINCT FROM original THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN page_id IS DISTINCT FROM original THEN original END AS refers_to
FROM h LEFT JOIN b ON h.payload_digest = b.payload_digest
"""
