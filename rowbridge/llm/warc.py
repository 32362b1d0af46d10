"""Deterministic sharded WARC writer and reader.

Records are range-sorted by key, one shard per range; a shard's files are rolled by compressed size.
Headers, record ids and digests are regenerated from the rows alone, so that a retried task writes the
same bytes.  A file is written under a temporary name, then renamed; only files that the manifest names
are read back.

Defined cases: a null payload is empty; a null url becomes "urn:none"; a null key is kept, sorts first and
comes back null; of equal payloads the row with the smallest non-null key is the response, of repeated rows
of that key the first in (url, digest) order; an empty table gives an empty manifest; further columns are
ignored.
"""

from __future__ import annotations

import base64
import hashlib
import io
import math
import re
import uuid
import zlib

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from rowbridge.llm.common import fresh_dir, staged, table

MANIFEST = "shard int, file string, bytes long, records long, first_key string, last_key string, sha256 string"
RECORDS = "key string, url string, payload_bytes long, payload_digest string, record_type string, refers_key string, file string, offset long, digest_ok boolean, payload binary"


def base32_sha1(data: bytes) -> str:
    return base64.b32encode(hashlib.sha1(data).digest()).decode()


def record_id(key: str | None, n: int) -> str:
    return f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'record:{key}:{n}')}>"


def safe_uri(url: str | None) -> str:
    """No blank or control character may enter a header line."""
    return re.sub(r"[\x00-\x20\x7f]", lambda m: f"%{ord(m[0]):02X}", url) if url else "urn:none"


def gzip_member(data: bytes, level: int) -> bytes:
    z = zlib.compressobj(level, zlib.DEFLATED, 31)
    return z.compress(data) + z.flush()


def build_record(key, n, url, payload: bytes, leader, revisit: bool, date: str) -> bytes:
    """One record; n tells rows of the same key apart."""
    digest = base32_sha1(payload)
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = http if revisit else http + payload
    head = ["WARC/1.1", f"WARC-Type: {'revisit' if revisit else 'response'}", f"WARC-Record-ID: {record_id(key, n)}", f"WARC-Date: {date}", f"WARC-Target-URI: {safe_uri(url)}"]
    if key is not None:
        head.append(f"WARC-Row-Key: {key}")
    if revisit:
        head += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: {record_id(leader, 0)}", "WARC-Truncated: length"]
        if leader is not None:
            head.append(f"WARC-Refers-To-Row-Key: {leader}")
    head += ["Content-Type: application/http; msgtype=response", f"WARC-Payload-Digest: sha1:{digest}", f"WARC-Block-Digest: sha1:{base32_sha1(block)}", f"Content-Length: {len(block)}"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def write_warc(spark: SparkSession, rows: DataFrame, out_dir: str, key: str = "page_id", url: str = "url", payload: str = "html", revisit_min_bytes: int = 0, shard_bytes: int = 32 << 20, roll_bytes: int = 8 << 20, level: int = 6, date: str = "2024-01-01T00:00:00Z") -> DataFrame:
    """Writes one record a row below out_dir; returns the committed manifest."""
    body = F.coalesce(F.col(payload).cast("binary"), F.lit(b""))
    base = rows.select(F.col(key).cast("string").alias("key"), F.col(key).alias("ord"), F.col(url).cast("string").alias("url"), body.alias("body"))
    slim = staged(spark, base.select("ord", "key", F.sha1("body").alias("sha"), F.length("body").cast("long").alias("n")), "warc-slim")
    # Partial sums first: a payload that a third of the rows share is one row a task.
    first = slim.filter(F.col("n") >= revisit_min_bytes).groupBy("sha").agg(F.min("ord").alias("lead_ord"), F.count("*").alias("c")).filter("c > 1")
    first = staged(spark, first.select("sha", F.col("lead_ord").cast("string").alias("leader")), "warc-first", few_files=True)
    marks = slim.select("ord", "key", "sha").join(first, "sha").select("ord", "key", F.lit(None).cast("string").alias("url"), F.lit(None).cast("binary").alias("body"), "sha", "leader", F.lit(0).alias("kind")).distinct()
    pages = base.select("ord", "key", "url", "body", F.sha1("body").alias("sha"), F.lit(None).cast("string").alias("leader"), F.lit(1).alias("kind"))
    total = slim.agg(F.sum("n").alias("n")).first().n or 0
    shards = max(1, math.ceil(total / shard_bytes))
    spread = marks.unionByName(pages).repartitionByRange(shards, "ord").sortWithinPartitions("ord", "kind", "url", "sha").drop("ord")

    manifest_names = [f.split()[0] for f in MANIFEST.split(", ")]

    def shard(batches):
        from pyarrow import fs
        from pyspark import TaskContext

        store, root = fs.FileSystem.from_uri(out_dir)
        store.create_dir(root, recursive=True)
        shard_no, done = TaskContext.get().partitionId(), []
        buffer, records, first_key, last_key = io.BytesIO(), 0, None, None
        at, leaders, seen, n = object(), {}, set(), 0

        def roll():
            nonlocal buffer, records, first_key
            data = buffer.getvalue()
            name = f"shard-{shard_no:06d}-{len(done):05d}.warc.gz"
            temporary = f"{root}/.{name}.{uuid.uuid4().hex}"
            with store.open_output_stream(temporary, compression=None) as out:
                out.write(data)
            store.move(temporary, f"{root}/{name}")
            done.append((shard_no, name, len(data), records, first_key, last_key, hashlib.sha256(data).hexdigest()))
            buffer, records, first_key = io.BytesIO(), 0, None

        for batch in batches:
            for key_, url_, body_, sha, leader, kind in zip(*(batch.column(c).to_pylist() for c in ("key", "url", "body", "sha", "leader", "kind")), strict=True):
                if key_ != at:
                    at, leaders, seen, n = key_, {}, set(), 0
                if kind == 0:
                    leaders[sha] = leader
                    continue
                revisit = sha in leaders and (leaders[sha] != key_ or sha in seen)
                if not records:
                    first_key = key_
                # Number 0 is the response that revisits name.
                number = 0 if sha in leaders and not revisit else (n := n + 1)
                buffer.write(gzip_member(build_record(key_, number, url_, body_, leaders.get(sha), revisit, date), level))
                seen.add(sha)
                records, last_key = records + 1, key_
                if buffer.tell() >= roll_bytes:
                    roll()
        if records:
            roll()
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*done, strict=True) if done else [[]] * 7, (pa.int32(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string()), strict=True)], names=manifest_names)

    manifest = spread.mapInArrow(shard, MANIFEST)
    manifest.write.parquet(f"{out_dir}/_manifest")
    return spark.read.schema(T._parse_datatype_string(MANIFEST)).parquet(f"{out_dir}/_manifest")


def read_warc(spark: SparkSession, out_dir: str, keep_payload: bool = True) -> DataFrame:
    """All records of the committed files; digests are computed again and compared."""

    def parse(batches):
        from pyarrow import fs

        store, root = fs.FileSystem.from_uri(out_dir)
        for batch in batches:
            for name, size in zip(batch.column("file").to_pylist(), batch.column("bytes").to_pylist(), strict=True):
                rows = []
                with store.open_input_stream(f"{root}/{name}", compression=None) as stream:
                    for at, h, block in members(stream, name, size):
                        http, _, body = block.partition(b"\r\n\r\n")
                        length = int(re.search(rb"Content-Length: (\d+)", http)[1])
                        digest, kind = h["WARC-Payload-Digest"].removeprefix("sha1:"), h["WARC-Type"]
                        ok = base32_sha1(block) == h["WARC-Block-Digest"].removeprefix("sha1:") and (kind == "revisit" or base32_sha1(body) == digest and len(body) == length)
                        rows.append((h.get("WARC-Row-Key"), h["WARC-Target-URI"], length, digest, kind, h.get("WARC-Refers-To-Row-Key"), name, at, ok, body if keep_payload and kind == "response" else None))
                        if len(rows) == 500:
                            yield packed(rows)
                            rows = []
                if rows:
                    yield packed(rows)

    def members(stream, name, size):
        """(offset, headers, block) of each gzip member; the file is streamed."""
        at, held = 0, b""
        while at < size:
            z, parts, used = zlib.decompressobj(31), [], 0
            while not z.eof:
                held = held or stream.read(1 << 16)
                if not held:
                    raise ValueError(f"{name} ends inside a record")
                parts.append(z.decompress(held))
                used += len(held) - len(z.unused_data)
                held = z.unused_data
            head, _, rest = b"".join(parts).partition(b"\r\n\r\n")
            fields = dict(x.split(": ", 1) for x in head.decode().split("\r\n")[1:])
            yield at, fields, rest[: int(fields["Content-Length"])]
            at += used

    schema = T._parse_datatype_string(RECORDS)
    arrow = pa.schema([(f.name, {"string": pa.string(), "bigint": pa.int64(), "boolean": pa.bool_(), "binary": pa.binary()}[f.dataType.simpleString()]) for f in schema.fields])

    def packed(rows):
        return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), arrow, strict=True)], schema=arrow)

    manifest = spark.read.schema(T._parse_datatype_string(MANIFEST)).parquet(f"{out_dir}/_manifest")
    files = manifest.count()
    # A few files a task; only committed files are opened.
    return manifest.select("file", "bytes").repartition(max(1, min(files, 1 + files // 4, 10_000)), "file").mapInArrow(parse, RECORDS)


def op1_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Writes pages as archives and reads them back."""
    out = fresh_dir(spark, "warc")
    pages = table(spark, sf_dir, "pages")
    write_warc(spark, pages, out)
    kind = pages.schema["page_id"].dataType
    return read_warc(spark, out, keep_payload=False).select(F.col("key").cast(kind).alias("page_id"), "payload_bytes", "payload_digest", "record_type", F.col("refers_key").cast(kind).alias("refers_to"))


# The digest in base32: its 40 hex digits as bits, five at a time.
OP1_SQL = r"""
WITH p AS (SELECT page_id, coalesce(html, '') AS html FROM pages),
h AS (SELECT page_id, octet_length(encode(html))::BIGINT AS payload_bytes, sha1(html) AS hex FROM p),
b AS (SELECT *, list_aggregate(list_transform(range(1, 41), lambda i: right('000' || bin((strpos('0123456789abcdef', substr(hex, i, 1)) - 1)), 4)), 'string_agg', '') AS bits FROM h),
d AS (SELECT page_id, payload_bytes, list_aggregate(list_transform(range(0, 32), lambda g: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567',
        (1 + 16 * substr(bits, (5 * g + 1)::INT, 1)::INT + 8 * substr(bits, (5 * g + 2)::INT, 1)::INT + 4 * substr(bits, (5 * g + 3)::INT, 1)::INT
         + 2 * substr(bits, (5 * g + 4)::INT, 1)::INT + substr(bits, (5 * g + 5)::INT, 1)::INT)::INT, 1)), 'string_agg', '') AS payload_digest FROM b),
f AS (SELECT payload_digest, min(page_id) AS leader FROM d GROUP BY 1)
SELECT page_id, payload_bytes, d.payload_digest, CASE WHEN page_id = leader THEN 'response' ELSE 'revisit' END AS record_type,
  CASE WHEN page_id <> leader THEN leader END AS refers_to
FROM d JOIN f USING (payload_digest)
"""
