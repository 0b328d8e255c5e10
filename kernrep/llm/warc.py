"""WARC archives as chunked record tables (operator 5).

An archive is a table with a row per chunk: (archive, record_id, chunk, chunks, data). The data of a record's rows in the
order of their chunk numbers are that record's bytes in WARC/1.1; the rows of an archive one after the other are a WARC
file. A payload over ``chunk_bytes`` becomes a segmented record: the first chunk carries the record's own header, the
others are ``continuation`` records, each with its segment number, the last with the total length. So every row
is a whole WARC record of bounded size. A payload is held only as the text cell that it came from: chunks are windows on that
cell's bytes and leave Python a bounded number at a time.

Digests are SHA-1 over the payload's chunks in order; on reading they are carried from one row to the next, so records
are never put together. Payloads that are equal (digest and length) are written once: the record with the largest id is
the ``response``, the others ``revisit`` it and store no payload, only its digest, length and the record they refer to.

Reading parses headers and hashes blocks: rows of unsegmented records where they are, segments after a shuffle by record.
Null payload: empty. Null ids: their records are read back with a null id, and lose to any other. Rows that repeat an id: with
equal payloads all with the largest id are responses, told apart by a number after the digest from the second on; with different
payloads each is a record of its own, told apart by the digest. Null urls become ``urn:no-url``. Line breaks in urls are percent-encoded. Only the
three named columns are read, so no other column can clash. Empty table: no archives.
"""

from __future__ import annotations

import base64
import hashlib
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from .common import cut, shared_dir, small_batches

CHUNK_BYTES, ARCHIVE_BYTES = 1 << 18, 1 << 26
#: Chunks that leave Python in one batch.
CHUNKS_AT_ONCE = 128
CRLF = "\r\n"
#: Fixed value: the date written to records, as the tables have none.
DATE = "2024-01-01T00:00:00Z"


def chunk_rows(df: DataFrame, payload_col: str, chunk_bytes: int, carry: tuple[str, ...] = ()) -> DataFrame:
    """(carry, length, chunk from 1, chunks, data): a row per chunk of the payload's UTF-8; an empty payload has one chunk.

    Chunks are windows on the batch's own buffer: nothing is copied until a few of them at a time are written out.
    """
    inner = df.select(*carry, F.coalesce(F.col(payload_col).cast("string"), F.lit("")).alias("__payload"))
    schema = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in inner.schema.fields[:-1]), "length long, chunk int, chunks int, data binary"])
    names = [*carry, "length", "chunk", "chunks", "data"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ends, data = _buffers(b.column(b.num_columns - 1))
            length = np.diff(ends)
            n = np.maximum(1, -(-length // chunk_bytes))
            row = np.repeat(np.arange(len(length)), n)
            k = np.arange(len(row)) - np.repeat(np.cumsum(n) - n, n)
            cuts = np.r_[ends[:-1][row] + k * chunk_bytes, ends[-1:]]
            for i in range(0, len(row), CHUNKS_AT_ONCE):
                some = slice(i, i + CHUNKS_AT_ONCE)
                at, m = pa.array(row[some]), len(row[some])
                offsets = (cuts[i : i + m + 1] - cuts[i]).astype(np.int32)
                chunks = pa.Array.from_buffers(pa.binary(), m, [None, pa.py_buffer(offsets), data.slice(int(cuts[i]), int(offsets[-1]))])
                yield pa.RecordBatch.from_arrays([*(c.take(at) for c in b.columns[:-1]), pa.array(length[row[some]]), pa.array((k[some] + 1).astype(np.int32)), pa.array(n[row[some]].astype(np.int32)), chunks], names=names)

    return inner.mapInArrow(run, schema)


def _buffers(text: pa.Array) -> tuple[np.ndarray, pa.Buffer]:
    """(where each value begins and the last one ends, all bytes) of a text column without nulls; nothing is copied."""
    wide = pa.types.is_large_string(text.type)
    offsets, data = text.buffers()[1], text.buffers()[2]
    if not len(text):
        return np.zeros(1, np.int64), pa.py_buffer(b"")
    ends = np.frombuffer(offsets, np.int64 if wide else np.int32)[text.offset : text.offset + len(text) + 1].astype(np.int64)
    return ends, data if data is not None else pa.py_buffer(b"")


def payload_digests(df: DataFrame, id_col: str, url_col: str, payload_col: str, chunk_bytes: int) -> DataFrame:
    """(id, url, length, digest): SHA-1 over the payload's chunks in order, each a window on the batch's buffer."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ends, data = _buffers(b.column(2))
            view, out = memoryview(data), []
            for s, e in zip(ends[:-1].tolist(), ends[1:].tolist(), strict=True):
                h = hashlib.sha1()
                for i in range(s, e, chunk_bytes):
                    h.update(view[i : min(e, i + chunk_bytes)])
                out.append(base64.b32encode(h.digest()).decode())
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(np.diff(ends)), pa.array(out, pa.string())], names=["id", "url", "length", "digest"])

    small_batches(df.sparkSession)
    source = df.select(F.col(id_col).cast("long").alias("id"), F.col(url_col).cast("string").alias("url"), F.coalesce(F.col(payload_col).cast("string"), F.lit("")).alias("payload"))
    return source.mapInArrow(run, "id long, url string, length long, digest string")


def plan_records(digests: DataFrame, least_bytes: int) -> DataFrame:
    """digests with type and refers_to: which record of equal payloads holds it."""
    top = digests.where(F.col("length") >= least_bytes).groupBy("digest", "length").agg(F.max("id").alias("holder"))
    d = digests.join(top, ["digest", "length"], "left")
    again = F.coalesce(F.col("id") < F.col("holder"), F.col("id").isNull() & F.col("holder").isNotNull())
    return d.select("id", "url", "length", "digest", F.when(again, "revisit").otherwise("response").alias("type"), F.when(again, F.col("holder")).alias("refers_to"))


def _uri(id_col: Column, digest: Column, n: Column | None = None, chunk: Column | None = None) -> Column:
    parts = [F.lit("urn:record:"), F.coalesce(id_col.cast("string"), F.lit("null")), F.lit(":"), digest]
    if n is not None:  # the first of rows that repeat id and payload has the plain id, which a revisit refers to
        parts.append(F.when(n > 0, F.concat(F.lit("."), n.cast("string"))).otherwise(""))
    return F.concat(*parts, *([F.lit(":"), chunk.cast("string")] if chunk is not None else []))


def _numbered(rows: DataFrame, repeated: DataFrame | None, id_col: str, sha_col: str, url_col: str) -> DataFrame:
    """rows with __n: 0, 1, 2 and so on within rows of one id and digest. repeated(__id, __sha): where there is more than one; only those rows are dealt anew."""
    if repeated is None:
        return rows.withColumn("__n", F.lit(0))
    key = rows[id_col].cast("long").eqNullSafe(repeated["__id"]) & (rows[sha_col] == repeated["__sha"])
    order = W.partitionBy(id_col, sha_col).orderBy(url_col)
    return rows.join(repeated, key, "left_anti").withColumn("__n", F.lit(0)).unionByName(rows.join(repeated, key, "left_semi").withColumn("__n", F.row_number().over(order) - 1))


def record_rows(df: DataFrame, id_col: str = "page_id", url_col: str = "url", payload_col: str = "html", least_bytes: int = 0, chunk_bytes: int = CHUNK_BYTES, archive_bytes: int = ARCHIVE_BYTES) -> DataFrame:
    """(archive, record_id, chunk, chunks, data): the archives' rows, not yet written."""
    plan = cut(plan_records(payload_digests(df, id_col, url_col, payload_col, chunk_bytes), least_bytes))
    total = plan.where("type = 'response'").agg(F.sum("length")).first()[0] or 0
    archives = max(1, -(-total // archive_bytes))
    # a revisit needs no payload; a response is found again by id and digest
    text = F.coalesce(F.col(payload_col).cast("string"), F.lit(""))
    source = df.select(F.col(id_col), F.col(url_col), text.alias(payload_col), F.sha1(F.encode(text, "UTF-8")).alias("__sha"))
    sha = F.lower(F.hex(_unbase32(F.col("digest")))).alias("__sha")
    key = plan.where("type = 'revisit'").select(F.col("id").alias("__id"), sha).distinct()
    stays = source.join(key, source[id_col].cast("long").eqNullSafe(key["__id"]) & (source["__sha"] == key["__sha"]), "left_anti")
    repeated = cut(plan.groupBy("id", "digest").agg(F.count("*").alias("n")).where("n > 1").select(F.col("id").alias("__id"), sha))
    repeated = None if repeated.isEmpty() else repeated
    stays = _numbered(stays, repeated, id_col, "__sha", url_col)
    stays = stays.select(F.col(id_col).cast("long").alias("id"), F.col(url_col).cast("string").alias("url"), _base32(F.col("__sha")).alias("digest"), F.col("__n").cast("int").alias("n"), F.col(payload_col).alias("payload"))
    body = chunk_rows(stays, "payload", chunk_bytes, ("id", "url", "digest", "n"))
    body = body.select("id", "url", "digest", "n", "length", F.lit("response").alias("type"), F.lit(None).cast("long").alias("refers_to"), "chunk", "chunks", "data")
    again = _numbered(plan.where("type = 'revisit'").withColumn("__sha", sha), repeated, "id", "__sha", "url")
    again = again.select("id", "url", "digest", F.col("__n").cast("int").alias("n"), "length", "type", "refers_to", F.lit(1).alias("chunk"), F.lit(1).alias("chunks"), F.lit(b"").alias("data"))
    rows = body.unionByName(again)
    one = F.col("chunk") == 1
    uri = _uri(F.col("id"), F.col("digest"), F.col("n"))
    url = F.regexp_replace(F.regexp_replace(F.coalesce("url", F.lit("urn:no-url")), "\r", "%0D"), "\n", "%0A")

    def line(name: str, value: Column, when: Column | None = None) -> Column:
        text = F.concat(F.lit(f"{name}: "), value, F.lit(CRLF))
        return text if when is None else F.when(when, text).otherwise("")

    many = F.col("chunks") > 1
    header = F.concat(
        F.lit("WARC/1.1" + CRLF),
        line("WARC-Type", F.when(one, F.col("type")).otherwise("continuation")),
        line("WARC-Record-ID", F.concat(F.lit("<"), F.when(one, uri).otherwise(_uri(F.col("id"), F.col("digest"), F.col("n"), F.col("chunk"))), F.lit(">"))),
        line("WARC-Target-URI", url),
        F.lit(f"WARC-Date: {DATE}{CRLF}"),
        line("WARC-Payload-Digest", F.concat(F.lit("sha1:"), F.col("digest")), one),
        line("WARC-Payload-Length", F.col("length").cast("string"), F.col("type") == "revisit"),
        line("WARC-Refers-To", F.concat(F.lit("<"), _uri(F.col("refers_to"), F.col("digest")), F.lit(">")), F.col("refers_to").isNotNull()),
        line("WARC-Segment-Number", F.col("chunk").cast("string"), many),
        line("WARC-Segment-Origin-ID", F.concat(F.lit("<"), uri, F.lit(">")), many & ~one),
        line("WARC-Segment-Total-Length", F.col("length").cast("string"), many & (F.col("chunk") == F.col("chunks"))),
        line("Content-Length", F.octet_length("data").cast("string")),
        F.lit(CRLF),
    )
    data = F.concat(F.encode(header, "UTF-8"), F.col("data"), F.lit(b"\r\n\r\n"))
    archive = F.pmod(F.xxhash64(uri), F.lit(archives))
    return rows.select(archive.alias("archive"), uri.alias("record_id"), "chunk", "chunks", data.alias("data"))


def _unbase32(text: Column) -> Column:
    """Bytes of an upper-case base32 text of 32 characters, by its 5-bit digits."""
    digits = F.translate(text, "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567", "0123456789abcdefghijklmnopqrstuv")
    parts = [F.lpad(F.conv(F.substring(digits, 1 + 8 * i, 8), 32, 16), 10, "0") for i in range(4)]
    return F.unhex(F.concat(*parts))


def _base32(hex_text: Column) -> Column:
    parts = [F.lpad(F.lower(F.conv(F.substring(hex_text, 1 + 10 * i, 10), 16, 32)), 8, "0") for i in range(4)]
    return F.translate(F.concat(*parts), "0123456789abcdefghijklmnopqrstuv", "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567")


def write_archives(rows: DataFrame, path: str) -> None:
    """Write record rows as a chunked record table."""
    rows.write.mode("overwrite").parquet(path)


def parse_record(data: bytes | memoryview) -> tuple[dict[str, str], memoryview]:
    """(headers in lower case with the version under ``""``, block) of one whole record."""
    view = memoryview(data)
    head = bytes(view[: 1 << 16]).partition(b"\r\n\r\n")
    if not head[1]:
        head = bytes(view).partition(b"\r\n\r\n")
    lines = head[0].decode("utf-8", "replace").split(CRLF)
    found = {"": lines[0]}
    for x in lines[1:]:
        name, _, value = x.partition(":")
        found[name.strip().lower()] = value.strip()
    if not lines[0].startswith("WARC/"):
        raise ValueError("no WARC record")
    start = len(head[0]) + 4
    block = view[start : start + int(found["content-length"])]
    if bytes(view[start + len(block) :]) != b"\r\n\r\n":
        raise ValueError("a record's length doesn't fit its header")
    return found, block


_READ = "record_id string, id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long, declared string"


def _id_of(uri: str | None) -> int | None:
    part = uri.strip("<>").split(":")[2] if uri else "null"
    return None if part == "null" else int(part)


def _told(h: dict[str, str], length: int, digest: str) -> dict:
    declared = h.get("warc-payload-digest", "").removeprefix("sha1:")
    again = h["warc-type"] == "revisit"
    return {
        "record_id": h["warc-record-id"].strip("<>"), "id": _id_of(h["warc-record-id"]), "url": h.get("warc-target-uri"),
        "payload_bytes": int(h["warc-payload-length"]) if again else length, "payload_digest": declared if again else digest,
        "record_type": h["warc-type"], "refers_to": _id_of(h["warc-refers-to"]) if "warc-refers-to" in h else None, "declared": declared,
    }


def _records(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows sorted by record and chunk: the digest goes on from chunk to chunk, also over batches."""
    schema = pa.schema([(n, pa.int64() if t == "long" else pa.string()) for n, t in (x.split() for x in _READ.split(", "))])
    h, head, length = hashlib.sha1(), {}, 0
    for b in batches:
        out = []
        for chunk, chunks, data in zip(b.column("chunk").to_pylist(), b.column("chunks").to_pylist(), b.column("data"), strict=True):
            found, block = parse_record(data.as_buffer())
            if chunk == 1:
                h, head, length = hashlib.sha1(), found, 0
            h.update(block)
            length += len(block)
            if chunk == chunks:
                out.append(_told(head, length, base64.b32encode(h.digest()).decode()))
        yield pa.RecordBatch.from_pylist(out, schema=schema)


def read_archives(spark: SparkSession, path: str) -> DataFrame:
    """One row per record: its id, url, payload length and digest as read (for a revisit those of the payload it refers to), type, refers_to and the declared digest."""
    rows = spark.read.parquet(path).select("record_id", "chunk", "chunks", "data")
    whole = rows.where("chunks = 1").mapInArrow(_records, _READ)
    parts = rows.where("chunks > 1").repartition("record_id").sortWithinPartitions("record_id", "chunk").mapInArrow(_records, _READ)
    return whole.unionAll(parts)


def round_trip(df: DataFrame, id_col: str = "page_id", url_col: str = "url", payload_col: str = "html", least_bytes: int = 0, path: str | None = None, **sizes: int) -> DataFrame:
    """Write df's archives to path (a folder of its own in the shared one by default) and read them back."""
    spark = df.sparkSession
    path = path or f"{shared_dir(spark)}/warc-{uuid.uuid4().hex}"
    write_archives(record_rows(df, id_col, url_col, payload_col, least_bytes, **sizes), path)
    return read_archives(spark, path)


def export_files(spark: SparkSession, path: str, to: str) -> DataFrame:
    """Write the archives of a chunked record table as .warc files below ``to`` (any file system that pyarrow opens); (archive, file, bytes)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyarrow import fs

        where, base = fs.FileSystem.from_uri(to)
        where.create_dir(base, recursive=True)
        now, out, done = None, None, []
        for b in batches:
            for a, d in zip(b.column("archive").to_pylist(), b.column("data"), strict=True):
                if a != now:
                    if out:
                        out.close()
                        where.move(f"{base}/{now:08d}.part", f"{base}/{now:08d}.warc")
                    now, out = a, where.open_output_stream(f"{base}/{a:08d}.part")
                    done.append([a, f"{base}/{a:08d}.warc", 0])
                out.write(d.as_buffer())
                done[-1][2] += d.as_buffer().size
        if out:
            out.close()
            where.move(f"{base}/{now:08d}.part", f"{base}/{now:08d}.warc")
        cols = list(zip(*done, strict=True)) or [[], [], []]
        yield pa.RecordBatch.from_arrays([pa.array(cols[0], pa.int64()), pa.array(cols[1], pa.string()), pa.array(cols[2], pa.int64())], names=["archive", "file", "bytes"])

    rows = spark.read.parquet(path).select("archive", "record_id", "chunk", "data")
    return rows.repartition("archive").sortWithinPartitions("archive", "record_id", "chunk").select("archive", "data").mapInArrow(run, "archive long, file string, bytes long")
