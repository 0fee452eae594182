"""WARC archives as a chunked record table.

A record is rows of (record_id, chunk_no): chunk 0 holds the WARC header block and, for a
response, the HTTP header after it, the next ones at most ``CHUNK`` payload bytes each, the last one
the closing line ends.  Every payload chunk carries the SHA-1 and the length of the payload up
to its end, so a reader streams the rows in order with one running digest, checks it at each
chunk, and never holds a record.  The writer cuts payloads in the engine, from the bytes of the
table's row, and digests them chunk by chunk, so no record is built up there either.
Concatenating the chunks of all records gives a valid WARC/1.1 file.
"""

from __future__ import annotations

import hashlib
import uuid

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dyngraph.plans.durable import materialise, ship_code

CHUNK, REVISIT_FROM = 64 * 1024, 1000
DATE = "2024-01-01T00:00:00Z"
_SCHEMA = "record_id bigint, chunk_no int, data binary, sha1 string, length bigint, bucket int"
_NAMES = ["record_id", "chunk_no", "data", "sha1", "length", "bucket"]


def _name(page_id, sha1: str, record_id: int, kept) -> str:
    """Record id: of a response that others revisit by its page and payload, so that they can name it; else by number."""
    named = uuid.uuid5(uuid.NAMESPACE_URL, f"{page_id}/{sha1}") if kept else uuid.UUID(int=record_id)
    return f"<urn:uuid:{named}>"


def _header(kind: str, record_id: int, page_id, url, size: int, sha1: str, refers_to, kept: bool) -> bytes:
    """Header block; a revisit keeps the payload's digest and length but not its bytes."""
    http = b"" if kind == "revisit" else f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {size}\r\n\r\n".encode()
    lines = ["WARC/1.1", f"WARC-Type: {kind}", f"WARC-Record-ID: {_name(page_id, sha1, record_id, kept)}", f"WARC-Date: {DATE}",
             f"WARC-Target-URI: {(url or '').translate({10: '%0A', 13: '%0D'})}", f"WARC-Payload-Digest: sha1:{sha1}",
             f"X-Page-ID: {'' if page_id is None else page_id}", f"X-Payload-Length: {size}"]
    if kind == "revisit":
        lines += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: {_name(refers_to, sha1, 0, True)}", f"X-Refers-To-Page: {refers_to}"]
    lines += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(http) + (0 if kind == 'revisit' else size)}"]
    return ("\r\n".join(lines) + "\r\n\r\n").encode("utf-8", "surrogatepass") + http


def _write_batches(batches):
    """Rows (record_id, chunk_no, data, ...) of records in order -> chunk rows; one running digest at a time."""
    running = done = None
    for b in batches:
        rows = []
        for record_id, no, last, data, page_id, url, size, sha1, refers_to, kept, bucket in zip(*(b.column(i).to_pylist() for i in range(11))):
            if no == 0:
                kind = "response" if refers_to is None else "revisit"
                rows.append((record_id, 0, _header(kind, record_id, page_id, url, size, sha1, refers_to, kept), None, 0, bucket))
                running, done = hashlib.sha1(), 0
            elif no == last:
                rows.append((record_id, no, b"\r\n\r\n", None, size, bucket))
            else:
                running.update(data)
                done += len(data)
                rows.append((record_id, no, data, running.hexdigest(), done, bucket))
        if rows:
            yield _batch(rows)


def _batch(rows):
    kinds = (pa.int64(), pa.int32(), pa.binary(), pa.string(), pa.int64(), pa.int32())
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)], names=_NAMES)


def write_records(pages: DataFrame, chunk: int = CHUNK, revisit_from: int = REVISIT_FROM) -> DataFrame:
    """pages (page_id, url, html) -> written chunk table.

    Of equal payloads of at least ``revisit_from`` bytes the one with the largest page_id is
    the response, the others revisit it.  The digest groups are pre-aggregated on narrow rows,
    so a payload shared by a third of all pages is one row a task before the shuffle.
    """
    spark = pages.sparkSession
    ship_code(spark)
    html = F.coalesce("html", F.lit(""))
    payload = F.encode(html, "UTF-8")
    records = pages.select(F.col("page_id").cast("bigint").alias("page_id"), "url", html.alias("html"),
                           F.octet_length(html).cast("bigint").alias("size"), F.sha1(payload).alias("sha1"))
    groups = (records.filter(F.col("size") >= revisit_from).groupBy("sha1").agg(F.max("page_id").alias("kept"), F.count("*").alias("n"))
              .filter("n > 1 and kept is not null").drop("n"))
    groups = materialise(groups, "warc-groups")
    sized = (F.col("size") >= revisit_from) & (records["sha1"] == groups["sha1"])
    told = records.join(groups, sized, "left").drop(groups["sha1"]).select(
        F.monotonically_increasing_id().alias("record_id"), "page_id", "url", "html", "size", "sha1",
        F.when(~F.col("page_id").eqNullSafe(F.col("kept")), F.col("kept")).alias("refers_to"), F.col("kept").isNotNull().alias("kept"),
        F.spark_partition_id().alias("bucket"))
    # rows 1 .. last - 1 are the payload's pieces; a binary substring copies its piece alone
    last = F.when(F.col("refers_to").isNull(), F.ceil(F.col("size") / F.lit(chunk)).cast("int")).otherwise(0) + 1
    cut = told.withColumn("last", last).withColumn("chunk_no", F.explode(F.sequence(F.lit(0), F.col("last"))))
    piece = F.when(F.col("chunk_no").between(F.lit(1), F.col("last") - 1), F.substring(F.col("html").cast("binary"), (F.col("chunk_no") - 1) * chunk + 1, F.lit(chunk)))
    pieces = cut.select("record_id", "chunk_no", "last", piece.alias("data"), "page_id", "url", "size", "sha1", "refers_to", "kept", "bucket")
    chunks = pieces.mapInArrow(_write_batches, _SCHEMA)
    return materialise(chunks, "warc-chunks")


def _read_batches(batches):
    """Chunk rows in record order -> one row per record; one running digest at a time."""
    now, out = None, []

    def close():
        head = now["head"]
        kind = head["WARC-Type"]
        size, sha1 = int(head["X-Payload-Length"]), head["WARC-Payload-Digest"].removeprefix("sha1:")
        if kind == "response" and (now["length"] != size or now["digest"].hexdigest() != sha1):
            raise ValueError(f"record {now['id']}: payload differs from its header")
        page = head["X-Page-ID"]
        return (int(page) if page else None, size, sha1, kind, int(head["X-Refers-To-Page"]) if kind == "revisit" else None, head["WARC-Target-URI"])

    def batch_of(rows):
        kinds = (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string())
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)],
                                          names=["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to", "url"])

    for b in batches:
        ids, nos, sums = (b.column(i).to_pylist() for i in (0, 1, 3))
        for row, (record_id, no, sha1) in enumerate(zip(ids, nos, sums)):
            data = b.column(2)[row].as_py()
            if no == 0:
                if now is not None:
                    out.append(close())
                fields = data.decode("utf-8", "surrogatepass").split("\r\n\r\n")[0].split("\r\n")[1:]
                now = {"id": record_id, "next": 1, "length": 0, "digest": hashlib.sha1(), "head": dict(f.split(": ", 1) for f in fields)}
                continue
            if now is None or now["id"] != record_id or now["next"] != no:
                raise ValueError(f"record {record_id}: chunk {no} is out of order")
            now["next"] += 1
            if sha1 is not None:
                now["digest"].update(data)
                now["length"] += len(data)
                if now["digest"].hexdigest() != sha1:
                    raise ValueError(f"record {record_id}: chunk {no} is damaged")
        if out:
            yield batch_of(out)
            out = []
    if now is not None:
        yield batch_of([close()])


def read_records(chunks: DataFrame) -> DataFrame:
    """Chunk table -> (page_id, payload_bytes, payload_digest, record_type, refers_to, url)."""
    ship_code(chunks.sparkSession)
    shards = int(chunks.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    ordered = chunks.select("record_id", "chunk_no", "data", "sha1").repartition(shards, "record_id").sortWithinPartitions("record_id", "chunk_no")
    return ordered.mapInArrow(_read_batches, "page_id bigint, payload_bytes bigint, payload_digest string, record_type string, refers_to bigint, url string")


def round_trip(pages: DataFrame) -> DataFrame:
    """pages -> archives -> one row per record read back.

    A null html is an empty payload, which is a response like any payload below the limit.
    Rows repeated with the same page_id and payload are all responses when theirs is the
    largest; a null page_id never is the kept one unless all are null.  Extra columns are not
    read; an empty table gives an empty result.
    """
    return read_records(write_records(pages)).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


ORACLE = f"""
WITH p AS (SELECT page_id, CAST(strlen(coalesce(html, '')) AS BIGINT) AS payload_bytes, sha1(coalesce(html, '')) AS payload_digest FROM pages),
g AS (SELECT payload_digest, max(page_id) AS kept FROM p WHERE payload_bytes >= {REVISIT_FROM} GROUP BY payload_digest)
SELECT p.page_id, p.payload_bytes, p.payload_digest,
       CASE WHEN g.kept <> p.page_id THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN g.kept <> p.page_id THEN g.kept END AS refers_to
FROM p LEFT JOIN g ON p.payload_digest = g.payload_digest AND p.payload_bytes >= {REVISIT_FROM}
"""
