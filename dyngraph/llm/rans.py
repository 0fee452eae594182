"""Token ids as range-asymmetric-numeral-system blocks.

File format: ``target/table`` is a Parquet row (bits, freq, crc32) with the shared frequency table,
one little-endian u32 per vocabulary id, and the crc32 of those bytes; ``target/blocks`` is a Parquet
table, one row per block, written in ascending doc_id order: ``bucket, block`` give the order, ``start`` the number of ids before in the bucket, ``doc_ids``
and ``doc_tokens`` the whole documents inside, and ``data`` a self-contained block::

    magic "RIB1", u32 ids, u32 lanes, u32 precision bits, u32 checkpoint interval,
    u32 checkpoints, u32 words, u32 crc32 of the ids (little-endian u32),
    checkpoints x (u32 word position, lanes x u64 state), words x u32, u32 crc32 of all before

All blocks share one static frequency table, so they are independent: any of them can be
read alone.  A block interleaves ``lanes`` coders (id i belongs to lane i mod lanes) that
step together as vector operations; a checkpoint keeps every lane's state and the place in
the word stream, so that parts of a block can be decoded in parallel too.
"""

from __future__ import annotations

import struct
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from dyngraph.llm.memory import arrow_bytes, lean
from dyngraph.llm.tokens import BATCH, SLICE, encoder
from dyngraph.plans.durable import materialise, scratch_path, ship_code
from dyngraph.plans.ordering import bucket_of, buckets_for, cuts

MAGIC, HEAD = b"RIB1", struct.Struct("<4s7I")
LANES, BITS, EVERY, BLOCK_IDS, END_ID = 1024, 20, 256, 1 << 18, 2
LOW = np.uint64(1 << 31)
_BLOCKS = "bucket int, block int, n_ids bigint, start bigint, doc_ids array<bigint>, doc_tokens array<bigint>, data binary"


class Table:
    """Static frequencies scaled to 2**bits, every id of the vocabulary at least 1."""

    def __init__(self, freq: np.ndarray, bits: int = BITS):
        self.bits, self.freq = bits, freq.astype(np.uint64)
        self.base = np.concatenate(([0], np.cumsum(self.freq)[:-1])).astype(np.uint64)
        if int(self.freq.sum()) != 1 << bits:
            raise ValueError("frequencies must add up to 2**bits")
        self._symbol = None

    @property
    def symbol(self) -> np.ndarray:
        if self._symbol is None:
            self._symbol = np.repeat(np.arange(len(self.freq), dtype=np.uint32), self.freq.astype(np.int64))
        return self._symbol

    def __getstate__(self):
        return {"bits": self.bits, "freq": self.freq, "base": self.base, "_symbol": None}

    def to_bytes(self) -> bytes:
        return self.freq.astype("<u4").tobytes()

    @classmethod
    def from_bytes(cls, data: bytes, bits: int, crc: int) -> "Table":
        if zlib.crc32(data) != crc:
            raise ValueError("damaged frequency table")
        return cls(np.frombuffer(data, "<u4"), bits)

    @classmethod
    def from_counts(cls, counts: np.ndarray, bits: int = BITS) -> "Table":
        size = len(counts)
        if size >= 1 << bits:
            raise ValueError("vocabulary too large for the precision")
        room = (1 << bits) - size
        total = int(counts.sum())
        share = counts.astype(float) * room / total if total else np.full(size, room / size)
        freq = np.floor(share).astype(np.int64) + 1
        rest = (1 << bits) - int(freq.sum())
        order = np.lexsort((np.arange(size), np.floor(share) - share))
        freq[order[:rest]] += 1
        return cls(freq, bits)


def encode_block(ids: np.ndarray, table: Table, lanes: int = LANES, every: int = EVERY) -> bytes:
    ids = np.ascontiguousarray(ids, dtype="<u4")
    n = len(ids)
    lanes = max(1, min(lanes, -(-n // 64)))
    steps = -(-n // lanes)
    state = np.full(lanes, LOW, dtype=np.uint64)
    top = np.uint64(63 - table.bits)
    shift = np.uint64(table.bits)
    chunks, written, marks = [], 0, []
    freq, base = table.freq[ids], table.base[ids]
    for step in range(steps - 1, -1, -1):
        a, b = step * lanes, min(n, (step + 1) * lanes)
        f, c, x = freq[a:b], base[a:b], state[: b - a]
        over = x >= f << top
        if over.any():
            out = (x[over] & np.uint64(0xFFFFFFFF)).astype("<u4")
            chunks.append(out)
            written += len(out)
            x = np.where(over, x >> np.uint64(32), x)
        whole = x // f
        state[: b - a] = (whole << shift) + (x - whole * f) + c
        if step % every == 0:
            marks.append((written, state.copy()))
    words = np.concatenate(chunks[::-1]) if chunks else np.zeros(0, "<u4")
    out = [HEAD.pack(MAGIC, n, lanes, table.bits, every, len(marks), len(words), zlib.crc32(ids.tobytes()))]
    for done, kept in reversed(marks):
        out += [struct.pack("<I", len(words) - done), kept.astype("<u8").tobytes()]
    out.append(words.tobytes())
    body = b"".join(out)
    return body + struct.pack("<I", zlib.crc32(body))


def _head(data: bytes):
    magic, n, lanes, bits, every, marks, words, crc = HEAD.unpack_from(data)
    if magic != MAGIC or zlib.crc32(data[:-4]) != struct.unpack("<I", data[-4:])[0]:
        raise ValueError("damaged block")
    return n, lanes, bits, every, marks, words, crc


def decode_part(data: bytes, table: Table, mark: int) -> np.ndarray:
    """Ids from one checkpoint up to the next."""
    n, lanes, bits, every, marks, words, _ = _head(data)
    size = 4 + 8 * lanes
    at = HEAD.size + mark * size
    place = struct.unpack_from("<I", data, at)[0]
    state = np.frombuffer(data, "<u8", lanes, at + 4).astype(np.uint64)
    stream = np.frombuffer(data, "<u4", words, HEAD.size + marks * size)
    mask, shift, out = np.uint64((1 << bits) - 1), np.uint64(bits), []
    for step in range(mark * every, min(-(-n // lanes), (mark + 1) * every)):
        live = min(n, (step + 1) * lanes) - step * lanes
        x = state[:live]
        slot = x & mask
        found = table.symbol[slot.astype(np.int64)]
        x = table.freq[found] * (x >> shift) + slot - table.base[found]
        low = np.flatnonzero(x < LOW)
        if len(low):
            x[low] = (x[low] << np.uint64(32)) | stream[place: place + len(low)]
            place += len(low)
        state[:live] = x
        out.append(found)
    return np.concatenate(out) if out else np.zeros(0, np.uint32)


def decode_block(data: bytes, table: Table) -> np.ndarray:
    """All ids of a block; raises where a checksum does not hold."""
    n, _, _, _, marks, _, crc = _head(data)
    ids = np.concatenate([decode_part(data, table, m) for m in range(marks)]) if n else np.zeros(0, np.uint32)
    if zlib.crc32(ids.astype("<u4").tobytes()) != crc:
        raise ValueError("block does not decode to its ids")
    return ids


def _token_batches(batches, path, end_id, special):
    encode = encoder(path, special)
    for b in batches:
        ids = encode.encode_batch(b.column(1), SLICE)
        wide = max(end_id, encode.library.get_vocab_size() - 1) > 0xFFFF
        kind, end = ("<u4", np.array([end_id], "<u4").tobytes()) if wide else ("<u2", np.array([end_id], "<u2").tobytes())
        data = [x.astype(kind).tobytes() + end for x in ids]
        yield pa.RecordBatch.from_arrays(
            [b.column(0), pa.array([len(x) + 1 for x in ids], pa.int64()), pa.array([4 if wide else 2] * len(ids), pa.int32()), pa.array(data, pa.binary())],
            names=["doc_id", "n_tokens", "width", "ids"])


def _ids(data: bytes, width: int) -> np.ndarray:
    return np.frombuffer(data, "<u4" if width == 4 else "<u2").astype(np.uint32)


def _count_batches(batches, size):
    counts = np.zeros(size, dtype=np.int64)
    for b in batches:
        held = [_ids(d, w) for d, w in zip(b.column(1).to_pylist(), b.column(0).to_pylist())]
        for at in range(0, len(held), 2000):
            counts += np.bincount(np.concatenate(held[at: at + 2000]), minlength=size)
    used = np.flatnonzero(counts)
    yield pa.RecordBatch.from_arrays([pa.array(used), pa.array(counts[used])], names=["id", "n"])


def _block_batches(batches, table, block_ids):
    """Documents of a bucket in order -> blocks of whole documents."""
    block, held, ids, total, before = 0, [], [], 0, 0
    schema = pa.schema([("bucket", pa.int32()), ("block", pa.int32()), ("n_ids", pa.int64()), ("start", pa.int64()), ("doc_ids", pa.list_(pa.int64())),
                        ("doc_tokens", pa.list_(pa.int64())), ("data", pa.binary())])

    def flush(bucket):
        row = [[bucket], [block], [total], [before], [[d for d, _ in held]], [[n for _, n in held]], [encode_block(np.concatenate(ids), table.value)]]
        return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(row, schema)], schema=schema)

    current = None
    for b in batches:
        for bucket, doc, width, data in zip(*(b.column(i).to_pylist() for i in range(4))):
            if held and (bucket != current or total >= block_ids):
                yield flush(current)
                block, held, ids, total, before = block + 1, [], [], 0, before + total
            if bucket != current:
                block, before = 0, 0
            current = bucket
            found = _ids(data, width)
            held.append((doc, len(found)))
            ids.append(found)
            total += len(found)
    if held:
        yield flush(current)


def write_ids(docs: DataFrame, path: str, target: str, end_id: int = END_ID, block_ids: int = BLOCK_IDS, special: bool = True,
              task_bytes: int = 64 << 20) -> None:
    """Encode documents to files at ``target``: the frequency table and the blocks.

    Each document ends with ``end_id``; a null text is empty.  Equal doc_ids follow one
    another in order of their ids' length and content; rows without a doc_id come first.
    ``special``: as in ``tokens.Encoder``.  Ranges of doc_id are cut so that a task gets about
    ``task_bytes`` of ids.  Workers get batches of about ``BATCH`` bytes, of texts and of ids.
    """
    spark = docs.sparkSession
    ship_code(spark)
    with arrow_bytes(spark, BATCH):
        _write_ids(docs, path, target, end_id, block_ids, special, task_bytes)


def _write_ids(docs, path, target, end_id, block_ids, special, task_bytes):
    spark = docs.sparkSession
    staged = materialise(docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text").mapInArrow(
        lambda it: lean(_token_batches(it, path, end_id, special)), "doc_id bigint, n_tokens bigint, width int, ids binary"), "rans-ids")
    size = max(encoder(path, special).library.get_vocab_size(), end_id + 1)
    counts = np.zeros(size, dtype=np.int64)
    for r in staged.select("width", "ids").mapInArrow(lambda it: _count_batches(it, size), "id bigint, n bigint").groupBy("id").agg(F.sum("n").alias("n")).collect():
        counts[r["id"]] = r["n"]  # at most one row per vocabulary entry
    table = Table.from_counts(counts)
    data = table.to_bytes()
    spark.createDataFrame([(table.bits, data, zlib.crc32(data))], "bits int, freq binary, crc32 bigint").coalesce(1).write.parquet(f"{target}/table")
    sent = spark.sparkContext.broadcast(table)
    held = staged.agg(F.sum(F.col("n_tokens") * F.col("width")).alias("bytes")).first()["bytes"] or 0
    points = cuts(staged, "doc_id", max(buckets_for(staged), -(-held // task_bytes)))
    ordered = (staged.withColumn("bucket", bucket_of("doc_id", points)).repartitionByRange(len(points) + 1, "bucket")
               .sortWithinPartitions("bucket", F.col("doc_id").asc_nulls_first(), "n_tokens", "ids").select("bucket", "doc_id", "width", "ids"))
    blocks = ordered.mapInArrow(lambda it: lean(_block_batches(it, sent, block_ids)), _BLOCKS)
    blocks.write.parquet(f"{target}/blocks")


def _read_batches(batches, table):
    for b in batches:
        cols = [[] for _ in range(4)]
        for base, docs, sizes, data in zip(*(b.column(i).to_pylist() for i in range(4))):
            ids, at = decode_block(data, table.value).astype("<u4"), 0
            for doc, n in zip(docs, sizes):
                for c, v in zip(cols, (doc, base + at, n, zlib.crc32(ids[at: at + n].tobytes()))):
                    c.append(v)
                at += n
        yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], names=["doc_id", "start", "n_tokens", "ids_crc32"])


def read_table(spark, target: str) -> Table:
    """The frequency table of files written by any session."""
    row = spark.read.schema("bits int, freq binary, crc32 bigint").parquet(f"{target}/table").first()
    return Table.from_bytes(bytes(row["freq"]), row["bits"], row["crc32"])


def read_ids(spark, target: str) -> DataFrame:
    """Files -> (doc_id, start, n_tokens, ids_crc32) of the decoded ids; nothing but ``target`` is needed."""
    ship_code(spark)
    blocks = spark.read.schema(_BLOCKS).parquet(f"{target}/blocks")
    per_bucket = blocks.groupBy("bucket").agg(F.sum("n_ids").alias("n"))
    base = per_bucket.select("bucket", (F.sum("n").over(Window.orderBy("bucket")) - F.col("n")).alias("base"))  # a row per range
    sent = spark.sparkContext.broadcast(read_table(spark, target))
    return blocks.join(F.broadcast(base), "bucket").select((F.col("base") + F.col("start")).alias("start"), "doc_ids", "doc_tokens", "data").mapInArrow(
        lambda it: _read_batches(it, sent), "doc_id bigint, start bigint, n_tokens bigint, ids_crc32 bigint")


def round_trip(docs: DataFrame, path: str, end_id: int = END_ID, special: bool = True) -> DataFrame:
    """documents -> files -> one row per document from the files; empty in, empty out."""
    target = scratch_path(docs.sparkSession, "rans")
    write_ids(docs, path, target, end_id, special=special)
    return read_ids(docs.sparkSession, target)
