"""Document fingerprints by one-permutation MinHash with optimal densification.

The distinct five-word shingles of a whole text are hashed once to 64 bits; the top bits
choose one of ``bins`` bins and each bin keeps its least hash.  An empty bin probes other
bins in an order drawn from (its number, attempt) by a universal hash until it finds a
filled one and copies it, so every borrower chooses independently.  Of each bin the ``low``
low-order bits are stored, packed into a hexadecimal string.  Likeness is the share of equal
bins, corrected for the chance 2**-low that unlike bins agree by accident.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dyngraph.llm.memory import lean
from dyngraph.plans.durable import ship_code
from dyngraph.plans.ordering import bucket_of, buckets_for, cuts

WIDTH, BINS, LOW = 5, 256, 8
_MIX = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F,
                 0xE7037ED1A0B428DB, 0x8EBC6AF09C88C6E3], dtype=np.uint64)  # odd multipliers, one per word of a shingle


def _scramble(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(32))) * _MIX[0]
    x = (x ^ (x >> np.uint64(29))) * _MIX[1]
    return x ^ (x >> np.uint64(32))


class _Words(dict):
    """word -> 64-bit hash; emptied when full, so memory stays bounded."""

    def __missing__(self, word):
        if len(self) >= 200_000:
            self.clear()
        self[word] = value = xxhash.xxh64_intdigest(word, 7)
        return value


def word_hashes(data: bytes, words: _Words) -> np.ndarray:
    return np.array([words[w] for w in data.split()], dtype=np.uint64)


def shingle_hashes(hashed: np.ndarray, width: int = WIDTH) -> np.ndarray:
    """One hash per shingle; the whole sequence where it is shorter; none without words."""
    n = len(hashed)
    if not n:
        return hashed
    span = min(width, n)
    total = np.zeros(n - span + 1, dtype=np.uint64)
    for i in range(span):
        total = (total ^ _scramble(hashed[i: n - span + 1 + i] + np.uint64(i))) * _MIX[2 + i % 5]
    return _scramble(total + np.uint64(span))


_probe_table: dict[int, np.ndarray] = {}


def _probe(bins: int, attempt: int) -> np.ndarray:
    """Bin tried by each bin at an attempt."""
    known = _probe_table.setdefault(bins, np.zeros((0, bins), dtype=np.int64))
    while len(known) <= attempt:
        row = _scramble(np.arange(bins, dtype=np.uint64) * _MIX[3] + np.full(bins, len(known) + 1, dtype=np.uint64) * _MIX[4]) % np.uint64(bins)
        known = _probe_table[bins] = np.vstack((known, row.astype(np.int64)))
    return known[attempt]


def sketch(shingles: np.ndarray, bins: int = BINS) -> np.ndarray | None:
    """Densified minima of all bins; None for no shingle."""
    if not len(shingles):
        return None
    ordered = np.sort(shingles)
    shift = np.uint64(64 - bins.bit_length() + 1)
    at = (ordered >> shift).astype(np.int64)
    first = np.concatenate(([True], at[1:] != at[:-1]))
    out, full = np.zeros(bins, dtype=np.uint64), np.zeros(bins, dtype=bool)
    out[at[first]], full[at[first]] = ordered[first], True
    empty, filled, attempt = np.flatnonzero(~full), full.copy(), 0
    while len(empty):
        source = _probe(bins, attempt)[empty]
        hit = filled[source]
        out[empty[hit]] = out[source[hit]]
        empty, attempt = empty[~hit], attempt + 1
    return _scramble(out)


def packed(minima: np.ndarray | None, low: int = LOW) -> str:
    """Low-order bits of all bins, packed and written in hex; an empty set is the empty string."""
    if minima is None:
        return ""
    bits = (minima[:, None] >> np.arange(low, dtype=np.uint64)[None, :]) & np.uint64(1)
    return np.packbits(bits.astype(np.uint8).ravel(), bitorder="little").tobytes().hex()


def likeness(one: str | None, other: str | None, low: int = LOW) -> float | None:
    """Estimated Jaccard similarity of two packed fingerprints, 0 to 1.

    Two empty sets are alike (1), an empty and a filled one are not (0); null gives null.
    """
    if one is None or other is None:
        return None
    if not one or not other:
        return float(one == other)
    a, b = (np.unpackbits(np.frombuffer(bytes.fromhex(x), np.uint8), bitorder="little") for x in (one, other))
    pieces = len(a) // low
    equal = (a[: pieces * low].reshape(pieces, low) == b[: pieces * low].reshape(pieces, low)).all(axis=1).mean()
    chance = 2.0 ** -low
    return float(min(1.0, max(0.0, (equal - chance) / (1 - chance))))


def fingerprint(text: str | None, words: _Words | None = None, width: int = WIDTH, bins: int = BINS, low: int = LOW) -> str:
    """Packed fingerprint of a whole text; null as empty."""
    data = (text or "").encode("utf-8", "surrogatepass").lower()
    return packed(sketch(shingle_hashes(word_hashes(data, _Words() if words is None else words), width), bins), low)


def _print_batches(batches, width, bins, low):
    words = _Words()
    for b in batches:
        texts = b.column(b.num_columns - 1).to_pylist()
        marks = pa.array([fingerprint(t, words, width, bins, low) for t in texts], pa.string())
        yield pa.RecordBatch.from_arrays([*b.columns[:-1], marks], names=[*b.schema.names[:-1], "fingerprint"])


def fingerprints(docs: DataFrame, width: int = WIDTH, bins: int = BINS, low: int = LOW) -> DataFrame:
    """documents -> (doc_id, fingerprint) of whole texts; a null text counts as empty."""
    ship_code(docs.sparkSession)
    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", "text").mapInArrow(
        lambda it: _print_batches(it, width, bins, low), f"doc_id {kind}, fingerprint string")


class _Print:
    """A document on its way: its text, word hashes and fingerprint."""

    def __init__(self, key, text, words, width, bins, low):
        self.key, self.text = key, text
        self.base = word_hashes(text.encode("utf-8", "surrogatepass").lower(), words)
        self.mark = packed(sketch(shingle_hashes(self.base, width), bins), low)


def _edited(one: _Print, other: _Print, words, width, bins, low):
    """Row of a document from itself and the next one; hashes of its unchanged words are used again."""
    text = one.text
    cut = len(text) - len(text) // 4
    start = text[:cut].encode("utf-8", "surrogatepass")
    changed = start + other.text[: len(text) // 4].encode("utf-8", "surrogatepass")
    start = start.lower()
    if not start[-1:].isspace():  # the last word may go on in the new part
        start = start[: 1 + max(start.rfind(c) for c in (b" ", b"\n", b"\t", b"\r", b"\x0b", b"\x0c"))]
    rest = word_hashes(changed[len(start):].lower(), words)
    mark = packed(sketch(shingle_hashes(np.concatenate((one.base[: len(start.split())], rest)), width), bins), low)
    return (one.key[1], len(text), hashlib.sha256(changed).hexdigest(), one.mark, mark, likeness(one.mark, mark, low), likeness(one.mark, other.mark, low))


def _edit_batches(batches, kind, width, bins, low):
    """Rows (bucket, role, doc_id, text) in order -> one row per document, which its successor completes."""
    words, held = _Words(), None
    names = ["doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"]
    kinds = (kind, pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64())
    for b in batches:
        rows = []
        for bucket, role, doc, text in zip(*(b.column(i).to_pylist() for i in range(3)), (x.as_py() for x in b.column(3))):
            key = (bucket, doc, role)
            if held is not None and held.key == key:
                continue
            now = _Print(key, text, words, width, bins, low)
            if held is not None and held.key[0] == bucket:
                rows.append(_edited(held, now, words, width, bins, low))
            held = now
        if rows:
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)], names=names)


def edited_fingerprints(docs: DataFrame, width: int = WIDTH, bins: int = BINS, low: int = LOW) -> DataFrame:
    """Fingerprints of every text, of its edited text, and their likeness to each other.

    The edited text has its last quarter (floor, in code points) replaced by as many first
    code points of the next document in ascending doc_id, the first after the last.  Texts are
    dealt once, into ranges of doc_id, and streamed in order; the head of the next range
    comes along once more as the last row of a range.  Rows that repeat a doc_id are one
    document (its least text); rows without a doc_id have no place in the order and are left
    out.  A null text is empty; a sole document is its own neighbour; extra columns are not read.
    """
    spark = docs.sparkSession
    ship_code(spark)
    field = docs.schema["doc_id"].dataType
    base = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).filter("doc_id is not null")
    shards = buckets_for(base)
    bucket = bucket_of("doc_id", cuts(base, "doc_id", 4 * shards))
    heads = sorted((r["b"], r["head"]) for r in base.groupBy(bucket.alias("b")).agg(F.min("doc_id").alias("head")).collect())
    before = [(head, heads[i - 1][0]) for i, (_, head) in enumerate(heads)]  # a row per range
    ahead = spark.createDataFrame(before, f"doc_id {field.simpleString()}, bucket int")
    rows = base.select(bucket.alias("bucket"), F.lit(0).alias("role"), "doc_id", "text").unionByName(
        base.join(F.broadcast(ahead), "doc_id").select("bucket", F.lit(1).alias("role"), "doc_id", "text"))
    ordered = rows.repartition(shards, "bucket").sortWithinPartitions("bucket", "role", "doc_id", "text")
    kind = pa.int64() if field.simpleString() == "bigint" else pa.int32()
    return ordered.mapInArrow(
        lambda it: lean(_edit_batches(it, kind, width, bins, low)),
        f"doc_id {field.simpleString()}, n_chars bigint, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double")
