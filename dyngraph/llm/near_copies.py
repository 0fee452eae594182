"""Near copies by five-word shingles: SimHash candidates first, then an exact completion.

Nodes are distinct texts.  Two texts are linked where the Jaccard similarity of their sets of
word shingles reaches ``similarity``; one document of each connected group stays.

1. *SimHash index.*  ``TABLES`` SimHashes of a text's distinct words go into the byte-position
   index of ``simhash``.  Members of a posting list are settled against leaders, so the
   work is linear in the list; pairs are verified on their shingles.  This joins nearly all copies
   into groups, whatever their number, but no bound on fingerprint bits can promise a similarity.
2. *Exact completion.*  Two sets of similarity s share at least l elements among the first
   n - ceil(s n) + l of each, in any one order of all shingles, with l = 1 + n // ``TALLY`` of the
   smaller set.  The order is by how often a shingle occurs (a table of ``BUCKETS`` counters over all
   texts), so that common passages come last.  Lists of one shingle whose members the first step has
   already joined are let go; in the others every pair of different groups is tested by two bounds
   that never lose a link (set sizes, and the parity of ``MARKS`` longs against the symmetric
   difference), pairs are tallied over the lists, and those that reach l are verified.
   A list longer than ``BLOCK`` is dealt into pairs of blocks, so a task holds two blocks.

Together they find every link between texts that are not yet connected, so the groups equal
those of comparing all pairs.
"""

from __future__ import annotations

import hashlib
import math

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dyngraph.llm.memory import lean
from dyngraph.llm.simhash import QUADS
from dyngraph.operators.components import components
from dyngraph.plans.durable import forget, materialise, ship_code

TABLES, NEAR_BITS, TOTAL_BITS, PAIRWISE, HELD = 4, 12, 40, 8, 4096
BUCKETS, MARKS, BLOCK, SEEN, TALLY = 1 << 16, 4, 4096, 200_000, 16
HOT, SALT = 100_000, 64
STEP, MIX = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xD6E8FEB86659FD93)
WORDLESS = ""


class _Words(dict):
    """word -> bytes made by ``make``; emptied when full, so memory stays bounded."""

    def __init__(self, make):
        super().__init__()
        self.make = make

    def __missing__(self, word):
        if len(self) >= 300_000:
            self.clear()
        self[word] = value = self.make(word)
        return value


def _sketch_words():
    return _Words(lambda w: hashlib.blake2b(w, digest_size=8 * TABLES).digest())


def _hash_words():
    return _Words(lambda w: xxhash.xxh64_digest(w, 42))


def words_of(text: str | None) -> list[bytes]:
    return (text or "").encode("utf-8", "surrogatepass").lower().split()


def word_fingerprints(words: list[bytes], bits: _Words) -> np.ndarray:
    """``TABLES`` independent SimHashes of the distinct words of a text, as signed longs."""
    own = set(words)
    if not own:
        return np.zeros(TABLES, dtype="<i8")
    rows = np.frombuffer(b"".join(map(bits.__getitem__, own)), np.uint8).reshape(len(own), -1)
    ones = np.unpackbits(rows, axis=1, bitorder="little").sum(axis=0, dtype=np.int32)
    return np.packbits(ones * 2 > len(own), bitorder="little").view("<i8")


def shingles(words: list[bytes], width: int, hashes: _Words) -> np.ndarray:
    """Sorted distinct 64-bit numbers of a text's shingles; of its whole sequence if that is shorter."""
    if not words:
        return np.zeros(0, np.uint64)
    each = np.frombuffer(b"".join(map(hashes.__getitem__, words)), "<u8").astype(np.uint64)
    width = min(width, len(each))
    last = len(each) - width + 1
    mixed = each[:last].copy()
    for k in range(1, width):
        mixed = mixed * STEP + each[k: last + k]
    mixed ^= mixed >> np.uint64(32)
    mixed *= MIX
    mixed ^= mixed >> np.uint64(29)
    return np.unique(mixed)


def _needed(n: int, similarity: float) -> int:
    return math.ceil(similarity * n - 1e-9)


def _tally(n):
    """Shingles that two similar sets are bound to share in their prefixes, by the size of the smaller."""
    return 1 + n // TALLY


def _parity(own: np.ndarray) -> np.ndarray:
    """``MARKS`` longs: for every bit whether an odd number of shingles falls on it."""
    count = np.bincount((own % np.uint64(64 * MARKS)).astype(np.int64), minlength=64 * MARKS)
    return np.packbits((count & 1).astype(np.uint8), bitorder="little").view("<i8")


class _New:
    """Whether a text is the first of its number in this task, as far as ``SEEN`` numbers reach back."""

    def __init__(self):
        self.seen = set()

    def __call__(self, rid) -> bool:
        if rid in self.seen:
            return False
        if len(self.seen) >= SEEN:
            self.seen.clear()
        self.seen.add(rid)
        return True


def _sketch_batches(batches, width):
    """(rid, text) -> a row per text new to the task, and at the end the counters as rows without rid."""
    bits, hashes, new = _sketch_words(), _hash_words(), _New()
    counts = np.zeros(BUCKETS, np.int64)
    names = ["rid", *(f"f{k}" for k in range(TABLES)), "n", *(f"m{k}" for k in range(MARKS))]

    def batch_of(rids, table):
        return pa.RecordBatch.from_arrays([pa.array(rids, pa.int64()), *(pa.array(table[:, k].copy()) for k in range(table.shape[1]))], names=names)

    for b in batches:
        rids, rows, met = [], [], []
        for rid, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
            if new(rid):
                words = words_of(text)
                own = shingles(words, width, hashes)
                met.append(own % np.uint64(BUCKETS))
                rids.append(rid)
                rows.append(np.concatenate((word_fingerprints(words, bits), [len(own)], _parity(own))))
        if rids:
            counts += np.bincount(np.concatenate(met).astype(np.int64), minlength=BUCKETS)
            yield batch_of(rids, np.array(rows, dtype="<i8").reshape(len(rids), -1))
    used = np.flatnonzero(counts)
    table = np.zeros((len(used), TABLES + 1 + MARKS), dtype="<i8")
    table[:, 0], table[:, 1] = used, counts[used]
    for at in range(0, len(used), 50_000):
        part = table[at: at + 50_000]
        yield batch_of([None] * len(part), part)


def _prefix_batches(batches, width, similarity, often):
    """(rid, text) -> (shingle, rid, salt) of the first shingles in the common order; a frequent one is salted from 1 on."""
    hashes, new, (rank, hot) = _hash_words(), _New(), often.value
    for b in batches:
        found, owner, salts = [], [], []
        for rid, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
            if new(rid):
                own = shingles(words_of(text), width, hashes)
                if not len(own):
                    continue
                at = (own % np.uint64(BUCKETS)).astype(np.int64)
                first = np.argsort(rank[at], kind="stable")[: len(own) - _needed(len(own), similarity) + _tally(len(own))]
                found.append(own[first])
                owner.append(np.full(len(first), rid, dtype=np.int64))
                salts.append(np.where(hot[at[first]], 1 + rid % SALT, 0).astype(np.int32))
        if found:
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(found).view(np.int64)), pa.array(np.concatenate(owner)), pa.array(np.concatenate(salts))],
                                             names=["shingle", "rid", "salt"])


def _shared_batches(batches):
    """Rows sorted by (shingle, salt, rid) -> (shingle, rid) of shingles with at least two rids, and of all frequent ones; constant memory."""
    none = (np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.int32))
    wait, shared = none, None
    for b in batches:
        if not b.num_rows:
            continue
        s, r, salt = (np.concatenate((w, b.column(i).to_numpy(zero_copy_only=False))) for i, w in enumerate(wait))
        fresh = np.concatenate(([True], (s[1:] != s[:-1]) | (r[1:] != r[:-1])))
        s, r, salt = s[fresh], r[fresh], salt[fresh]
        group = np.cumsum(np.concatenate(([True], s[1:] != s[:-1]))) - 1
        keep = (salt > 0) | (np.bincount(group)[group] > 1)
        if shared is not None:
            keep |= s == shared
        wait, shared = (none, s[-1]) if keep[-1] else ((s[-1:], r[-1:], salt[-1:]), None)
        if keep.any():
            yield pa.RecordBatch.from_arrays([pa.array(s[keep]), pa.array(r[keep])], names=["shingle", "rid"])


def _settle(rids: np.ndarray, fps: np.ndarray) -> tuple[list[tuple[int, int]], list[int]]:
    """Pairs of one posting list, and its leaders where it is long.

    Up to ``PAIRWISE`` members are compared with each other.  In a longer list the member nearest to
    the bitwise majority leads, which of copies of one text is the text itself; all near it
    pair with it, and the rest is settled the same way.  Links lost here are found by the second step.
    """
    if len(rids) <= PAIRWISE:
        near = np.argwhere(np.triu(np.bitwise_count(fps[:, None] ^ fps[None, :]) <= NEAR_BITS, 1))
        return [(int(rids[i]), int(rids[j])) for i, j in near], []
    left, pairs, leaders = np.arange(len(rids)), [], []
    while len(left):
        bits = np.unpackbits(fps[left].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        middle = np.packbits(bits.sum(axis=0, dtype=np.int64) * 2 > len(left), bitorder="little").view(np.uint64)[0]
        lead = left[np.lexsort((rids[left], np.bitwise_count(fps[left] ^ middle)))[0]]
        near = np.bitwise_count(fps[left] ^ fps[lead]) <= NEAR_BITS
        pairs += [(int(rids[lead]), int(r)) for r in rids[left[near]] if r != rids[lead]]
        leaders.append(int(lead))
        left = left[~near]
    return pairs, leaders


def _pair_batch(pairs):
    table = np.array(pairs, dtype=np.int64).reshape(-1, 2)
    return pa.RecordBatch.from_arrays([pa.array(table[:, 0].copy()), pa.array(table[:, 1].copy())], names=["src", "dst"])


def _candidate_batches(batches, masks):
    """Rows (place, rid, fp) sorted by (place, fp & mask) -> candidate pairs, linear in the length of a list.

    ``HELD`` members of a list are settled together; later ones are compared with its leaders, and
    one that is near none becomes a leader.
    """
    masks = np.array(masks, dtype=np.uint64)
    now, held, leaders = None, [], None

    def close():
        nonlocal held, leaders
        if not held:
            return []
        rids, fps = (np.concatenate(x) for x in zip(*held))
        if leaders is None:
            pairs, at = _settle(rids, fps)
            leaders = (rids[at], fps[at]) if at else None
        else:
            pairs = []
            for i in range(len(rids)):
                apart = np.bitwise_count(leaders[1] ^ fps[i])
                if apart.min() <= NEAR_BITS:
                    pairs.append((int(leaders[0][apart.argmin()]), int(rids[i])))
                else:
                    leaders = tuple(np.append(x, y[i]) for x, y in zip(leaders, (rids, fps)))
        held = []
        return pairs

    for b in batches:
        if not b.num_rows:
            continue
        place, rid, fp = (b.column(i).to_numpy(zero_copy_only=False) for i in range(3))
        fp = fp.view(np.uint64)
        key = fp & masks[place]
        cut = np.flatnonzero((key[1:] != key[:-1]) | (np.diff(place) != 0)) + 1
        starts, ends = np.concatenate(([0], cut)), np.concatenate((cut, [len(key)]))
        pairs, many = [], ends - starts > 1
        many[0] = many[-1] = True
        for a, e in zip(starts[many].tolist(), ends[many].tolist()):
            if now != (place[a], key[a]):
                pairs += close()
                now, leaders = (place[a], key[a]), None
            for at in range(a, e, HELD):
                held.append((rid[at: min(e, at + HELD)].copy(), fp[at: min(e, at + HELD)].copy()))
                if sum(len(h[0]) for h in held) >= HELD:
                    pairs += close()
        if pairs:
            yield _pair_batch(pairs)
    if pairs := close():
        yield _pair_batch(pairs)


def _cross_batches(batches, similarity):
    """Rows (shingle, x, y, own, rid, grp, n, m0..) sorted by (shingle, x, y) -> (src, dst, need): pairs of different groups within the bounds.

    ``own`` is the row's block; of a pair of blocks x < y only pairs across are made.  Only the
    list part being read is held, two blocks at most.
    """
    now, held = None, []

    def close():
        if not held:
            return []
        own, rid, grp, n, *marks = (np.concatenate(x) for x in zip(*held))
        order = np.lexsort((rid, n))
        own, rid, grp, n = own[order], rid[order], grp[order], n[order]
        fresh = np.concatenate(([True], rid[1:] != rid[:-1]))
        own, rid, grp, n = own[fresh], rid[fresh], grp[fresh], n[fresh]
        bits = np.stack([m[order][fresh].view(np.uint64) for m in marks], axis=1)
        out, within = [], now[1] == now[2]
        reach = np.searchsorted(n, np.floor(n / similarity + 1e-9), side="right")
        for i in range(len(rid)):
            j = slice(i + 1, reach[i])
            ok = grp[j] != grp[i]
            if not within:
                ok &= own[j] != own[i]
            at = np.flatnonzero(ok) + i + 1
            if len(at):
                # |A ^ B| <= (1 - s) / (1 + s) * (|A| + |B|) wherever the similarity is at least s
                apart = np.bitwise_count(bits[at] ^ bits[i]).sum(axis=1)
                at = at[apart <= (1 - similarity) / (1 + similarity) * (n[at] + n[i]) + 1e-9]
                out += [(int(rid[i]), int(r), int(_tally(n[i]))) for r in rid[at]]  # sorted by size: n[i] is the smaller
        return out

    def batch_of(pairs):
        table = np.array(pairs, dtype=np.int64).reshape(-1, 3)
        return pa.RecordBatch.from_arrays([pa.array(table[:, k].copy()) for k in range(3)], names=["src", "dst", "need"])

    for b in batches:
        if not b.num_rows:
            continue
        cols = [b.column(i).to_numpy(zero_copy_only=False) for i in range(b.num_columns)]
        edge = np.zeros(b.num_rows - 1, dtype=bool)
        for c in cols[:3]:
            edge |= c[1:] != c[:-1]
        cut = np.flatnonzero(edge) + 1
        pairs = []
        for a, e in zip(np.concatenate(([0], cut)).tolist(), np.concatenate((cut, [b.num_rows])).tolist()):
            key = tuple(int(c[a]) for c in cols[:3])
            if key != now:
                pairs += close()
                now, held = key, []
            held.append([c[a:e].copy() for c in cols[3:]])
        if pairs:
            yield batch_of(pairs)
    if pairs := close():
        yield batch_of(pairs)


def _shingle_batches(batches, width):
    hashes = _hash_words()
    for b in batches:
        sets = [shingles(words_of(t), width, hashes).tobytes() for t in b.column(1).to_pylist()]
        yield pa.RecordBatch.from_arrays([b.column(0), pa.array(sets, pa.binary())], names=["rid", "shingles"])


def _verify_batches(batches, similarity):
    for b in batches:
        keep = []
        for x, y in zip(b.column(2).to_pylist(), b.column(3).to_pylist()):
            x, y = np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)
            both = len(np.intersect1d(x, y, assume_unique=True))
            keep.append(both >= similarity * (len(x) + len(y) - both) - 1e-9)
        yield pa.RecordBatch.from_arrays([b.column(0), b.column(1)], names=["src", "dst"]).filter(pa.array(keep, pa.bool_()))


def _verified(slim: DataFrame, pairs: DataFrame, width: int, similarity: float, name: str) -> DataFrame:
    """Pairs (src, dst) whose texts' shingle sets reach the similarity; only texts of pairs are read again."""
    ends = pairs.select(F.col("src").alias("rid")).union(pairs.select("dst")).distinct()
    sets = materialise(slim.join(ends.hint("merge"), "rid", "left_semi").mapInArrow(
        lambda it: lean(_shingle_batches(it, width)), "rid bigint, shingles binary").dropDuplicates(["rid"]), f"{name}-shingles")
    both = pairs.join(sets.select(F.col("rid").alias("src"), F.col("shingles").alias("x")), "src").join(
        sets.select(F.col("rid").alias("dst"), F.col("shingles").alias("y")), "dst").select("src", "dst", "x", "y")
    linked = materialise(both.mapInArrow(lambda it: _verify_batches(it, similarity), "src bigint, dst bigint"), f"{name}-links")
    forget(sets)
    return linked


def _by_simhash(sketched: DataFrame) -> DataFrame:
    """Candidate pairs (src, dst) of the byte-position index over ``TABLES`` SimHashes."""
    fields = [f"f{k}" for k in range(TABLES)]
    posts, masks = [], []
    for t, field in enumerate(fields):
        for q, quad in enumerate(QUADS):
            masks.append(sum(0xFF << 8 * p for p in quad))
            posts.append(F.struct(F.lit(t * len(QUADS) + q).cast("smallint").alias("place"), "rid", F.col(field).alias("fp")))
    signed = [m - (1 << 64) if m >> 63 else m for m in masks]
    key = F.col("fp").bitwiseAND(F.element_at(F.array(*[F.lit(m) for m in signed]), F.col("place").cast("int") + 1))
    shards = int(sketched.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    listed = sketched.select(F.inline(F.array(*posts))).repartition(shards, "place", key).sortWithinPartitions("place", key, F.xxhash64("rid", "place"))
    pairs = listed.mapInArrow(lambda it: _candidate_batches(it, masks), "src bigint, dst bigint").filter("src <> dst").select(
        F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst")).distinct()
    a = sketched.select(F.col("rid").alias("src"), *[F.col(f).alias("a" + f) for f in fields])
    b = sketched.select(F.col("rid").alias("dst"), *[F.col(f).alias("b" + f) for f in fields])
    differ = sum(F.bit_count(F.col("a" + f).bitwiseXOR(F.col("b" + f))) for f in fields)
    return pairs.join(a, "src").join(b, "dst").filter(differ <= TOTAL_BITS).select("src", "dst")


def _by_prefix(slim: DataFrame, sketched: DataFrame, grouped: DataFrame, often: np.ndarray, width: int, similarity: float) -> DataFrame:
    """Candidate pairs (src, dst) of different groups that share as many shingles of their prefixes as they are bound to."""
    spark = slim.sparkSession
    shards = int(spark.conf.get("spark.sql.shuffle.partitions"))
    # a frequent shingle is known to be shared: its list needs no test, so it is dealt over many tasks
    sent = spark.sparkContext.broadcast((often, often > max(HOT, 2 * int(often.mean()))))
    posts = slim.mapInArrow(lambda it: lean(_prefix_batches(it, width, similarity, sent)), "shingle bigint, rid bigint, salt int")
    listed = posts.repartition(shards, "shingle", "salt").sortWithinPartitions("shingle", "salt", "rid")
    kept = materialise(listed.mapInArrow(_shared_batches, "shingle bigint, rid bigint").distinct(), "copies-shared")
    about = sketched.select("rid", "n", *[f"m{k}" for k in range(MARKS)]).join(grouped.select(F.col("vid").alias("rid"), "component"), "rid", "left").withColumn(
        "grp", F.coalesce("component", "rid")).drop("component")
    rows = materialise(kept.join(about, "rid"), "copies-lists")
    forget(kept)
    mixed = rows.groupBy("shingle").agg(F.min("grp").alias("a"), F.max("grp").alias("z"), F.count("*").alias("size")).filter("a < z").select(
        "shingle", F.ceil(F.col("size") / BLOCK).cast("int").alias("blocks"))
    own = F.pmod(F.xxhash64("rid"), F.col("blocks")).cast("int")
    dealt = rows.join(mixed, "shingle").withColumn("own", own).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    parts = dealt.select("shingle", F.least("own", "other").alias("x"), F.greatest("own", "other").alias("y"), "own", "rid", "grp", "n", *[f"m{k}" for k in range(MARKS)])
    ordered = parts.repartition(shards, "shingle", "x", "y").sortWithinPartitions("shingle", "x", "y")
    met = ordered.mapInArrow(lambda it: _cross_batches(it, similarity), "src bigint, dst bigint, need bigint")
    tallied = met.groupBy(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst")).agg(F.count("*").alias("shared"), F.max("need").alias("need"))
    return tallied.filter("shared >= need").select("src", "dst")


def text_key() -> Column:
    """128-bit name of a text; null, empty and word-less texts share one."""
    return F.when(F.coalesce("text", F.lit("")).rlike(r"[^\x20\x09-\x0D]"), F.md5("text")).otherwise(F.lit(WORDLESS))


def _number(key: str = "text_key"):
    """60 bits of a text's name; 0 for word-less texts."""
    return F.when(F.col(key) == WORDLESS, F.lit(0).cast("bigint")).otherwise(F.conv(F.substring(key, 1, 15), 16, 10).cast("bigint"))


def numbered(docs: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(docs with ``__rid``, texts as (rid, least doc_id)): a number per distinct text.

    Where two different texts have the same 60 bits (some hundred pairs in 10**10 texts), all but the
    least of them are numbered anew, below zero, by a table that holds only such texts.
    """
    kind = docs.schema["doc_id"].dataType.simpleString()
    keyed = docs.withColumn("__key", text_key())
    texts = materialise(keyed.groupBy(F.col("__key").alias("text_key")).agg(F.min(F.col("doc_id")).cast(kind).alias("least")).withColumn("rid", _number()), "copies-texts")
    same = texts.groupBy("rid").agg(F.min("text_key").alias("a"), F.max("text_key").alias("z")).filter("a < z").select("rid", "a")
    again = materialise(texts.join(same, "rid").filter("text_key > a").select("text_key", (-1 - F.monotonically_increasing_id()).alias("other")), "copies-again")
    if again.isEmpty():
        return keyed.withColumn("__rid", _number("__key")).drop("__key"), texts.select("rid", "least")
    few = F.broadcast(again)  # 2**-61 times the square of the number of texts
    told = keyed.join(few.withColumnRenamed("text_key", "__key"), "__key", "left").withColumn("__rid", F.coalesce("other", _number("__key")))
    return told.drop("__key", "other"), texts.join(few, "text_key", "left").select(F.coalesce("other", "rid").alias("rid"), "least")


def near_copy_classes(docs: DataFrame, width: int = 5, similarity: float = 0.8) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(docs with ``__rid``, texts (rid, least doc_id), classes (vid, component) of linked texts)."""
    spark = docs.sparkSession
    ship_code(spark)
    if not 0 < similarity <= 1:
        raise ValueError("similarity is above 0 and at most 1")
    named, texts = numbered(docs)
    slim = named.select(F.col("__rid").alias("rid"), "text")
    fields = ", ".join([*(f"f{k} bigint" for k in range(TABLES)), "n bigint", *(f"m{k} bigint" for k in range(MARKS))])
    told = materialise(slim.mapInArrow(lambda it: lean(_sketch_batches(it, width)), f"rid bigint, {fields}"), "copies-told")
    often = np.zeros(BUCKETS, dtype=np.int64)
    for r in told.filter("rid is null").groupBy("f0").agg(F.sum("f1").alias("n")).collect():  # at most BUCKETS rows
        often[r["f0"]] = r["n"]
    sketched = materialise(told.filter("rid is not null").dropDuplicates(["rid"]), "copies-sketch")
    forget(told)
    first = materialise(_by_simhash(sketched), "copies-near")
    linked = _verified(slim, first, width, similarity, "copies")
    grouped = materialise(components(linked, "copies-groups"), "copies-grouped")
    late = materialise(_by_prefix(slim, sketched, grouped, often, width, similarity), "copies-late")
    more = _verified(slim, late, width, similarity, "copies-late")
    if more.isEmpty():
        return named, texts, grouped
    return named, texts, components(linked.unionByName(more), "copies-components")


def keep_one(docs: DataFrame, width: int = 5, similarity: float = 0.8) -> DataFrame:
    """One document of each near-duplicate group stays, the one with the least doc_id; same columns.

    Null, empty and word-less texts are one group.  Rows repeated with one doc_id and one text
    are one document, of which one row stays; one doc_id with unlike texts is as many
    documents.  A row without a doc_id stays only where its group has none with one.  Extra columns
    are kept; an empty table gives an empty result.
    """
    named, texts, classes = near_copy_classes(docs, width, similarity)
    placed = texts.join(classes, texts["rid"] == classes["vid"], "left").select("rid", "least", F.coalesce("component", "rid").alias("component"))
    best = placed.groupBy("component").agg(F.min(F.struct(F.col("least").isNull().alias("none"), "least", "rid")).alias("b"))
    keep = materialise(best.select(F.col("b.rid").alias("__rid"), F.col("b.least").alias("__least")), "copies-kept")
    held = named.join(keep.hint("merge"), (named["__rid"] == keep["__rid"]) & named["doc_id"].eqNullSafe(keep["__least"]), "left_semi")
    repeated = named.select("__rid", "doc_id").groupBy("__rid", "doc_id").agg(F.count("*").alias("n")).filter("n > 1")
    if not repeated.isEmpty():
        held = held.dropDuplicates(["__rid"])
    return held.select(*docs.columns)
