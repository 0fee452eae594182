"""Near-duplicate detection by SimHash with a byte-position inverted index.

A 64-bit fingerprint has 8 positional bytes.  Two fingerprints at 3 or fewer differing
bits differ in at most 3 bytes, so they are guaranteed to share at least 5.  Postings are
kept for quadruples of positions: the 14 four-element subsets of {0..7} whose numbers
xor to zero form a Steiner system in which every 5 positions contain exactly one of them.
Each pair worth counting therefore meets in some posting list of a 32-bit key (instead of
in 8 lists of a byte, which hold 1/256 of the corpus each).  Inside a list the shared
positional bytes of a pair are tallied, pairs with fewer than 5 are let go, and the rest is
verified by the number of differing bits.

Only distinct fingerprints enter the index, and a list emits a spanning forest of its
verified links rather than all pairs, so a group of copies of any size gives linear
output; connectivity, hence every component, is exact.  A list longer than ``DENSE`` is
split on the four positions outside its key (one of them must match too), and a split
part that is still long is linked by looking up every value within 3 flipped bits, which
is bounded by 2,325 probes per member; no pair is capped or dropped.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dyngraph.llm.memory import lean
from dyngraph.operators.components import components
from dyngraph.plans.durable import forget, materialise, ship_code

MAX_BITS = 3
MIN_BYTES = 8 - MAX_BITS
QUADS = [q for q in combinations(range(8), 4) if q[0] ^ q[1] ^ q[2] ^ q[3] == 0]
DENSE = 2048


def fingerprint(text: str | None, width: int = 3) -> int:
    """Unsigned SimHash of a whole text; 0 for a null text or one without words."""
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return 0
    if len(words) <= width:
        shingles = [b" ".join(words)]
    else:
        shingles = map(b" ".join, zip(*(words[i:] for i in range(width))))
    digest = xxhash.xxh64_intdigest
    hashes = np.array([digest(s, 42) for s in shingles], dtype="<u8")
    bits = np.unpackbits(hashes.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
    ones = bits.sum(axis=0, dtype=np.int64)
    return int(np.packbits(ones * 2 > len(hashes), bitorder="little").view("<u8")[0])


def _fingerprint_batches(batches, width):
    for batch in batches:
        prints = [fingerprint(t, width) for t in batch.column(1).to_pylist()]
        column = pa.array(np.array(prints, dtype=np.uint64).view(np.int64))
        yield pa.RecordBatch.from_arrays([batch.column(0), column], names=["doc_id", "fp"])


def fingerprints(docs: DataFrame, width: int = 3) -> DataFrame:
    """documents -> (doc_id, fp): fp is the fingerprint's 64 bits as a signed long."""
    ship_code(docs.sparkSession)
    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", "text").mapInArrow(
        lambda it: lean(_fingerprint_batches(it, width)), f"doc_id {kind}, fp bigint")


def _forest(values: np.ndarray, max_bits: int) -> list[tuple[int, int]]:
    """Spanning forest of the links among distinct values of one posting list."""
    m, out = len(values), []
    if m <= DENSE:
        todo = np.ones(m, dtype=bool)
        for start in range(m):
            if not todo[start]:
                continue
            todo[start], stack = False, [start]
            while stack:
                i = stack.pop()
                left = np.flatnonzero(todo)
                differ = values[left] ^ values[i]
                tally = np.count_nonzero(differ.view(np.uint8).reshape(-1, 8) == 0, axis=1)
                differ, left = differ[tally >= 8 - max_bits], left[tally >= 8 - max_bits]
                near = left[np.bitwise_count(differ) <= max_bits]
                todo[near] = False
                stack.extend(near.tolist())
                out.extend((int(values[i]), int(values[j])) for j in near)
        return out
    return _forest_by_flips(values, max_bits)


def _forest_by_flips(values: np.ndarray, max_bits: int) -> list[tuple[int, int]]:
    """Links of a long list of distinct values by probing every flip of the bits that vary."""
    values = np.sort(values)
    varying = int(np.bitwise_or.reduce(values ^ values[0]))
    places = [1 << b for b in range(64) if varying >> b & 1]
    root = np.arange(len(values))
    out = []
    for count in range(1, max_bits + 1):
        for flips in combinations(places, count):
            mask = np.uint64(sum(flips))
            at = np.searchsorted(values, values ^ mask)
            at[at == len(values)] = 0
            hit = np.flatnonzero((values[at] == values ^ mask) & (root[at] != root))
            for i, j in zip(hit.tolist(), at[hit].tolist()):
                a, b = _find(root, i), _find(root, j)
                if a != b:
                    root[max(a, b)] = min(a, b)
                    out.append((int(values[i]), int(values[j])))
            if len(hit):
                while not np.array_equal(up := root[root], root):
                    root = up
    return out


def _find(root: np.ndarray, i: int) -> int:
    while root[i] != i:
        i = root[i]
    return int(i)


def _list_links(quad: int, values: np.ndarray, max_bits: int) -> list[tuple[int, int]]:
    if len(values) <= DENSE:
        return _forest(values, max_bits)
    out = []
    for place in set(range(8)) - set(QUADS[quad]):
        own = (values >> np.uint64(8 * place)).astype(np.uint8)
        order = np.argsort(own, kind="stable")
        for part in np.split(values[order], np.flatnonzero(np.diff(own[order])) + 1):
            if len(part) > 1:
                out += _forest(part, max_bits)
    return out


def _link_batches(batches, max_bits):
    """Rows sorted by (quad, key) -> links; only the list being read is held."""
    schema = pa.schema([("src", pa.int64()), ("dst", pa.int64())])
    held_key, held = None, []

    def links(parts, quad):
        values = np.unique(np.concatenate(parts))
        return _list_links(quad, values, max_bits) if len(values) > 1 else []

    def batch_of(pairs):
        table = np.array(pairs, dtype=np.uint64).view(np.int64).reshape(-1, 2)
        return pa.RecordBatch.from_arrays([pa.array(table[:, 0]), pa.array(table[:, 1])], schema=schema)

    for batch in batches:
        if not batch.num_rows:
            continue
        quad = batch.column(0).to_numpy(zero_copy_only=False)
        key = batch.column(1).to_numpy(zero_copy_only=False)
        fp = batch.column(2).to_numpy(zero_copy_only=False).view(np.uint64)
        cut = np.flatnonzero((np.diff(key) != 0) | (np.diff(quad) != 0)) + 1
        starts = np.concatenate(([0], cut))
        ends = np.concatenate((cut, [len(key)]))
        pairs = []
        if held_key != (quad[0], key[0]):
            if held:
                pairs += links(held, held_key[0])
            held = []
        elif len(starts) > 1:
            pairs += links([*held, fp[: ends[0]]], held_key[0])
            held, starts, ends = [], starts[1:], ends[1:]
        for a, b in zip(starts[:-1][(many := np.diff(starts) > 1)].tolist(), starts[1:][many].tolist()):
            pairs += links([fp[a:b]], int(quad[a]))
        held_key = (int(quad[-1]), int(key[-1]))
        held.append(fp[starts[-1]: ends[-1]].copy())
        if pairs:
            yield batch_of(pairs)
    if held and (pairs := links(held, held_key[0])):
        yield batch_of(pairs)


def links(prints: DataFrame, max_bits: int = MAX_BITS) -> DataFrame:
    """Distinct fingerprints (fp) -> (src, dst) links that connect exactly what is near.

    ``max_bits`` may be 0..3: the postings guarantee 5 shared bytes.
    """
    if not 0 <= max_bits <= MAX_BITS:
        raise ValueError("the index guarantees links of at most 3 differing bits")
    keys = []
    for k, quad in enumerate(QUADS):
        mask = sum(0xFF << 8 * p for p in quad)
        signed = mask - (1 << 64) if mask >> 63 else mask
        keys.append(F.struct(F.lit(k).cast("tinyint").alias("quad"), F.col("fp").bitwiseAND(F.lit(signed)).alias("key")))
    posted = prints.select("fp").distinct().select(F.inline(F.array(*keys)), "fp")
    shards = int(prints.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    listed = posted.repartition(shards, "quad", "key").sortWithinPartitions("quad", "key")
    return listed.mapInArrow(lambda it: _link_batches(it, max_bits), "src bigint, dst bigint")


def near_duplicates(docs: DataFrame, width: int = 3, max_bits: int = MAX_BITS) -> DataFrame:
    """documents -> (doc_id, fingerprint, component_id).

    One row per input row; component_id is the smallest doc_id reachable over links.  Equal
    fingerprints are linked; null and word-less texts have fingerprint zero and are linked
    to each other and to near fingerprints like any other.  Repeated rows keep their
    multiplicity; a null doc_id gets the component of its fingerprint.  An empty table
    gives an empty result.  Other columns of ``docs`` are not read.
    """
    marked = materialise(fingerprints(docs, width), "simhash")
    own = marked.groupBy("fp").agg(F.min("doc_id").alias("least"))
    edges = materialise(links(own, max_bits), "simhash-links")
    classes = components(edges, "simhash-components")
    placed = own.join(classes.withColumnRenamed("vid", "fp"), "fp", "left").select(
        "fp", "least", F.coalesce("component", "fp").alias("root"))
    # spread: the many fingerprints without a link are their own root, a large class is pre-aggregated
    least = placed.groupBy("root").agg(F.min("least").alias("component_id"))
    named = materialise(placed.join(least, "root").select("fp", "component_id"), "simhash-classes")
    forget(edges)
    return marked.join(named, "fp").select(
        "doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
