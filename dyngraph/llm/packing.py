"""Vector best-fit packing of documents into sequences.

A sequence has three capacities: tokens, documents and attention cost (the sum of squared
piece lengths).  A bin is chosen among those with room in every dimension by the least
weighted norm of what would remain, or by the greatest weighted dot product of the piece's
demand and what the bin has used.

Pieces of one length are interchangeable, so the placement is solved on the histogram of
lengths, longest first, over classes of bins that have the same residual vector.  A class
keeps numbered runs of bins; placing pieces moves whole runs, so the work and the plan
(length, first rank, count) -> (first bin, offset) depend on the sequence length alone, not
on the corpus.  The histogram has at most ``max_tokens`` rows, the proven bound of what the
driver sees and of what is sent back.
"""

from __future__ import annotations

import zlib
from collections import defaultdict

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from dyngraph.llm.memory import arrow_bytes, lean
from dyngraph.llm.tokens import BATCH, SLICE, encoder
from dyngraph.plans.durable import materialise, ship_code

MAX_TOKENS, END_ID = 2048, 0


def plan_bins(histogram: dict[int, int], max_tokens: int = MAX_TOKENS, max_docs: int | None = None,
              max_attention: int | None = None, rule: str = "residual", weights: tuple = (1.0, 0.25, 0.25)) -> tuple[list, int]:
    """{length: count} -> ([(length, first rank, count, first bin, offset)], number of bins).

    A bin always takes one piece whatever the attention limit, or no piece could be placed.
    """
    if rule not in ("residual", "dot"):
        raise ValueError("rule is 'residual' or 'dot'")
    docs_cap = max_docs or max_tokens
    cost_cap = max_attention or max_tokens * max_tokens
    caps = np.array([max_tokens, docs_cap, cost_cap], dtype=float)
    weight = np.array(weights)
    runs: dict[tuple, list] = defaultdict(list)  # residual vector -> [(first bin, count)]
    plan, bins = [], 0
    for length in sorted((n for n in histogram if histogram[n]), reverse=True):
        left, rank = histogram[length], 0
        need = np.array([length, 1, length * length])
        while left:
            residuals = np.array(list(runs), dtype=np.int64).reshape(-1, 3)
            fits = (residuals >= need).all(axis=1)
            if fits.any():
                open_ = residuals[fits]
                rest = (open_ - need) / caps
                score = (weight * rest * rest).sum(axis=1) if rule == "residual" else -(weight * (need / caps) * (1 - open_ / caps)).sum(axis=1)
                ties = np.lexsort((open_[:, 2], open_[:, 1], open_[:, 0], score))
                for state in map(tuple, open_[ties[:1]].tolist()):
                    first, count = runs[state].pop()
                    if not runs[state]:
                        del runs[state]
                    used = min(count, left)
                    if used < count:
                        runs[state].append((first + used, count - used))
                    plan.append((length, rank, used, first, max_tokens - state[0]))
                    after = tuple(int(x) for x in np.array(state) - need)
                    if after[0] > 0 and after[1] > 0:
                        runs[after].append((first, used))
                    rank, left = rank + used, left - used
                continue
            each = max(1, min(max_tokens // length, docs_cap, cost_cap // (length * length)))
            full, over = divmod(left, each)
            for count, held in ((full, each), (1 if over else 0, over)):
                if count:
                    for i in range(held):
                        plan.append((length, rank, count, bins, i * length))
                        rank += count
                    state = (max_tokens - held * length, docs_cap - held, max(0, cost_cap - held * length * length))
                    if state[0] > 0 and state[1] > 0:
                        runs[state].append((bins, count))
                    bins += count
            left = 0
    return plan, bins


def _piece_batches(batches, path, end_id, max_tokens, special):
    seen: dict[int, int] = defaultdict(int)
    from pyspark import TaskContext
    part = TaskContext.get().partitionId()
    encode = encoder(path, special)
    for b in batches:
        cols = [[] for _ in range(6)]
        rows = []
        for row, ids in enumerate(encode.encode_batch(b.column(1), SLICE)):
            data = np.append(ids, np.uint32(end_id)).astype("<u4")
            for piece, start in enumerate(range(0, len(data), max_tokens)):
                cut = data[start: start + max_tokens]
                rows.append(row)
                for c, v in zip(cols, (piece, start, len(cut), zlib.crc32(cut.tobytes()), part, seen[len(cut)])):
                    c.append(v)
                seen[len(cut)] += 1
        kinds = (pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int64())
        yield pa.RecordBatch.from_arrays(
            [b.column(0).take(pa.array(rows, pa.int32())), *(pa.array(c, k) for c, k in zip(cols, kinds))],
            names=["doc_id", "piece", "start", "length", "ids_crc32", "part", "nth"])


def pieces(docs: DataFrame, path: str, end_id: int = END_ID, max_tokens: int = MAX_TOKENS, special: bool = True) -> DataFrame:
    """documents -> one row per piece; ``nth`` counts pieces of its length within ``part``."""
    ship_code(docs.sparkSession)
    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", "text").mapInArrow(
        lambda it: lean(_piece_batches(it, path, end_id, max_tokens, special)),
        f"doc_id {kind}, piece int, start bigint, length bigint, ids_crc32 bigint, part int, nth bigint")


def _place_batches(batches, sent):
    key, first, count, bin_, offset = sent.value
    for b in batches:
        want = b.column(b.num_columns - 2).to_numpy(zero_copy_only=False) * (1 << 44) + b.column(b.num_columns - 1).to_numpy(zero_copy_only=False)
        at = np.searchsorted(key, want, side="right") - 1
        yield pa.RecordBatch.from_arrays(
            [*b.columns[:-1], pa.array(bin_[at] + want - key[at]), pa.array(offset[at])],
            names=[*b.schema.names[:-1], "sequence_id", "offset"])


def pack(docs: DataFrame, path: str, max_tokens: int = MAX_TOKENS, end_id: int = END_ID, special: bool = True, **limits) -> DataFrame:
    """documents -> (doc_id, piece, start, ids_crc32, length, sequence_id, offset).

    Every document ends with ``end_id``, so a null or empty text is one piece of one id.  Only
    documents longer than ``max_tokens`` are cut.  Repeated rows are packed as often as they
    occur; extra columns are not read; an empty table gives an empty result.  ``special``: as in
    ``tokens.Encoder``.  ``limits``: max_docs, max_attention, rule and weights of ``plan_bins``.
    """
    spark = docs.sparkSession
    with arrow_bytes(spark, BATCH):
        cut = materialise(pieces(docs, path, end_id, max_tokens, special), "pack-pieces")
    held = materialise(cut.groupBy("length", "part").agg(F.count("*").alias("n")), "pack-counts")
    histogram = {r["length"]: r["n"] for r in held.groupBy("length").agg(F.sum("n").alias("n")).collect()}
    plan, _ = plan_bins(histogram, max_tokens, **limits)
    table = np.array([(n * (1 << 44) + rank, rank, count, first, at) for n, rank, count, first, at in plan], dtype=np.int64).reshape(-1, 5)
    table = table[np.argsort(table[:, 0])]
    sent = spark.sparkContext.broadcast(tuple(table.T.copy()))
    before = Window.partitionBy("length").orderBy("part").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    base = held.select("length", "part", (F.sum("n").over(before) - F.col("n")).alias("base"))
    kind = docs.schema["doc_id"].dataType.simpleString()
    ranked = cut.join(base.hint("merge"), ["length", "part"]).select(
        "doc_id", "piece", "start", "ids_crc32", "length", (F.col("base") + F.col("nth")).alias("rank"))
    return ranked.mapInArrow(lambda it: _place_batches(it, sent),
                             f"doc_id {kind}, piece int, start bigint, ids_crc32 bigint, length bigint, sequence_id bigint, offset bigint")
