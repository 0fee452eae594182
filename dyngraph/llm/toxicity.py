"""Toxicity grades by cumulative-link (proportional-odds) ordinal regression.

Features are the distinct lower-cased words of the whole text and their beginnings, hashed to
``2**bits`` columns.  One weight vector is shared by all ordered thresholds; P(grade > k) =
logistic(w.x - threshold_k).  The fit uses a bounded, hash-ordered sample of labelled rows
(``max_labels``); scoring covers every document.  The weights sent to the executors have a
fixed size of ``2**bits`` numbers.
"""

from __future__ import annotations

import re
import zlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dyngraph.llm.memory import lean
from dyngraph.plans.durable import ship_code

MAX_LABELS, BITS, REJECT = 4000, 20, 0.35
STEMS, REPEATS = (4, 5, 6, 7), (2, 4)
WORD = re.compile(r"[^\W\d_]+")


class _Slots(dict):
    """word -> its columns: the word and its beginnings; emptied when full, so memory stays bounded."""

    def __init__(self, bits: int):
        super().__init__()
        self.mask = (1 << bits) - 1

    def __missing__(self, word):
        if len(self) >= 200_000:
            self.clear()
        forms = [word + ">"] + [word[:k] for k in STEMS if len(word) >= k]
        self[word] = slots = np.array([zlib.crc32(f.encode("utf-8", "surrogatepass")) & self.mask for f in forms], dtype=np.int64)
        return slots


def features(text: str | None, slots: _Slots) -> np.ndarray:
    """Sorted distinct columns of a text; none for a null or word-less text.

    A column per word and word beginning, and further ones where 2 or 4 different words share it.
    """
    words = set(WORD.findall((text or "").lower()))
    if not words:
        return np.zeros(0, np.int64)
    found, times = np.unique(np.concatenate([slots[w] for w in words]), return_counts=True)
    levels = [found] + [(found[times >= t] * 40503 + t) & slots.mask for t in REPEATS]
    return np.unique(np.concatenate(levels))


@dataclass
class OrdinalModel:
    weights: np.ndarray
    cuts: np.ndarray
    bits: int

    def score(self, columns: np.ndarray) -> float:
        return float(self.weights[columns].sum())

    def exceed(self, score: np.ndarray) -> np.ndarray:
        """(n,) scores -> (n, K-1) probabilities of a grade above each threshold."""
        return 1 / (1 + np.exp(-np.clip(score[:, None] - self.cuts[None, :], -40, 40)))


def _telling(flat, owner, grades, size, min_rows, least_gain) -> np.ndarray:
    """Columns whose presence tells grades apart: likelihood ratio statistic of the 2 x 2 table against grade 0."""
    high = (grades > 0).astype(float)
    n, n1 = len(grades), high.sum()
    seen = np.bincount(flat, minlength=size).astype(float)
    with_ = np.bincount(flat, weights=high[owner], minlength=size)
    total = np.zeros(size)
    for got, all_, share in ((with_, seen, n1 / n), (seen - with_, seen, 1 - n1 / n),
                             (n1 - with_, n - seen, n1 / n), (n - n1 - seen + with_, n - seen, 1 - n1 / n)):
        total += 2 * got * np.log(np.maximum(got, 1e-9) / np.maximum(all_ * share, 1e-9))
    return (seen >= min_rows) & (total >= least_gain)


def fit(rows: list[np.ndarray], grades: np.ndarray, bits: int = BITS, levels: int | None = None, l2: float = 0.001,
        rounds: int = 200, rate: float = 0.1, min_rows: int = 3, least_gain: float = 8.0) -> OrdinalModel:
    """Maximum penalised likelihood by full-batch Adam; thresholds stay ordered by their gaps."""
    levels = levels or int(grades.max(initial=1)) + 1
    size = 1 << bits
    if not len(rows):
        return OrdinalModel(np.zeros(size), np.arange(levels - 1) + 40.0, bits)
    flat = np.concatenate(rows) if rows else np.zeros(0, np.int64)
    owner = np.repeat(np.arange(len(rows), dtype=np.int32), [len(r) for r in rows])
    keep = _telling(flat, owner, grades, size, min_rows, least_gain)[flat]
    flat, owner = flat[keep], owner[keep]
    used, local = np.unique(flat, return_inverse=True)
    share = np.array([max(1e-4, np.mean(grades > k)) for k in range(levels - 1)])
    cuts = -np.log(share / np.maximum(1 - share, 1e-4))
    theta = np.concatenate((np.zeros(len(used)), [cuts[0]], np.log(np.maximum(np.diff(cuts), 0.1))))
    first, second, n = np.zeros_like(theta), np.zeros_like(theta), len(rows)
    for step in range(1, rounds + 1):
        w, gaps = theta[: len(used)], np.exp(theta[len(used) + 1:])
        cuts = theta[len(used)] + np.concatenate(([0.0], np.cumsum(gaps)))
        score = np.bincount(owner, weights=w[local], minlength=n)
        up = 1 / (1 + np.exp(-np.clip(score[:, None] - cuts[None, :], -40, 40)))
        edge = np.concatenate((np.ones((n, 1)), up, np.zeros((n, 1))), axis=1)
        at = np.arange(n)
        mass = np.maximum(edge[at, grades] - edge[at, grades + 1], 1e-9)
        slope = edge * (1 - edge)
        d_score = -(slope[at, grades] - slope[at, grades + 1]) / mass
        d_cut = np.zeros((n, levels + 1))
        d_cut[at, grades] += slope[at, grades] / mass
        d_cut[at, grades + 1] -= slope[at, grades + 1] / mass
        by_cut = d_cut[:, 1:levels].sum(0)
        grad = np.concatenate((np.bincount(local, weights=d_score[owner], minlength=len(used)) / n + l2 * w / 10,
                               [by_cut.sum() / n],
                               [gaps[j] * by_cut[j + 1:].sum() / n for j in range(levels - 2)]))
        first = 0.9 * first + 0.1 * grad
        second = 0.999 * second + 0.001 * grad * grad
        theta = theta - rate * (first / (1 - 0.9 ** step)) / (np.sqrt(second / (1 - 0.999 ** step)) + 1e-8)
    weights = np.zeros(size)
    weights[used] = theta[: len(used)]
    cuts = theta[len(used)] + np.concatenate(([0.0], np.cumsum(np.exp(theta[len(used) + 1:]))))
    return OrdinalModel(weights, cuts, bits)


def labelled(docs: DataFrame, labels: DataFrame, max_labels: int = MAX_LABELS) -> DataFrame:
    """At most ``max_labels`` labelled (text, grade), chosen by a hash order of doc_id.

    The severity grade is 0 for clean, 1 for toxic, 2 for toxic text of low quality.
    Labels without a toxic flag, a doc_id or a document are left out; of repeated labels or
    documents of one id the least is used.
    """
    grade = F.when(F.col("toxic") == 0, 0).when(F.coalesce("quality", F.lit(1)) == 0, 2).otherwise(1)
    chosen = (labels.filter("toxic is not null and doc_id is not null").groupBy("doc_id").agg(F.min(grade).alias("grade"))
              .orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_labels))
    return chosen.join(docs.select("doc_id", "text"), "doc_id").groupBy("doc_id").agg(
        F.min("grade").alias("grade"), F.min("text").alias("text"))


def _feature_batches(batches, bits):
    slots = _Slots(bits)
    for b in batches:
        rows = [features(t, slots).astype(np.int32).tobytes() for t in b.column(1).to_pylist()]
        yield pa.RecordBatch.from_arrays([b.column(0), pa.array(rows, pa.binary())], names=["grade", "columns"])


def train(docs: DataFrame, labels: DataFrame, max_labels: int = MAX_LABELS, bits: int = BITS, **how) -> OrdinalModel:
    """Fit on the bounded labelled sample; only its hashed features reach the driver."""
    ship_code(docs.sparkSession)
    sample = labelled(docs, labels, max_labels).select("grade", "text").mapInArrow(
        lambda it: lean(_feature_batches(it, bits)), "grade int, columns binary").collect()
    grades = np.array([r.grade for r in sample], dtype=np.int64)
    rows = [np.frombuffer(bytes(r.columns), dtype=np.int32) for r in sample]
    del sample
    return fit(rows, grades, bits, levels=3, **how)


def _score_batches(batches, model):
    slots = _Slots(model.value.bits)
    for b in batches:
        texts = b.column(b.num_columns - 1).to_pylist()
        score = np.array([model.value.score(features(t, slots)) for t in texts])
        up = model.value.exceed(score)
        out = [*b.columns, pa.array(up.sum(axis=1)), pa.array(up[:, 0])]
        yield pa.RecordBatch.from_arrays(out, names=[*b.schema.names, "severity", "p_toxic"])


def grade_documents(docs: DataFrame, model: OrdinalModel, prefix: str = "") -> DataFrame:
    """documents -> same rows and columns, plus severity (expected grade) and p_toxic.

    Null and word-less texts have no features and get the base rate.  Extra columns and
    repeated rows are kept; a column already named like an output is replaced.
    """
    ship_code(docs.sparkSession)
    sent = docs.sparkSession.sparkContext.broadcast(model)
    names = [prefix + "severity", prefix + "p_toxic"]
    plain = docs.drop(*names)
    inner = plain.withColumns({"__text": F.col("text")})
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in inner.schema)
    out = inner.mapInArrow(lambda it: lean(_score_batches(it, sent)), f"{schema}, severity double, p_toxic double")
    return out.select(*plain.columns, F.col("severity").alias(names[0]), F.col("p_toxic").alias(names[1]))


def score_ids(docs: DataFrame, model: OrdinalModel) -> DataFrame:
    """documents -> (doc_id, severity, p_toxic, rejected); reads two columns."""
    return grade_documents(docs.select("doc_id", "text"), model).select(
        "doc_id", F.round("severity", 6).alias("severity"), F.round("p_toxic", 6).alias("p_toxic"),
        (F.col("p_toxic") >= REJECT).alias("rejected"))


def reject_toxic(docs: DataFrame, model: OrdinalModel, threshold: float = REJECT) -> DataFrame:
    """Documents whose probability of any toxic grade is below ``threshold``; same columns."""
    return grade_documents(docs, model, "__").filter(F.col("__p_toxic") < threshold).select(*docs.columns)
