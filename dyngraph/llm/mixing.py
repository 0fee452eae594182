"""Mixing sources to target weights by pivotal dependent rounding.

A source's target divided by its size is the rate at which each of its documents is taken:
the whole part is taken for certain, the fraction is a probability.  Two fractional
documents at a time meet: mass, weighted by their sizes, moves from one to the other until
one is at 0 or 1, in the direction that keeps both expectations, so the source's expected
and actual word counts agree.  Documents meet first inside chunks of a source; what remains
undecided, at most one document a chunk, goes up a reduction tree of fixed width until one
is left per source, which is rounded to the nearer side.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from dyngraph.plans.durable import materialise, ship_code

MAX_COPIES, CHUNK, FAN_IN = 3.0, 2_000, 512


def word_count(text: str = "text") -> Column:
    """Number of runs without ASCII white space; 0 for a null text."""
    return F.coalesce(F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("bigint")


def targets(sizes: DataFrame, weights: tuple = (1, 2, 3), max_copies: float = MAX_COPIES) -> DataFrame:
    """(source, source_size) -> plus target; one row per source.

    Weights repeat over sources by code point, null last.  A target stops at ``max_copies``
    times its source; the excess is shared again by weight: the targets are
    min(cap, level * weight) for the one level that uses the total up, found from the
    sources in order of cap / weight.  Sources without words have target 0.
    """
    rank = F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (rank % len(weights) + 1).cast("int"))
    base = sizes.withColumn("weight", weight).withColumn("cap", F.col("source_size") * F.lit(float(max_copies)))
    everything = Window.partitionBy()
    order = Window.orderBy(F.col("cap") / F.col("weight"), F.col("source").asc_nulls_last())
    earlier = order.rowsBetween(Window.unboundedPreceding, -1)
    spread = base.withColumn("total", F.sum("source_size").over(everything)).withColumn(
        "free", F.col("total") - F.coalesce(F.sum("cap").over(earlier), F.lit(0.0))).withColumn(
        "share", F.col("free") / (F.sum("weight").over(everything) - F.coalesce(F.sum("weight").over(earlier), F.lit(0.0))))
    # the share grows while sources stop at their caps and falls once the first one doesn't
    return spread.withColumn("level", F.max("share").over(everything)).select(
        "source", "source_size", F.least(F.col("cap"), F.col("level") * F.col("weight")).alias("target"))


def settle(ids: np.ndarray, sizes: np.ndarray, frac: np.ndarray, seed: int, last: bool) -> tuple[np.ndarray, np.ndarray]:
    """Pivotal rounding of one chunk -> (fractions, with all but at most one at 0 or 1; random use)."""
    draw = np.random.Generator(np.random.PCG64(seed)).random(len(ids))
    x = frac.astype(float).tolist()
    size = sizes.astype(float).tolist()
    held = -1
    for i in range(len(x)):
        if not 0 < x[i] < 1:
            continue
        if held < 0:
            held = i
            continue
        a, b = size[held], size[i]
        mass = a * x[held] + b * x[i]
        # the two ends of the segment of equal mass inside the unit square, seen from the held document
        low, high = max(0.0, (mass - b) / a), min(1.0, mass / a)
        new = high if draw[i] * (high - low) < x[held] - low else low
        other = min(1.0, max(0.0, (mass - a * new) / b))
        x[held] = 0.0 if new < 1e-12 else 1.0 if new > 1 - 1e-12 else new
        x[i] = 0.0 if other < 1e-12 else 1.0 if other > 1 - 1e-12 else other
        if not 0 < x[held] < 1:
            held = i if 0 < x[i] < 1 else -1
    if last and held >= 0:
        x[held] = float(round(x[held]))
    return np.array(x), draw


def _settle_group(seed: int, last: bool):
    def run(group: pa.Table) -> pa.Table:
        group = group.sort_by([("order", "ascending"), ("row_id", "ascending"), ("row_more", "ascending"), ("copy", "ascending")])
        token = (group.column("order")[0].as_py() ^ seed) & 0x7FFFFFFFFFFFFFFF
        frac, _ = settle(group.column("row_id").to_numpy(), group.column("size").to_numpy(), group.column("frac").to_numpy(), token, last)
        return group.set_column(group.schema.get_field_index("frac"), "frac", pa.array(frac))
    return run


def _row_names(columns: list[str]) -> list[Column]:
    """(row_id, row_more): 128 bits that name a row by its values; a null is told from a missing value by its flag."""
    parts = [F.col(f"`{c}`") for c in columns]
    flags = [p.isNull() for p in parts]
    return [F.xxhash64(*parts, *flags).alias("row_id"), F.xxhash64(F.lit(0x5EED), *parts, *flags).alias("row_more")]


def _decided(docs: DataFrame, columns: list[str], weights, max_copies, seed) -> tuple[DataFrame, DataFrame]:
    """(one row per input row with its copies, goal per source)."""
    ship_code(docs.sparkSession)
    sized = docs.select("doc_id", "source", word_count().alias("size"), *_row_names(columns))
    # equal rows travel as one row and a count, and are told apart by their number
    same = materialise(sized.groupBy("row_id", "row_more").agg(
        F.first("doc_id").alias("doc_id"), F.first("source").alias("source"), F.first("size").alias("size"), F.count("*").alias("times")), "mix-sizes")
    by_source = same.groupBy("source").agg(F.sum(F.col("size") * F.col("times")).cast("bigint").alias("source_size"), F.sum("times").alias("n"))
    goal = materialise(targets(by_source.select("source", "source_size"), weights, max_copies).join(
        by_source.select(F.col("source").alias("s"), "n"), F.col("source").eqNullSafe(F.col("s"))).drop("s"), "mix-targets")
    g = goal.withColumnRenamed("source", "s")
    rate = F.when(F.col("source_size") > 0, F.least(F.col("target") / F.col("source_size"), F.lit(float(max_copies)))).otherwise(0.0)
    todo = (same.join(F.broadcast(g) if _few(g) else g, F.col("source").eqNullSafe(F.col("s"))).drop("s")
            .withColumn("copy", F.explode(F.sequence(F.lit(1), F.col("times").cast("int"))))
            .withColumn("rate", F.when(F.col("size") > 0, rate).otherwise(0.0))
            .withColumn("whole", F.floor("rate").cast("double")).withColumn("frac", F.col("rate") - F.col("whole"))
            .withColumn("order", F.xxhash64("row_id", "copy", F.lit(seed)))
            .withColumn("chunk", F.pmod(F.xxhash64("order", F.lit(5)), F.ceil(F.col("n") / F.lit(CHUNK))).cast("bigint")))
    todo = todo.select("doc_id", "source", "chunk", "row_id", "row_more", "copy", "size", "whole", "frac", "order")
    schema = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in todo.schema)
    chunks = goal.agg(F.max(F.ceil(F.col("n") / F.lit(CHUNK)))).first()[0] or 1
    settled = []
    while True:
        last = chunks <= 1
        level = materialise(todo.groupBy("source", "chunk").applyInArrow(_settle_group(seed, last), schema), "mix-level")
        if last:
            settled.append(level)
            break
        undecided = (F.col("frac") > 0) & (F.col("frac") < 1)
        settled.append(level.filter(~undecided))
        todo = level.filter(undecided).withColumn("chunk", F.expr(f"chunk div {FAN_IN}"))
        chunks = -(-chunks // FAN_IN)
    done = settled[0]
    for more in settled[1:]:
        done = done.unionByName(more)
    return done.select("doc_id", "source", "size", "row_id", "row_more", (F.col("whole") + F.round("frac")).cast("bigint").alias("copies")), goal


def mix(docs: DataFrame, weights: tuple = (1, 2, 3), max_copies: float = MAX_COPIES, seed: int = 11) -> DataFrame:
    """documents -> (doc_id, source, size, source_size, target, copies, taken), one row per row.

    ``copies`` is how often the mix repeats the document (0: not taken), ``taken`` its words.
    Documents without words and null texts have size 0 and 0 copies.  Null sources are one
    source, the last.  Repeated rows take part one by one; the result depends on the rows and
    the seed alone.  Other columns are not read; an empty table gives an empty result.
    """
    done, goal = _decided(docs, ["doc_id", "source", "text"], weights, max_copies, seed)
    g = goal.select(F.col("source").alias("s"), "source_size", "target")
    return done.join(F.broadcast(g) if _few(g) else g, F.col("source").eqNullSafe(F.col("s"))).select(
        "doc_id", "source", "size", "source_size", "target", "copies", (F.col("copies") * F.col("size")).alias("taken"))


def mixed_documents(docs: DataFrame, weights: tuple = (1, 2, 3), max_copies: float = MAX_COPIES, seed: int = 11) -> DataFrame:
    """documents -> the mix: each row as often as it was taken, same columns."""
    done, _ = _decided(docs, docs.columns, weights, max_copies, seed)
    taken = done.groupBy("row_id", "row_more").agg(F.sum("copies").cast("int").alias("__copies"), F.count("*").alias("__times")).filter("__copies > 0")
    taken = materialise(taken.withColumnsRenamed({"row_id": "__taken_id", "row_more": "__taken_more"}), "mix-taken")
    first, second = _row_names(docs.columns)
    both = docs.withColumns({"__id": first, "__more": second}).join(taken.hint("merge"), (F.col("__id") == F.col("__taken_id")) & (F.col("__more") == F.col("__taken_more")))
    if taken.filter("__times > 1").isEmpty():
        rows = both
    else:
        rows = both.filter("__times = 1").unionByName(both.filter("__times > 1").dropDuplicates(["__id", "__more"]))
    return rows.withColumn("__copy", F.explode(F.sequence(F.lit(1), F.col("__copies")))).select(*docs.columns)


def _few(table: DataFrame, most: int = 10_000) -> bool:
    """True where a table of sources is small enough to send to every executor."""
    return len(table.limit(most + 1).take(most + 1)) <= most

