"""Update streams: replay semantics in closed form, mixes, audits.

An update is (seq, op, src, dst, lam, w) with op +1 or -1 and seq unique and orderable.  What a
sequential store would hold after a stream is computed from running sums per key, so no task
replays a loop, and any split of the stream gives the same answer.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from dyngraph.sources.rmat import PRIME, STEP, lehmer

PAIR = ["src", "dst"]


def from_events(events: DataFrame) -> DataFrame:
    """Three inserts in four: event_id mod 4 = 3 deletes the edge of an earlier event.

    ``events`` is the engage view.  Targets that are deletes themselves are dropped.
    """
    eid = F.col("eid")
    target = (((eid * STEP + 11) * 16807) % PRIME) % eid
    inserts = events.filter(eid % 4 != 3).select(F.col("eid").alias("seq"), F.lit(1).cast("tinyint").alias("op"), "src", "dst", "lam", "w")
    wanted = events.filter(eid % 4 == 3).select(eid.alias("seq"), target.alias("target")).filter("target % 4 <> 3")
    named = events.select(F.col("eid").alias("target"), "src", "dst", "lam", "w")
    deletes = wanted.join(named, "target").select("seq", F.lit(-1).cast("tinyint").alias("op"), "src", "dst", "lam", "w")
    return inserts.unionByName(deletes)


def make_mix(edges: DataFrame, insert_share: float, salt: int = 7) -> DataFrame:
    """Inserts of all edges (integer eid), and for a hashed share of them a later delete of the same pair."""
    h = lehmer(F.col("eid"), salt) % 10_000
    share = int((1 / insert_share - 1) * 10_000)
    inserts = edges.select(F.struct(F.lit(0).alias("phase"), "eid").alias("seq"), F.lit(1).cast("tinyint").alias("op"), "src", "dst", "lam", "w")
    deletes = edges.filter(h < share).select(F.struct(F.lit(1).alias("phase"), "eid").alias("seq"), F.lit(-1).cast("tinyint").alias("op"), "src", "dst", "lam", "w")
    return inserts.unionByName(deletes)


def shuffle_updates(updates: DataFrame, parts: int, salt: int = 1) -> DataFrame:
    """Random permutation over ``parts`` tasks; ``seq`` keeps the order of any one edge."""
    return updates.repartition(parts, F.xxhash64("seq", F.lit(salt)))


def micro_batches(updates: DataFrame, size: int) -> DataFrame:
    """Adds ``batch`` for integer seq: floor(seq / size)."""
    return updates.withColumn("batch", F.expr(f"seq div {size}"))


def semisort(updates: DataFrame, parts: int | None = None) -> DataFrame:
    """Updates of one vertex side by side: one exchange on src and a local sort."""
    dealt = updates.repartition(parts, "src") if parts else updates.repartition("src")
    return dealt.sortWithinPartitions("src", "seq")


def _level(keys):
    return Window.partitionBy(*keys).orderBy("seq").rowsBetween(Window.unboundedPreceding, Window.currentRow)


def live_counts(updates: DataFrame, keys: list[str] = PAIR) -> DataFrame:
    """Adds ``alive``: instances of the key after each update, deletes of nothing having no effect.

    The running sum S is reflected at zero: S - min(0, least S so far).
    """
    run = updates.withColumn("__s", F.sum(F.col("op").cast("bigint")).over(_level(keys)))
    return run.withColumn("alive", F.col("__s") - F.least(F.lit(0), F.min("__s").over(_level(keys)))).drop("__s")


def mark_oldest_first(updates: DataFrame, keys: list[str] = PAIR) -> DataFrame:
    """All inserts with ``live``: as many of a key's newest inserts as are alive at the end.

    One exchange and one sort by (key, seq) serve every window.
    """
    whole = Window.partitionBy(*keys).orderBy("seq").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    insert = (F.col("op") == 1).cast("bigint")
    counted = live_counts(updates, keys).withColumn("__end", F.last("alive").over(whole)).withColumn(
        "__later", F.sum(insert).over(whole) - F.sum(insert).over(_level(keys)))
    return counted.filter("op = 1").withColumn("live", F.col("__later") < F.col("__end")).drop("alive", "__end", "__later")


def replay(updates: DataFrame, semantics: str = "fifo", match: str = "pair") -> DataFrame:
    """Surviving inserts (seq, src, dst, lam, w).

    ``set``: the last update of a key decides.  ``fifo``: a delete removes the oldest live
    instance, ``lifo`` the newest.  ``match='tuple'`` puts the label into the key.
    """
    keys = PAIR + (["lam"] if match == "tuple" else [])
    cols = ["seq", *PAIR, "lam", "w"]
    if semantics == "set":
        last = updates.groupBy(*keys).agg(F.max_by(F.struct("op", *[c for c in cols if c not in keys]), "seq").alias("u"))
        return last.filter("u.op = 1").select(*[F.col(c) if c in keys else F.col(f"u.{c}").alias(c) for c in cols])
    if semantics == "fifo":
        return mark_oldest_first(updates, keys).filter("live").select(*cols)
    counted = live_counts(updates, keys)
    if semantics == "lifo":
        later = Window.partitionBy(*keys).orderBy("seq").rowsBetween(1, Window.unboundedFollowing)
        return counted.withColumn("__low", F.min("alive").over(later)).filter(
            (F.col("op") == 1) & (F.col("__low").isNull() | (F.col("__low") >= F.col("alive")))).select(*cols)
    raise ValueError("semantics is 'set', 'fifo' or 'lifo'")


def audit(updates: DataFrame, size: int) -> DataFrame:
    """(batch, op, n, noops) with totals per batch and overall (null = all)."""
    counted = micro_batches(live_counts(updates), size)
    before = F.lag("alive", 1, 0).over(Window.partitionBy(*PAIR).orderBy("seq"))
    marked = counted.withColumn("noop", ((F.col("op") == -1) & (before == 0)).cast("bigint"))
    return marked.rollup("batch", "op").agg(F.count("*").alias("n"), F.sum("noop").alias("noops"))


def apply_vertex_deletes(edges: DataFrame, gone: DataFrame) -> DataFrame:
    """Edges without any that touch a deleted vertex (vid)."""
    out = gone.select("vid").distinct()
    return edges.join(out.withColumnRenamed("vid", "src"), "src", "left_anti").join(out.withColumnRenamed("vid", "dst"), "dst", "left_anti")


def apply_vertex_inserts(vertices: DataFrame, new: DataFrame) -> DataFrame:
    """Full outer merge on vid: known vertices keep their birth, new ones are added."""
    n = new.select(F.col("vid").alias("v"), F.col("born").alias("b"))
    return vertices.join(n, vertices["vid"] == n["v"], "full_outer").select(
        F.coalesce("vid", "v").alias("vid"), F.least("born", "b").alias("born"))
