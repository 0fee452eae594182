"""Temporal shortest paths by states (K14).

A path follows arcs of strictly increasing labels.  A prefix of a shortest temporal path need
not be shortest itself, so a search keeps states (root, vid, lam, level, sigma): sigma paths of
``level`` arcs that arrive by a label ``lam``.  A state survives only if its label is smaller
than every label held by its (root, vid) at earlier levels: whatever leaves a dominated
state also leaves the earlier one, in fewer steps.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from dyngraph.operators.traverse import union_all, unsent
from dyngraph.plans.durable import counted, partitioned, tidy


def _next(rule: str, max_gap: int | None) -> str:
    if rule == "increasing":
        return "next > lam"
    if rule == "nondecreasing":
        return "next >= lam"
    if rule == "window":
        return f"next > lam and (level = 0 or next - lam <= {int(max_gap)})"
    raise ValueError("rule is 'increasing', 'nondecreasing' or 'window'")


def contacts_by_source(arcs: DataFrame, name: str, count: str = "double") -> DataFrame:
    """(src, dst, next, times): distinct labels of arcs with their number, written in buckets of src."""
    return partitioned(arcs.filter("src <> dst").groupBy("src", "dst", F.col("lam").alias("next")).agg(F.count("*").cast(count).alias("times")), "src", f"{name}-arcs")


def states(arcs: DataFrame, sources: DataFrame, rule: str = "increasing", max_gap: int | None = None, exact_counts: bool = False,
           steps: DataFrame | None = None, name: str = "states") -> list[DataFrame]:
    """Forward phase: one counted table (root, vid, lam, level, sigma) per level.

    Under ``window`` (bounded waiting) an earlier arrival does not open everything a later one
    does, so only equal states are dropped.  Counts are DOUBLE, or DECIMAL(38,0) if exact.
    ``steps`` may hand in the arcs of ``contacts_by_source``.
    """
    step_rule = _next(rule, max_gap)
    count = "decimal(38,0)" if exact_counts else "double"
    steps = contacts_by_source(arcs, name, count) if steps is None else steps
    front, size = counted(sources.select(F.col("vid").alias("root"), "vid").distinct().select(
        "root", "vid", F.lit(-1).cast("bigint").alias("lam"), F.lit(0).alias("level"), F.lit(1).cast(count).alias("sigma")), f"{name}-0")
    best, held = front.select("root", "vid", F.col("lam").alias("least")), size
    out, level = [front], 0
    while size:
        level += 1
        met = unsent(front, size).join(steps, front["vid"] == steps["src"]).filter(step_rule).groupBy("root", F.col("dst").alias("vid"), F.col("next").alias("lam")).agg(
            F.sum(F.col("sigma") * F.col("times")).cast(count).alias("sigma"))
        if rule == "window":
            old = union_all(out).select("root", "vid", "lam").distinct()
            kept = met.join(unsent(old, sum(o.durable_rows for o in out)), ["root", "vid", "lam"], "left_anti").filter("root <> vid")
        else:
            kept = met.join(unsent(best, held), ["root", "vid"], "left").filter("least is null or lam < least")
        front, size = counted(kept.select("root", "vid", "lam", F.lit(level).alias("level"), "sigma"), f"{name}-{level}")
        if not size:
            break
        if rule != "window":
            gain = front.groupBy("root", "vid").agg(F.min("lam").alias("new"))
            best, held = counted(best.join(gain, ["root", "vid"], "full_outer").select("root", "vid", F.least("least", "new").alias("least")), f"{name}-best")
        out.append(front)
    return out


def summary(levels: list[DataFrame]) -> DataFrame:
    """(s, t, hops, sigma): least number of arcs and number of such paths."""
    all_ = union_all(levels[1:] or levels).filter("root <> vid")
    return all_.groupBy("root", "vid", "level").agg(F.sum("sigma").alias("sigma")).groupBy("root", "vid").agg(
        F.min(F.struct("level", "sigma")).alias("x")).select(
        F.col("root").alias("s"), F.col("vid").alias("t"), F.col("x.level").cast("bigint").alias("hops"), F.col("x.sigma").alias("sigma"))


@tidy
def temporal_sssp(arcs: DataFrame, sources: DataFrame, method: str = "state", keep: str = "min", max_sources: int | None = None, **rules) -> DataFrame:
    """(s, t, hops, sigma); ``method='vertex'`` keeps one label per vertex (cheaper, may miss paths).

    A row per reached pair is the result: ``max_sources`` refuses more sources, by default none.
    """
    if max_sources is not None and sources.select("vid").limit(max_sources + 1).count() > max_sources:
        raise ValueError(f"more than {max_sources} sources; take fewer or raise max_sources")
    if method == "state":
        return summary(states(arcs, sources, **rules))
    if method != "vertex":
        raise ValueError("method is 'state' or 'vertex'")
    return summary(vertex_rule(arcs, sources, keep))


def vertex_rule(arcs: DataFrame, sources: DataFrame, keep: str = "min", name: str = "vertex") -> list[DataFrame]:
    """Level-synchronous search that gives a newly met vertex one label, its least or greatest."""
    pick = F.min("lam") if keep == "min" else F.max("lam")
    steps = contacts_by_source(arcs, name)
    front, size = counted(sources.select(F.col("vid").alias("root"), "vid").distinct().select(
        "root", "vid", F.lit(-1).cast("bigint").alias("lam"), F.lit(0).alias("level"), F.lit(1.0).alias("sigma")), f"{name}-0")
    out, level = [front], 0
    while size:
        level += 1
        seen = union_all(out).select("root", "vid").distinct()
        met = unsent(front, size).join(steps, front["vid"] == steps["src"]).filter("next > lam").select(
            "root", F.col("dst").alias("vid"), F.col("next").alias("lam"), (F.col("sigma") * F.col("times")).alias("sigma"))
        front, size = counted(met.join(unsent(seen, sum(o.durable_rows for o in out)), ["root", "vid"], "left_anti").groupBy("root", "vid").agg(pick.alias("lam"), F.sum("sigma").alias("sigma")).select(
            "root", "vid", "lam", F.lit(level).alias("level"), "sigma"), f"{name}-{level}")
        if size:
            out.append(front)
    return out


def range_paths(arcs: DataFrame, sources: DataFrame, lo, hi, max_level: int | None = None) -> DataFrame:
    """(s, t, hops): paths all of whose labels lie in [lo, hi], in any order; of at most ``max_level`` arcs if given."""
    from dyngraph.operators.traverse import bfs
    found = bfs(arcs, sources, max_level, where=f"lam between {lo} and {hi}", name="range")
    return found.filter("level > 0").select(F.col("root").alias("s"), F.col("vid").alias("t"), F.col("level").cast("bigint").alias("hops"))


def two_paths(arcs: DataFrame) -> DataFrame:
    """(vid, paths): pairs of arcs u-v, v-w with increasing labels, per middle vertex v.

    Counted from a label histogram per vertex; no pair is made.
    """
    into = arcs.groupBy(F.col("dst").alias("vid"), "lam").agg(F.count("*").alias("arrive"))
    away = arcs.groupBy(F.col("src").alias("vid"), "lam").agg(F.count("*").alias("leave"))
    both = into.join(away, ["vid", "lam"], "full_outer").fillna(0, ["arrive", "leave"])
    before = Window.partitionBy("vid").orderBy("lam").rowsBetween(Window.unboundedPreceding, -1)
    return both.withColumn("sofar", F.coalesce(F.sum("arrive").over(before), F.lit(0))).groupBy("vid").agg(
        F.sum(F.col("sofar") * F.col("leave")).cast("bigint").alias("paths")).filter("paths > 0")
