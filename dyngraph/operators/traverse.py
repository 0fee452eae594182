"""Level-synchronous traversal (K11, K12, K13) as one join and one aggregation a level.

Only the frontier moves: arcs are exchanged on their source once and written in buckets of it, so
that the join of a level exchanges the frontier alone; the frontier is deduplicated before it
meets what was visited.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dyngraph.plans.durable import counted, materialise, partitioned, tidy


def union_all(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


BIG = 100_000  # rows from which a side is merged: what Spark broadcasts passes through the driver


def unsent(df: DataFrame, rows: int) -> DataFrame:
    """``df`` kept off the driver where it has many rows; Parquet's size says little of them."""
    return df.hint("merge") if rows > BIG else df


def one_sent(df: DataFrame, rows: int) -> DataFrame:
    """``unsent``, and if ``df`` has few rows it is the side that is sent, whatever Parquet's size says of the other."""
    return df.hint("merge" if rows > BIG else "broadcast")


def split_hubs(arcs: DataFrame, hub_threshold: int, salt: int, name: str = "split") -> tuple[DataFrame, DataFrame, DataFrame]:
    """arcs -> (hubs, their arcs in ``salt`` parts, other arcs), each written in buckets of its join key once."""
    hubs = partitioned(arcs.groupBy("src").count().filter(F.col("count") > hub_threshold).select("src"), "src", f"{name}-hubs")
    at_hub = arcs.join(hubs.hint("merge"), "src", "left_semi").select(
        F.col("src").alias("hub"), F.pmod(F.xxhash64("dst"), F.lit(salt)).cast("int").alias("part"), "dst")
    high = partitioned(at_hub, ["hub", "part"], f"{name}-high")
    return hubs, high, partitioned(arcs.join(hubs.hint("merge"), "src", "left_anti"), "src", f"{name}-low")


def salted_step(frontier: DataFrame, parts: tuple[DataFrame, DataFrame, DataFrame], salt: int, rows: int) -> DataFrame:
    """frontier (root, vid) of ``rows`` rows joined to the arcs of ``split_hubs``.

    Frontier rows at hubs are repeated once a part, so one vertex's arcs are read by as many
    tasks; other vertices take the plain join.
    """
    hubs, high, low = parts
    at_hub = unsent(frontier, rows).join(hubs.hint("merge"), frontier["vid"] == hubs["src"], "left_semi")
    spread = at_hub.withColumn("part", F.explode(F.sequence(F.lit(0), F.lit(salt - 1))))
    far = unsent(spread, rows * salt).join(high, (F.col("vid") == F.col("hub")) & (spread["part"] == high["part"])).select("root", "vid", "dst")
    near = unsent(frontier, rows).join(low, frontier["vid"] == low["src"]).select("root", "vid", "dst")
    return far.unionByName(near)


@tidy
def bfs(arcs: DataFrame, sources: DataFrame, max_level: int | None = None, where: str | None = None,
        hub_threshold: int | None = None, salt: int = 16, symmetric: bool = False, direction: str = "push", name: str = "bfs") -> DataFrame:
    """arcs (src, dst, ...), sources (vid) -> (root, vid, level, parent).

    All sources share the rounds.  ``where`` is tested on arcs while they are traversed (no copy of
    the graph).  With ``symmetric`` arcs only the last two levels can be met again.  The parent is the
    least neighbour on the previous level; sources have none.  ``direction='pull'`` lets the
    vertices that are not yet met look for a neighbour on the frontier, ``'auto'`` does so while the
    frontier is more than half of what is left; both need symmetric arcs and a single source.
    """
    if direction not in ("push", "pull", "auto"):
        raise ValueError("direction is 'push', 'pull' or 'auto'")
    if direction != "push" and not symmetric:
        raise ValueError("pulling reads arcs backwards, so they must be symmetric")
    steps = partitioned((arcs.filter(where) if where else arcs).select("src", "dst").distinct(), "src", f"{name}-arcs")
    front, size = counted(sources.select(F.col("vid").alias("root"), "vid").distinct().select(
        "root", "vid", F.lit(0).alias("level"), F.lit(None).cast("bigint").alias("parent")), f"{name}-0")
    if direction != "push" and size > 1:
        raise ValueError("pulling serves one source")
    parts = split_hubs(steps, hub_threshold, salt, name) if hub_threshold else None
    left = None
    if direction != "push":
        every = materialise(steps.select(F.col("src").alias("vid")).distinct().join(front.select("vid"), "vid", "left_anti"), f"{name}-left")
        left = every.count()
    levels, sizes, level = [front], [size], 0
    while size and (max_level is None or level < max_level):
        level += 1
        spot = front.select("root", "vid")
        if direction == "pull" or direction == "auto" and 2 * size > left:
            # vertices not met yet keep their arcs in place; the frontier answers who is on it
            waiting = steps.join(every, steps["src"] == every["vid"], "left_semi")
            found = waiting.join(spot.select("root", F.col("vid").alias("on")), waiting["dst"] == F.col("on")).groupBy(
                "root", F.col("src").alias("to")).agg(F.min("on").alias("parent"))
        else:
            if parts:
                met = salted_step(spot, parts, salt, size)
            else:
                met = unsent(spot, size).join(steps, spot["vid"] == steps["src"]).select("root", "vid", "dst")
            found = met.groupBy("root", F.col("dst").alias("to")).agg(F.min("vid").alias("parent"))
        old = 2 if symmetric else len(levels)
        seen = unsent(union_all(levels[-old:]).select("root", F.col("vid").alias("to")), sum(sizes[-old:]))
        front, size = counted(found.join(seen, ["root", "to"], "left_anti").select(
            "root", F.col("to").alias("vid"), F.lit(level).alias("level"), "parent"), f"{name}-{level}")
        if size:
            levels.append(front)
            sizes.append(size)
        if left is not None:
            every, left = counted(every.join(front.select("vid"), "vid", "left_anti"), f"{name}-left")
    return union_all(levels)


def level_profile(levels: DataFrame, arcs: DataFrame) -> DataFrame:
    """(level, vertices, arcs): frontier sizes and arcs looked at from each level."""
    deg = arcs.groupBy(F.col("src").alias("vid")).agg(F.count("*").alias("d"))
    return levels.join(deg, "vid", "left").groupBy("level").agg(F.count("*").alias("vertices"), F.coalesce(F.sum("d"), F.lit(0)).alias("arcs"))


@tidy
def reachable_bfs(arcs: DataFrame, pairs: DataFrame, symmetric: bool = False, name: str = "reach") -> DataFrame:
    """(qid, s, t) -> plus connected, by traversal: a source stops when all its targets are met.

    With ``symmetric`` arcs all sources share one search, in which a vertex is taken once.
    """
    if symmetric:
        return _shared_search(arcs, pairs, name)
    steps = partitioned(arcs.select("src", "dst").distinct(), "src", f"{name}-arcs")
    wanted = materialise(pairs.select(F.col("s").alias("root"), F.col("t").alias("to")).distinct(), f"{name}-wanted")
    front, size = counted(wanted.select("root").distinct().select("root", F.col("root").alias("vid")), f"{name}-0")
    seen, met = [front], [wanted.filter("root = to")]
    open_ = wanted.filter("root <> to")
    while size:
        step = front.join(steps, front["vid"] == steps["src"]).select("root", F.col("dst").alias("vid")).distinct()
        new, size = counted(step.join(union_all(seen), ["root", "vid"], "left_anti"), f"{name}-step")
        if not size:
            break
        seen.append(new)
        met.append(open_.join(new.select("root", F.col("vid").alias("to")), ["root", "to"], "left_semi"))
        open_ = materialise(open_.join(new.select("root", F.col("vid").alias("to")), ["root", "to"], "left_anti"), f"{name}-open")
        front, size = counted(new.join(open_.select("root").distinct(), "root", "left_semi"), f"{name}-front")
    good = union_all(met).select(F.col("root").alias("s"), F.col("to").alias("t"), F.lit(True).alias("connected"))
    return pairs.join(good, ["s", "t"], "left").withColumn("connected", F.coalesce("connected", F.lit(False)))


def _shared_search(arcs: DataFrame, pairs: DataFrame, name: str) -> DataFrame:
    """``reachable_bfs`` over symmetric arcs in one search of all sources: a vertex belongs to the least root that reaches it first.

    Where two roots' regions touch the roots are connected; the components of these contacts, a graph of
    roots alone, join the regions.  A vertex is expanded once, whatever the number of sources.
    """
    from dyngraph.operators.components import components
    steps = partitioned(arcs.select("src", "dst").distinct(), "src", f"{name}-arcs")
    front, size = counted(pairs.select(F.col("s").alias("vid")).filter("vid is not null").distinct().select("vid", F.col("vid").alias("root")), f"{name}-0")
    taken, rows = [front], size
    while size:
        step = unsent(front, size).join(steps, front["vid"] == steps["src"]).groupBy(F.col("dst").alias("vid")).agg(F.min("root").alias("root"))
        front, size = counted(step.join(unsent(union_all(taken).select("vid"), rows), "vid", "left_anti"), f"{name}-step")
        if size:
            taken.append(front)
            rows += size
    owner = partitioned(union_all(taken), "vid", f"{name}-owner")
    ends = [owner.select(F.col("vid").alias(end), F.col("root").alias(own)) for end, own in (("src", "a"), ("dst", "b"))]
    touch = materialise(steps.join(unsent(ends[0], rows), "src").join(unsent(ends[1], rows), "dst").filter("a < b").select(
        F.col("a").alias("src"), F.col("b").alias("dst")).distinct(), f"{name}-touch")
    group = owner.join(unsent(components(touch).select(F.col("vid").alias("root"), "component"), rows), "root", "left").select(
        "vid", F.coalesce("component", "root").alias("group"))
    group = partitioned(group, "vid", f"{name}-group")
    one, other = group.select(F.col("vid").alias("s"), F.col("group").alias("__a")), group.select(F.col("vid").alias("t"), F.col("group").alias("__b"))
    return pairs.join(unsent(one, rows), "s", "left").join(unsent(other, rows), "t", "left").withColumn(
        "connected", F.coalesce(F.col("__a") == F.col("__b"), F.lit(False))).drop("__a", "__b")


@tidy
def sssp(arcs: DataFrame, sources: DataFrame, name: str = "sssp") -> DataFrame:
    """Weighted distances (root, vid, dist): only improved vertices are expanded again."""
    steps = partitioned(arcs.groupBy("src", "dst").agg(F.min("w").alias("w")), "src", f"{name}-arcs")
    best, size = counted(sources.select(F.col("vid").alias("root"), "vid").distinct().withColumn("dist", F.lit(0).cast("bigint")), name)
    front = best
    while size:
        step = front.join(steps, front["vid"] == steps["src"]).groupBy("root", F.col("dst").alias("vid")).agg(F.min(F.col("dist") + F.col("w")).alias("new"))
        best, front, size = _improved(best, step, "dist", f"{name}-step")
    return best


def _improved(best: DataFrame, step: DataFrame, value: str, name: str) -> tuple[DataFrame, DataFrame, int]:
    """(least value per (root, vid), the rows that got less, how many)."""
    better = F.col("new").isNotNull() & (F.col(value).isNull() | (F.col("new") < F.col(value)))
    both = materialise(best.join(step, ["root", "vid"], "full_outer").select("root", "vid", F.least(value, "new").alias(value), better.alias("moved")), name)
    front = both.filter("moved").select("root", "vid", value)
    return both.select("root", "vid", value), front, 0 if front.isEmpty() else 1


@tidy
def earliest_arrival(arcs: DataFrame, sources: DataFrame, name: str = "earliest") -> DataFrame:
    """(root, vid, lam): least label by which a path of increasing labels can arrive; the root itself is left out."""
    steps = partitioned(arcs.select("src", "dst", F.col("lam").alias("next")).distinct(), "src", f"{name}-arcs")
    best, size = counted(sources.select(F.col("vid").alias("root"), "vid").distinct().withColumn("lam", F.lit(-1).cast("bigint")), name)
    front = best
    while size:
        step = front.join(steps, (front["vid"] == steps["src"]) & (steps["next"] > front["lam"])).groupBy("root", F.col("dst").alias("vid")).agg(F.min("next").alias("new"))
        best, front, size = _improved(best, step, "lam", f"{name}-step")
    return best.filter("vid <> root")
