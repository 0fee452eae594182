"""Rooted forest of parent pointers: link, cut, parent, find-root, connectivity (K1-K9).

A forest is (vid, parent) with a null parent at roots.  Single operations are batches: one join
changes any number of pointers.  Find-root moves all asked vertices together, by walking up
(as many rounds as the tree is high) or by doubling pointers (logarithmic rounds).
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from dyngraph.operators.components import components
from dyngraph.operators.spanning import minimum_spanning_forest
from dyngraph.operators.traverse import bfs, union_all
from dyngraph.plans.durable import counted, forget, materialise, tidy


def parent(forest: DataFrame, vids: DataFrame) -> DataFrame:
    """(vid) -> (vid, parent); unknown vertices are their own roots."""
    return vids.select("vid").distinct().join(forest.select("vid", "parent"), "vid", "left")


@tidy
def find_root(forest: DataFrame, vids: DataFrame, method: str = "walk", name: str = "root") -> DataFrame:
    """(vid) -> (vid, root, hops)."""
    if method == "sql":
        return _root_sql(forest, vids)
    asked = vids.select("vid").distinct()
    if method == "double":
        jump = forest.select("vid", F.coalesce("parent", "vid").alias("up"), F.when(F.col("parent").isNull(), 0).otherwise(1).cast("bigint").alias("hops"))
        jump = materialise(jump, name)
        while True:
            nxt = jump.select(F.col("vid").alias("up"), F.col("up").alias("up2"), F.col("hops").alias("hops2"))
            new = materialise(jump.select("vid", "up", "hops").join(nxt, "up", "left").select(
                "vid", F.coalesce("up2", "up").alias("up"), (F.col("hops") + F.coalesce("hops2", F.lit(0))).alias("hops"), (F.coalesce("hops2", F.lit(0)) > 0).alias("moved")), name)
            forget(jump)
            jump = new
            if new.filter("moved").isEmpty():
                break
        found = jump.select("vid", F.col("up").alias("root"), "hops")
        return asked.join(found, "vid", "left").select("vid", F.coalesce("root", "vid").alias("root"), F.coalesce("hops", F.lit(0)).alias("hops"))
    if method != "walk":
        raise ValueError("method is 'walk', 'double' or 'sql'")
    up = forest.filter("parent is not null").select(F.col("vid").alias("at"), "parent")
    (active, left), done, hops = counted(asked.select("vid", F.col("vid").alias("at")), name), [], 0
    while left:
        step = materialise(active.join(up, "at", "left").select("vid", "at", "parent"), name)
        done.append(step.filter("parent is null").select("vid", F.col("at").alias("root"), F.lit(hops).cast("bigint").alias("hops")))
        active = step.filter("parent is not null").select("vid", F.col("parent").alias("at"))
        left = 0 if active.isEmpty() else 1
        hops += 1
    return union_all(done) if done else active.select("vid", F.col("at").alias("root"), F.lit(0).cast("bigint").alias("hops"))


def _root_sql(forest: DataFrame, vids: DataFrame) -> DataFrame:
    """Recursive SQL, written while the engine's limits on a recursion's rows and rounds are lifted: any number of vertices, any height."""
    spark = forest.sparkSession
    limits = ("spark.sql.cteRecursionRowLimit", "spark.sql.cteRecursionLevelLimit")
    before = {name: spark.conf.get(name) for name in limits}
    try:
        for name in limits:
            spark.conf.set(name, "-1")
        found = spark.sql("""
            WITH RECURSIVE up(vid, at, hops) AS (
              SELECT vid, vid, CAST(0 AS BIGINT) FROM {asked}
              UNION ALL SELECT up.vid, f.parent, up.hops + 1 FROM up JOIN {pointers} f ON f.vid = up.at WHERE f.parent IS NOT NULL)
            SELECT vid, max_by(at, hops) AS root, max(hops) AS hops FROM up GROUP BY vid""",
                          asked=vids.select("vid").distinct(), pointers=forest.select("vid", "parent"))
        return materialise(found, "root-sql")
    finally:
        for name, value in before.items():
            spark.conf.set(name, value)


def cut(forest: DataFrame, vids: DataFrame) -> DataFrame:
    """The given vertices become roots."""
    gone = vids.select("vid").distinct().withColumn("__cut", F.lit(True))
    return forest.join(gone, "vid", "left").select("vid", F.when(F.col("__cut").isNull(), F.col("parent")).alias("parent"))


def _without_cycles(proposals: DataFrame, name: str) -> DataFrame:
    """(vid, target, parent), one row a vid -> the same without the least vid of every cycle.

    Pointers vid -> target are doubled; who still points on after as many steps as there are
    proposals is led round a cycle, whose least member the path has met.
    """
    proposals, n = counted(proposals, name)
    jump = materialise(proposals.select("vid", F.col("target").alias("up"), F.least("vid", "target").alias("least")), name)
    reach = 1
    while reach < 2 * n:
        on = jump.select(F.col("vid").alias("up"), F.col("up").alias("up2"), F.col("least").alias("least2"))
        new = materialise(jump.join(on, "up").select("vid", F.col("up2").alias("up"), F.least("least", "least2").alias("least")), name)
        forget(jump)
        jump, reach = new, reach * 2
    # only vids that lead into a cycle are left; from a member of it the least of the cycle is the least met
    ends = jump.select(F.col("up").alias("vid")).distinct()
    leaders = jump.join(ends, "vid", "left_semi").select(F.col("least").alias("vid")).distinct()
    return proposals.join(leaders, "vid", "left_anti")


@tidy
def link(forest: DataFrame, pairs: DataFrame, name: str = "link") -> DataFrame:
    """Batch of (vid, parent) -> forest: vid must be a root and the trees must differ.

    Links are taken in rounds: every root proposes its least remaining (root, parent); of proposals that
    close a cycle the least root keeps its place.  A root whose proposal went tries its next one, until
    no legal link is left.  Vertices not in the forest yet are roots.
    """
    asked = materialise(pairs.select("vid", "parent").filter("vid is not null and parent is not null").distinct(), name)
    known = forest.select("vid", "parent").unionByName(asked.select(F.explode(F.array("vid", "parent")).alias("vid")).distinct().join(
        forest.select("vid"), "vid", "left_anti").select("vid", F.lit(None).cast("bigint").alias("parent")))
    known = materialise(known, name)
    while True:
        ends = asked.select(F.col("parent").alias("vid")).distinct()
        roots = find_root(known, ends, "double", name)
        is_root = known.filter("parent is null").select("vid")
        legal = asked.join(is_root, "vid", "left_semi").join(roots.select(F.col("vid").alias("parent"), F.col("root").alias("target")), "parent").filter("target <> vid")
        one, n = counted(legal.groupBy("vid").agg(F.min(F.struct("target", "parent")).alias("p")).select("vid", "p.target", "p.parent"), name)
        if not n:
            return known
        new = _without_cycles(one, name).select("vid", F.col("parent").alias("__new"))
        known = materialise(known.join(new, "vid", "left").select("vid", F.coalesce("parent", "__new").alias("parent")), name)


def replay(ops: DataFrame, strict: bool = False) -> DataFrame:
    """Log (seq, vid, parent), a null parent meaning cut -> final forest.

    A pointer changes by its own vertex's operations alone, so the last one holds.  With ``strict`` a
    link of a vertex that is no root at that time (by ``lag`` over its own operations) is illegal and
    skipped: of a run of links the first holds until the next cut.
    """
    if not strict:
        return ops.groupBy("vid").agg(F.max_by(F.struct("parent"), "seq").alias("p")).select("vid", "p.parent")
    before = F.lag("parent").over(Window.partitionBy("vid").orderBy("seq"))
    legal = ops.withColumn("legal", F.col("parent").isNull() | before.isNull()).filter("legal")
    return legal.groupBy("vid").agg(F.max_by(F.struct("parent"), "seq").alias("p")).select("vid", "p.parent")


@tidy
def evert(forest: DataFrame, vids: DataFrame, name: str = "evert") -> DataFrame:
    """The given vertices (one per tree) become roots: pointers on their paths turn round."""
    path, (front, left) = [], counted(vids.select("vid", F.lit(None).cast("bigint").alias("below")), name)
    while left:
        step = materialise(front.join(forest.select("vid", "parent"), "vid"), name)
        path.append(step.select("vid", F.col("below").alias("turned")))
        front = step.filter("parent is not null").select(F.col("parent").alias("vid"), F.col("vid").alias("below"))
        left = 0 if front.isEmpty() else 1
    if not path:
        return forest.select("vid", "parent")
    turned = union_all(path).withColumn("__on", F.lit(True))
    return forest.join(turned, "vid", "left").select("vid", F.when(F.col("__on"), F.col("turned")).otherwise(F.col("parent")).alias("parent"))


@tidy
def build(arcs: DataFrame, vertices: DataFrame | None = None, name: str = "forest") -> DataFrame:
    """Spanning forest by traversal: (vid, parent, depth, root).

    Each component is rooted at its vertex of the most distinct neighbours (ties: the least),
    all components are traversed together, a parent is the least neighbour one level above.
    """
    labels = materialise(components(arcs.select("src", "dst"), name), f"{name}-labels")
    deg = arcs.filter("src <> dst").select("src", "dst").distinct().groupBy(F.col("src").alias("vid")).agg(F.count("*").alias("deg"))
    roots = labels.join(deg, "vid").groupBy("component").agg(F.min(F.struct((-F.col("deg")).alias("d"), "vid")).alias("r")).select(F.col("r.vid").alias("vid"))
    levels = bfs(arcs, roots, symmetric=True, name=name).select("vid", "parent", F.col("level").cast("bigint").alias("depth"), "root")
    if vertices is None:
        return levels
    alone = vertices.select("vid").distinct().join(levels.select("vid"), "vid", "left_anti")
    return levels.unionByName(alone.select("vid", F.lit(None).cast("bigint").alias("parent"), F.lit(0).cast("bigint").alias("depth"), F.col("vid").alias("root")))


@tidy
def connected(forest: DataFrame, pairs: DataFrame, method: str = "walk") -> DataFrame:
    """(qid, s, t) -> plus connected: two find-roots over the distinct ends of all queries."""
    ends = pairs.select(F.explode(F.array("s", "t")).alias("vid")).distinct()
    roots = materialise(find_root(forest, ends, method).select("vid", "root"), "connected")
    a = roots.select(F.col("vid").alias("s"), F.col("root").alias("__a"))
    b = roots.select(F.col("vid").alias("t"), F.col("root").alias("__b"))
    return pairs.join(a, "s").join(b, "t").withColumn("connected", F.col("__a") == F.col("__b")).drop("__a", "__b")


@tidy
def apply_updates(forest: DataFrame, edges: DataFrame, deletes: DataFrame, inserts: DataFrame, name: str = "maintain") -> tuple[DataFrame, DataFrame]:
    """Forest (vid, parent, depth, root) after edge deletes and inserts -> (forest, edges).

    Deleting an edge outside the forest changes nothing.  A deleted tree arc cuts its tree in two;
    edges that cross the pieces of such a tree, read from all pieces but its largest, are the
    replacements, and an inserted edge may join trees.  Of both a spanning forest of the pieces
    is taken (the least edge between two pieces); every piece but one of a new tree is re-rooted
    at the end of its edge and linked.  All other pointers stay as they are.
    """
    def pair(df):
        return df.select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).filter("a <> b").distinct()

    gone, new = materialise(pair(deletes), name), materialise(pair(inserts), name)
    left = materialise(pair(edges).join(gone, ["a", "b"], "left_anti").unionByName(new).distinct(), name)
    fresh = new.select(F.explode(F.array("a", "b")).alias("vid")).distinct().join(forest.select("vid"), "vid", "left_anti")
    known = forest.select("vid", "parent", "root").unionByName(fresh.select("vid", F.lit(None).cast("bigint").alias("parent"), F.col("vid").alias("root")))
    arc = known.filter("parent is not null").select("vid", F.least("vid", "parent").alias("a"), F.greatest("vid", "parent").alias("b"), "root")
    # an arc that was deleted and is inserted again stays
    lost = materialise(arc.join(gone.join(new, ["a", "b"], "left_anti"), ["a", "b"], "left_semi").select("vid", "root"), name)
    cut_ = materialise(known.join(lost.select("vid", F.lit(True).alias("__cut")), "vid", "left").select(
        "vid", F.when(F.col("__cut").isNull(), F.col("parent")).alias("parent"), "root"), name)
    broken = lost.select("root").distinct()
    torn = materialise(cut_.join(broken, "root", "left_semi"), name)
    pieces = materialise(find_root(torn, torn, "double", name).select("vid", F.col("root").alias("piece")), name)
    placed = materialise(cut_.join(pieces, "vid", "left").select("vid", "parent", "root", F.coalesce("piece", "root").alias("piece")), name)
    size = pieces.join(torn.select("vid", "root"), "vid").groupBy("root", "piece").agg(F.count("*").alias("n"))
    largest = size.groupBy("root").agg(F.max(F.struct("n", (-F.col("piece")).alias("neg"))).alias("m")).select("root", (-F.col("m.neg")).alias("piece"))
    minor = pieces.join(torn.select("vid", "root"), "vid").join(largest, ["root", "piece"], "left_anti").select("vid")
    near = left.join(minor.select(F.col("vid").alias("a")), "a", "left_semi").unionByName(left.join(minor.select(F.col("vid").alias("b")), "b", "left_semi").select("a", "b"))
    at = placed.select("vid", "piece")
    cross = (near.unionByName(new).distinct().join(at.select(F.col("vid").alias("a"), F.col("piece").alias("pa")), "a")
             .join(at.select(F.col("vid").alias("b"), F.col("piece").alias("pb")), "b").filter("pa <> pb"))
    between = materialise(cross.groupBy(F.least("pa", "pb").alias("src"), F.greatest("pa", "pb").alias("dst")).agg(
        F.min(F.struct("a", "b", "pa", "pb")).alias("e")).select("src", "dst", "e.*"), name)
    chosen = minimum_spanning_forest(between.select("src", "dst", F.lit(1).cast("bigint").alias("w")), name).select("src", "dst")
    ways = materialise(chosen.join(between, ["src", "dst"]), name)
    both = materialise(ways.select("pa", "pb", "a", "b").unionByName(ways.select(F.col("pb").alias("pa"), F.col("pa").alias("pb"), F.col("b").alias("a"), F.col("a").alias("b"))), name)
    joined = components(ways.select("src", "dst"), name)
    heads = joined.select(F.col("component").alias("vid")).distinct()
    order = bfs(both.select(F.col("pa").alias("src"), F.col("pb").alias("dst")), heads, symmetric=True, name=name).filter("parent is not null")
    hung = materialise(order.select(F.col("parent").alias("pa"), F.col("vid").alias("pb")).join(both, ["pa", "pb"]).select(F.col("b").alias("vid"), F.col("a").alias("onto")), name)
    turned = evert(placed.select("vid", "parent"), hung.select("vid"), name)
    linked = materialise(turned.join(hung, "vid", "left").select("vid", F.coalesce("onto", "parent").alias("parent")), name)
    touched = broken.unionByName(joined.select(F.col("vid").alias("piece")).join(placed.select("piece", "root").distinct(), "piece").select("root")).distinct()
    part = materialise(placed.select("vid", "root").join(touched, "root", "left_semi").select("vid").join(linked, "vid"), name)
    found = find_root(part, part, "double", name)
    again = part.join(found, "vid").select("vid", "parent", F.col("hops").cast("bigint").alias("depth"), "root")
    kept = forest.select("vid", "parent", F.col("depth").cast("bigint").alias("depth"), "root").join(touched, "root", "left_anti").select("vid", "parent", "depth", "root")
    lone = fresh.join(part.select("vid"), "vid", "left_anti").select("vid", F.lit(None).cast("bigint").alias("parent"), F.lit(0).cast("bigint").alias("depth"), F.col("vid").alias("root"))
    return kept.unionByName(again).unionByName(lone), left.select(F.col("a").alias("src"), F.col("b").alias("dst"))


def list_rank(chain: DataFrame, name: str = "rank") -> DataFrame:
    """Chains (vid, parent) -> (vid, root, hops): distance from the head by pointer doubling."""
    return find_root(chain, chain, "double", name)
