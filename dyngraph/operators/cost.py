"""Engine-independent cost counters of the stores, and rates for timings."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from dyngraph.operators.stores import with_priority
from dyngraph.operators.updates import live_counts
from dyngraph.plans.durable import materialise, ship_code
from dyngraph.plans.ordering import rank_within

SLOT_BYTES, TREE_NODE_BYTES, BALANCED_NODE_BYTES = 16, 48, 40  # key and label; the same with a priority, two links and a size; with two links and a colour or balance


def mups(updates: int, seconds: float) -> float:
    """Millions of updates per second."""
    return updates / seconds / 1e6


def speedup(one: float, many: float) -> float:
    return one / many


def degrees(edges: DataFrame) -> DataFrame:
    return edges.groupBy("src").agg(F.count("*").alias("deg"))


def resizes(deg: DataFrame, start) -> DataFrame:
    """(src, deg) -> plus cap0, resizes, copied, capacity of an array that doubles from ``start``."""
    cap0 = start.cast("bigint")
    size = F.pow(F.lit(2), F.col("resizes")).cast("bigint")
    steps = F.size(F.filter(F.sequence(F.lit(0), F.lit(40)), lambda r: F.col("cap0") * F.pow(F.lit(2), r).cast("bigint") < F.col("deg")))
    return (deg.withColumn("cap0", cap0).withColumn("resizes", steps.cast("bigint"))
            .withColumn("copied", F.col("cap0") * (size - 1)).withColumn("capacity", F.col("cap0") * size))


def average_start(edges: DataFrame, k: int = 2) -> int:
    """Initial capacity k * m / n over the vertices that have slots, at least 1."""
    row = edges.agg(F.count("*").alias("m"), F.countDistinct("src").alias("n")).first()
    return max(1, k * row["m"] // max(1, row["n"]))


def capacity_summary(edges: DataFrame, policies: dict[str, int]) -> DataFrame:
    """(policy, cap0, vertices, resizes, copied, capacity) in one pass over the degrees."""
    offered = F.explode(F.array(*[F.struct(F.lit(n).alias("policy"), F.lit(c).cast("bigint").alias("start")) for n, c in policies.items()])).alias("p")
    each = degrees(edges).select("deg", offered).select("deg", "p.policy", "p.start")
    return resizes(each, F.col("start")).groupBy("policy", "cap0").agg(
        F.count("*").alias("vertices"), F.sum("resizes").alias("resizes"), F.sum("copied").alias("copied"), F.sum("capacity").alias("capacity"))


def delete_scans(inserts: DataFrame, deletes: DataFrame, number: str = "lam") -> DataFrame:
    """(src, deletes, noops, scanned): slots an array scan reads for a batch of deletes.

    The j-th delete of a pair stops at the pair's j-th slot (dead slots stay in place); a
    delete of nothing reads the whole list.
    """
    placed = rank_within(inserts, ["src"], ["seq"], "at", number)
    pair = Window.partitionBy("src", "dst").orderBy("at")
    slots = placed.withColumn("j", F.row_number().over(pair)).select("src", "dst", "j", "at")
    wanted = deletes.withColumn("j", F.row_number().over(Window.partitionBy("src", "dst").orderBy("seq"))).select("src", "dst", "j")
    deg = degrees(inserts)
    found = wanted.join(slots, ["src", "dst", "j"], "left").join(deg, "src", "left")
    read = F.coalesce(F.col("at") + 1, F.col("deg"), F.lit(0))
    return found.groupBy("src").agg(F.count("*").alias("deletes"), F.sum(F.col("at").isNull().cast("bigint")).alias("noops"), F.sum(read).alias("scanned"))


def array_work(updates: DataFrame, number: str, start: int = 16, before: DataFrame | None = None) -> DataFrame:
    """(src, updates, written, copied, scanned) of growable arrays under a batch; ``before`` are inserts held already.

    An insert writes a slot; doubling copies what is held; a delete that takes effect stops at its
    pair's oldest live slot, one of nothing reads the list as it is at the batch's end.
    """
    old = updates.limit(0) if before is None else before
    every = old.withColumn("__old", F.lit(True)).unionByName(updates.withColumn("__old", F.lit(False)))
    counted = live_counts(every)
    was = F.lag("alive", 1, 0).over(Window.partitionBy("src", "dst").orderBy("seq"))
    hits = counted.withColumn("hit", (F.col("op") == -1) & (was > 0)).filter("op = -1")
    j = F.row_number().over(Window.partitionBy("src", "dst").orderBy("seq"))
    placed = rank_within(every.filter("op = 1"), ["src"], ["seq"], "at", number).withColumn(
        "j", F.row_number().over(Window.partitionBy("src", "dst").orderBy("at"))).select("src", "dst", "j", "at")
    found = hits.filter("hit").withColumn("j", j).join(placed, ["src", "dst", "j"]).groupBy("src").agg(F.sum(F.col("at") + 1).alias("s1"))
    missed = hits.filter("not hit").groupBy("src").agg(F.count("*").alias("missed"))
    held = every.groupBy("src").agg(F.count_if((F.col("op") == 1) & F.col("__old")).alias("d0"), F.count_if(F.col("op") == 1).alias("d1"),
                                    F.count_if(~F.col("__old")).alias("updates"), F.count_if((F.col("op") == 1) & ~F.col("__old")).alias("written"))
    first = resizes(held.withColumnRenamed("d0", "deg"), F.lit(start)).select("src", "d1", "updates", "written", F.col("copied").alias("c0"))
    both = resizes(first.withColumnRenamed("d1", "deg"), F.lit(start))
    return both.join(found, "src", "left").join(missed, "src", "left").select(
        "src", "updates", "written", (F.col("copied") - F.col("c0")).alias("copied"),
        (F.coalesce("s1", F.lit(0)) + F.coalesce("missed", F.lit(0)) * F.col("deg")).cast("bigint").alias("scanned"))


def store_work(inserts: DataFrame, deletes: DataFrame, number: str = "lam", threshold: int = 32) -> DataFrame:
    """(phase, store, updates, touched) for array, pre-sized array, tree and hybrid: a build, then a batch of deletes.

    Trees count the nodes their real updates visit; arrays count slots.
    """
    from dyngraph.operators.stores import HybridStore, TreeStore

    ins, gone = materialise(inserts, "work-inserts"), materialise(deletes, "work-deletes")
    build, drop = array_work(ins, number), array_work(gone, number, before=ins)
    tree = TreeStore(order=number).build(ins).save("work-tree")
    hybrid = HybridStore(order=number, degree_thresh=threshold).build(ins).save("work-hybrid")
    trees, mixed = tree.apply(gone), hybrid.apply(gone).save("work-hybrid")
    low = hybrid.routes().filter("form = 'array'").select(F.col("vid").alias("src"))
    slots = F.col("written") + F.col("copied") + F.col("scanned")

    def total(rows, phase, store, touched):
        return rows.agg(F.sum("updates").alias("updates"), F.sum(touched).alias("touched")).select(
            F.lit(phase).alias("phase"), F.lit(store).alias("store"), F.coalesce("updates", F.lit(0)).alias("updates"), F.coalesce("touched", F.lit(0)).alias("touched"))

    def both(arrays, nodes, phase):
        parts = arrays.select("updates", slots.alias("touched")).unionByName(nodes.select("updates", F.col("visits").alias("touched")))
        return total(parts, phase, "hybrid", F.col("touched"))

    out = [total(build, "insert", "array", slots), total(build, "insert", "presized", F.col("written")), total(tree.table, "insert", "tree", F.col("visits")),
           both(build.join(low, "src", "left_semi"), hybrid.high, "insert"),
           total(drop, "delete", "array", F.col("scanned")), total(drop, "delete", "presized", F.col("scanned")), total(trees.table, "delete", "tree", F.col("visits")),
           both(drop.join(low, "src", "left_semi"), mixed.high, "delete")]
    rows = out[0]
    for more in out[1:]:
        rows = rows.unionByName(more)
    return rows


def chunks(edges: DataFrame, sizes: list[int], start: int = 16) -> DataFrame:
    """(chunk, chunks, spare): allocations of ``chunk`` slots at a time that hold all capacities."""
    cap = resizes(degrees(edges), F.lit(start)).agg(F.sum("capacity").alias("cap"))
    grid = F.explode(F.array(*[F.lit(s).cast("bigint") for s in sizes])).alias("chunk")
    n = F.expr("(cap + chunk - 1) div chunk")
    return cap.select("cap", grid).select("chunk", n.alias("chunks"), (n * F.col("chunk") - F.col("cap")).alias("spare"))


def balanced(edges: DataFrame) -> DataFrame:
    """(balanced_visits, balanced_height, array_scans): one search per edge in a height-balanced tree, and in an array."""
    lg = (F.size(F.filter(F.sequence(F.lit(1), F.lit(40)), lambda r: F.pow(F.lit(2), r).cast("bigint") <= F.col("deg"))) + 1).cast("bigint")
    d = degrees(edges).withColumn("lg", lg)
    return d.agg(F.sum(F.col("deg") * F.col("lg")).alias("balanced_visits"), F.max("lg").alias("balanced_height"), F.sum(F.expr("deg * ((deg + 1) div 2)")).alias("array_scans"))


def _depths(group: pa.Table) -> pa.Table:
    """Depth of every node of a treap from keys in order and priorities: one pass with a stack.

    A node's depth is the number of stack entries left of it plus those that later settle
    above it from the right; both are found by building the Cartesian tree.
    """
    group = group.sort_by([("dst", "ascending"), ("lam", "ascending"), ("ordinal", "ascending")])
    prio = list(zip(group.column("prio").to_pylist(), range(0, -group.num_rows, -1)))
    left, right, stack = [-1] * len(prio), [-1] * len(prio), []
    for i, p in enumerate(prio):
        last = -1
        while stack and prio[stack[-1]] < p:
            last = stack.pop()
        left[i] = last
        if stack:
            right[stack[-1]] = i
        stack.append(i)
    depth, todo = [0] * len(prio), [(stack[0], 0)] if stack else []
    while todo:
        node, d = todo.pop()
        depth[node] = d
        todo += [(c, d + 1) for c in (left[node], right[node]) if c >= 0]
    keep = group.select(["src", "dst", "lam"])
    return keep.append_column("depth", pa.array(depth, pa.int64()))


def tree_depths(edges: DataFrame, seed: int = 7, segment: int = 65_536) -> DataFrame:
    """(src, dst, lam, depth): nodes above a key in its vertex's tree (visits of a search are depth + 1).

    A hub is cut into key ranges of ``segment`` nodes, each a tree of its own.
    """
    ship_code(edges.sparkSession)
    marked = with_priority(edges, seed)
    numbered = marked.withColumn("ordinal", F.row_number().over(Window.partitionBy("src", "dst", "lam").orderBy("seq")).cast("bigint"))
    ranked = rank_within(numbered.select("src", "dst", "lam", "ordinal", "prio"), ["src"], ["lam", "ordinal"], "at", "dst")
    cut = ranked.withColumn("seg", F.expr(f"at div {segment}")).drop("at")
    return cut.groupBy("src", "seg").applyInArrow(_depths, "src bigint, dst bigint, lam bigint, depth bigint")


def hybrid_cost(edges: DataFrame, thresholds: list[int]) -> DataFrame:
    """(threshold, low, high, delete_cost, insert_cost): expected slot and node visits of one update per edge.

    Array: insert 1, delete half the degree.  Tree: floor(log2 degree) + 1 for either.
    """
    grid = F.explode(F.array(*[F.lit(t).cast("bigint") for t in thresholds])).alias("threshold")
    log2 = F.size(F.filter(F.sequence(F.lit(1), F.lit(40)), lambda r: F.pow(F.lit(2), r).cast("bigint") <= F.col("deg"))) + 1
    d = degrees(edges).withColumn("log2", log2.cast("bigint")).select("deg", "log2", grid)
    low = F.col("deg") <= F.col("threshold")
    return d.groupBy("threshold").agg(
        F.count_if(low).alias("low"), F.count_if(~low).alias("high"),
        F.sum(F.when(low, F.col("deg") * F.expr("(deg + 1) div 2")).otherwise(F.col("deg") * F.col("log2"))).alias("delete_cost"),
        F.sum(F.when(low, F.col("deg")).otherwise(F.col("deg") * F.col("log2"))).alias("insert_cost"))


def imbalance(updates: DataFrame, size: int) -> DataFrame:
    """(batch, n, vertices, most): contention on one vertex per batch of integer-numbered updates."""
    per = updates.withColumn("batch", F.expr(f"seq div {size}")).groupBy("batch", "src").agg(F.count("*").alias("n"))
    return per.groupBy("batch").agg(F.sum("n").alias("n"), F.count("*").alias("vertices"), F.max("n").alias("most"))


def reads(updates: int, workers: list[int]) -> list[tuple[int, int]]:
    """Updates read by all workers when each reads the whole stream."""
    return [(p, p * updates) for p in workers]


def footprint(edges: DataFrame, threshold: int = 32) -> DataFrame:
    """(store, bytes): model of slots, capacities and nodes."""
    d = resizes(degrees(edges), F.lit(16))
    sums = d.agg(F.sum("deg").alias("m"), F.sum("capacity").alias("cap"),
                 F.sum(F.when(F.col("deg") <= threshold, F.col("capacity")).otherwise(0)).alias("low"),
                 F.sum(F.when(F.col("deg") > threshold, F.col("deg")).otherwise(0)).alias("high"))
    rows = F.array(F.struct(F.lit("array").alias("store"), (F.col("cap") * SLOT_BYTES).alias("bytes")),
                   F.struct(F.lit("presized").alias("store"), (F.col("m") * SLOT_BYTES).alias("bytes")),
                   F.struct(F.lit("tree").alias("store"), (F.col("m") * TREE_NODE_BYTES).alias("bytes")),
                   F.struct(F.lit("balanced").alias("store"), (F.col("m") * BALANCED_NODE_BYTES).alias("bytes")),
                   F.struct(F.lit("hybrid").alias("store"), (F.col("low") * SLOT_BYTES + F.col("high") * TREE_NODE_BYTES).alias("bytes")))
    return sums.select(F.inline(rows))
