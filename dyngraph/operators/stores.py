"""Adjacency stores: seven ways to hold and change the neighbours of a vertex.

All stores answer the same questions (``edges``, ``neighbors``, ``degree``, ``has_edge``) and hold
the same live edges after the same updates.  Each keeps a physical form of its own and changes
it by a plan of its own; the truth is that form (``table``), and everything else is read from it.

=================  ===========================================================================
array              slots per (src, seg) in insertion order; appended, marked dead, doubled
pre-sized          one slab of addresses for all vertices; counted first, then placed
batched            array form made by one exchange on src, everything else inside the partitions
vertex-sharded     array form per worker; one exchange on the owner of a vertex
edge-sharded       hubs dealt over shards by neighbour, a list per (src, shard); merged on demand
tree               treap per (src, seg): nodes in key order with priorities and depths
hybrid             array form up to a degree, tree form above it; vertices migrate
=================  ===========================================================================

A store is immutable: ``apply`` gives the next version and rewrites only the lists of vertices
that the batch names.  Nothing holds a vertex's whole list in one row: arrays are cut into
segments of ``SEGMENT`` slots, trees into parts of about as many nodes by neighbour.
"""

from __future__ import annotations

from dataclasses import dataclass, field, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from dyngraph.operators import treap
from dyngraph.operators.updates import live_counts, mark_oldest_first, micro_batches
from dyngraph.plans.durable import materialise, ship_code
from dyngraph.plans.ordering import rank_within, running_start
from dyngraph.sources.rmat import lehmer

SEGMENT = 65_536
EDGE = ["src", "dst", "lam", "w", "seq"]
UPDATE = ["seq", "op", "src", "dst", "lam", "w"]


def inserts_of(edges: DataFrame) -> DataFrame:
    """Edges as an insert-only stream in the order of their ids."""
    return edges.select(F.col("eid").alias("seq"), F.lit(1).cast("tinyint").alias("op"), "src", "dst", "lam", "w")


def doubled(start: Column, used: Column, growth: float = 2.0) -> Column:
    """Least start * growth**r (rounded up) that holds ``used``."""
    steps = F.size(F.filter(F.sequence(F.lit(0), F.lit(60)), lambda r: F.ceil(start * F.pow(F.lit(growth), r)) < used))
    return F.ceil(start * F.pow(F.lit(growth), steps)).cast("bigint").alias("cap")


@dataclass(frozen=True)
class CapacityPolicy:
    """Slots a list starts with: ``size``, or k * m / n of the first batch; ``growth`` when full.

    ``chunk`` slots are reserved at a time in the memory model of ``cost.chunks``.
    """

    kind: str = "fixed"
    size: int = 16
    k: int = 2
    growth: float = 2.0
    chunk: int = 4096

    def start(self, updates: DataFrame) -> int:
        if self.kind == "fixed":
            return self.size
        row = updates.filter("op = 1").agg(F.count("*").alias("m"), F.countDistinct("src").alias("n")).first()
        return max(1, self.k * row["m"] // max(1, row["n"]))


def place(slots: DataFrame, keys: list[str], start: int = 16, growth: float = 2.0, segment: int = SEGMENT) -> DataFrame:
    """Slots with positions ``at`` -> (keys, seg, slots in order, used, cap)."""
    slot = F.struct("at", "dst", "lam", "w", "seq", "live")
    grouped = slots.withColumn("seg", F.expr(f"at div {segment}")).groupBy(*keys, "seg").agg(F.array_sort(F.collect_list(slot)).alias("slots"))
    used = F.size("slots")
    return grouped.select(*keys, "seg", "slots", used.alias("used"), doubled(F.lit(start), used, growth))


def _touched(table: DataFrame, batch: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(lists of vertices named by a batch, all others)."""
    names = batch.select("src").distinct()
    return table.join(names, "src", "left_semi"), table.join(names, "src", "left_anti")


def _as_inserts(slots: DataFrame, *more: str) -> DataFrame:
    return slots.select("seq", F.lit(1).cast("tinyint").alias("op"), "src", "dst", "lam", "w", *more)


@dataclass(frozen=True)
class Store:
    table: DataFrame | None = None
    order: str = "lam"

    keys = ("src",)

    def build(self, updates: DataFrame) -> "Store":
        """Store of a first batch of updates (seq, op, src, dst, lam, w)."""
        return replace(self, table=None)._next(updates.select(*UPDATE))

    def apply(self, updates: DataFrame) -> "Store":
        """Next version after a batch; what is held counts as older than the batch."""
        batch = updates.select(*UPDATE)
        return self._next(batch) if self.table is not None else self.build(batch)

    def _next(self, batch: DataFrame) -> "Store":
        raise NotImplementedError

    def flat(self) -> DataFrame:
        """(src, dst, lam, w, seq, live, at): every slot, dead ones too."""
        one = self.table.select("src", F.inline("slots"))
        return one.select(*EDGE, "live", "at")

    def compact(self) -> "Store":
        """Dead slots go; positions close up."""
        live = self.flat().filter("live").drop("at").withColumn("op", F.lit(1).cast("tinyint"))
        return self.build(live)

    def edges(self) -> DataFrame:
        return self.flat().filter("live").select(*EDGE)

    def degree(self) -> DataFrame:
        """(src, slots, deg): slots in use and live neighbours, from the lists without unfolding them."""
        alive = F.size(F.filter("slots", lambda s: s["live"])).cast("bigint")
        return self.table.groupBy("src").agg(F.sum(F.size("slots").cast("bigint")).alias("slots"), F.sum(alive).alias("deg"))

    def neighbors(self, vids: DataFrame) -> DataFrame:
        asked = vids.select(F.col("vid").alias("src")).distinct()
        return replace(self, table=self.table.join(asked, "src", "left_semi")).edges()

    def has_edge(self, pairs: DataFrame) -> DataFrame:
        """Pairs (src, dst) -> plus ``present``; only lists of the asked sources are unfolded."""
        known = self.neighbors(pairs.select(F.col("src").alias("vid"))).select("src", "dst").distinct().withColumn("present", F.lit(True))
        return pairs.join(known, ["src", "dst"], "left").withColumn("present", F.coalesce("present", F.lit(False)))

    def layout(self) -> DataFrame:
        return self.table

    def save(self, name: str) -> "Store":
        return replace(self, table=materialise(self.table, name))


@dataclass(frozen=True)
class ArrayStore(Store):
    """Growable array per vertex: appends at the end, marks deletes, grows when full."""

    policy: CapacityPolicy = field(default_factory=CapacityPolicy)
    cap0: int | None = None

    def _next(self, batch: DataFrame) -> "ArrayStore":
        start = self.cap0 if self.cap0 is not None else self.policy.start(batch)
        if self.table is None:
            placed = rank_within(mark_oldest_first(batch), ["src"], ["seq"], "at", self.order, like=batch)
            return replace(self, table=place(placed, ["src"], start, self.policy.growth), cap0=start)
        mine, rest = _touched(self.table, batch)
        slots = replace(self, table=mine).flat()
        marked = mark_oldest_first(_as_inserts(slots.filter("live"), "at").unionByName(batch.withColumn("at", F.lit(None).cast("bigint"))))
        ends = mine.groupBy("src").agg(F.sum("used").cast("bigint").alias("end"))
        new = rank_within(marked.filter("at is null").drop("at"), ["src"], ["seq"], "nth", self.order, like=batch).join(ends, "src", "left").withColumn(
            "at", F.coalesce("end", F.lit(0)) + F.col("nth"))
        cols = [*EDGE, "live", "at"]
        every = marked.filter("at is not null").select(*cols).unionByName(new.select(*cols)).unionByName(slots.filter("not live").select(*cols))
        changed = place(every, ["src"], start, self.policy.growth)
        return replace(self, table=rest.unionByName(changed), cap0=start)


@dataclass(frozen=True)
class PresizedStore(Store):
    """Sizes are known beforehand: one pass counts, the next puts every slot at its final address.

    The slab is one run of addresses over all vertices, cut into ``chunk`` rows; ``index`` holds a
    vertex's first address and size.  Nothing is ever resized: a batch with inserts is
    counted and placed anew, a batch of deletes only marks.
    """

    index: DataFrame | None = None
    chunk: int = SEGMENT

    def _next(self, batch: DataFrame) -> "PresizedStore":
        old = None if self.table is None else self.flat().drop("at")
        if old is None:
            marked = mark_oldest_first(batch).select(*EDGE, "live")
        else:
            marked = mark_oldest_first(_as_inserts(old.filter("live")).unionByName(batch)).select(*EDGE, "live").unionByName(old.filter("not live"))
        sizes = marked.groupBy("src").agg(F.count("*").alias("size"))
        index = running_start(sizes, "src", "size", "start")
        placed = rank_within(marked, ["src"], ["seq"], "nth", self.order, like=batch).join(index, "src").withColumn("at", F.col("start") + F.col("nth"))
        slot = F.struct("at", "src", "dst", "lam", "w", "seq", "live")
        slab = placed.groupBy(F.expr(f"at div {self.chunk}").alias("chunk_no")).agg(F.array_sort(F.collect_list(slot)).alias("slots"))
        return replace(self, table=slab, index=index)

    def flat(self) -> DataFrame:
        return self.table.select(F.inline("slots")).select(*EDGE, "live", "at")

    def degree(self) -> DataFrame:
        alive = self.table.select(F.inline("slots")).filter("live").groupBy("src").agg(F.count("*").alias("deg"))
        return self.index.join(alive, "src", "left").select("src", F.col("size").alias("slots"), F.coalesce("deg", F.lit(0)).alias("deg"))

    def neighbors(self, vids: DataFrame) -> DataFrame:
        """Only the chunks that the index names are unfolded."""
        asked = vids.select(F.col("vid").alias("src")).distinct()
        at = self.index.join(asked, "src", "left_semi").filter("size > 0")
        chunks = at.select(F.explode(F.expr(f"sequence(start div {self.chunk}, (start + size - 1) div {self.chunk})")).alias("chunk_no")).distinct()
        return replace(self, table=self.table.join(chunks, "chunk_no", "left_semi")).edges().join(asked, "src", "left_semi")

    def save(self, name: str) -> "PresizedStore":
        return replace(self, table=materialise(self.table, name), index=materialise(self.index, f"{name}-index"))


def _within(batch: DataFrame, keys: list[str]) -> DataFrame:
    """Inserts with ``live`` and positions ``at``, computed inside a partitioning by a subset of ``keys``."""
    marked = mark_oldest_first(batch, [*keys, "dst"])
    return marked.withColumn("at", (F.row_number().over(Window.partitionBy(*keys).orderBy("seq")) - 1).cast("bigint"))


@dataclass(frozen=True)
class _LocalStore(Store):
    """Array forms that deal updates out once, by ``deal``, and do the rest inside the partitions."""

    def deal(self, batch: DataFrame) -> DataFrame:
        raise NotImplementedError

    def _next(self, batch: DataFrame) -> "_LocalStore":
        keys = list(self.keys)
        if self.table is None:
            return replace(self, table=place(_within(self.deal(batch), keys), keys))
        mine, rest = _touched(self.table, batch)
        slots = mine.select("src", F.inline("slots")).select(*EDGE, "live", "at")
        held = _as_inserts(slots.filter("live"), "at").withColumn("dead", F.lit(False))
        gone = _as_inserts(slots.filter("not live"), "at").withColumn("dead", F.lit(True))
        new = batch.withColumn("at", F.lit(None).cast("bigint")).withColumn("dead", F.lit(False))
        dealt = self.deal(held.unionByName(gone).unionByName(new))
        marked = mark_oldest_first(dealt, [*keys, "dst", "dead"]).withColumn("live", F.col("live") & ~F.col("dead"))
        end = F.coalesce(F.max("at").over(Window.partitionBy(*keys)) + 1, F.lit(0))
        nth = F.row_number().over(Window.partitionBy(*keys, F.col("at").isNull()).orderBy("seq")) - 1
        placed = marked.withColumn("at", F.coalesce("at", end + nth).cast("bigint"))
        return replace(self, table=rest.unionByName(place(placed, keys)))


@dataclass(frozen=True)
class BatchedStore(_LocalStore):
    """Updates are semi-sorted by vertex and then applied per vertex at once: one exchange, on src."""

    parts: int | None = None

    def deal(self, batch: DataFrame) -> DataFrame:
        return batch.repartition(self.parts, "src") if self.parts else batch.repartition("src")


@dataclass(frozen=True)
class VertexShardedStore(_LocalStore):
    """Each of ``workers`` owns vertices; one exchange deals every update to its owner.

    ``read_all`` is the measured variant in which every worker reads every update and keeps its
    own: the same lists from ``workers`` times the reads.
    """

    workers: int = 8
    assign: str = "hash"
    read_all: bool = False

    keys = ("worker", "src")

    def owner(self) -> Column:
        if self.assign == "range":
            return F.pmod(F.expr("src div 64"), F.lit(self.workers)).cast("int")
        return F.pmod(lehmer(F.abs(F.col("src")), 0 if self.assign == "hash" else 12345), F.lit(self.workers)).cast("int")

    def deal(self, batch: DataFrame) -> DataFrame:
        if self.read_all:
            everyone = batch.withColumn("worker", F.explode(F.sequence(F.lit(0), F.lit(self.workers - 1))))
            return everyone.filter(F.col("worker") == self.owner()).repartition(self.workers, "worker")
        return batch.withColumn("worker", self.owner()).repartition(self.workers, "worker")


@dataclass(frozen=True)
class EdgeShardedStore(_LocalStore):
    """Lists of vertices above ``hub_threshold`` are dealt over ``shards`` by neighbour, and merged later.

    Which vertices are hubs is counted before the updates are dealt, from what is held and what comes.
    """

    hub_threshold: int = 32
    shards: int = 8

    keys = ("src", "shard")

    def deal(self, batch: DataFrame) -> DataFrame:
        hubs = batch.filter("op = 1").groupBy("src").agg(F.count("*").alias("n")).filter(F.col("n") > self.hub_threshold).select("src", F.lit(True).alias("hub"))
        salt = F.pmod(F.xxhash64("dst"), F.lit(self.shards)).cast("int")
        spread = batch.join(hubs, "src", "left").withColumn("shard", F.when(F.col("hub"), salt).otherwise(0)).drop("hub")
        return spread.repartition("src", "shard")

    def _next(self, batch: DataFrame) -> "EdgeShardedStore":
        if self.table is None:
            return super()._next(batch)
        # positions start anew in a list that is dealt out for the first time, so whole vertices are dealt again
        mine, rest = _touched(self.table, batch)
        slots = mine.select("src", F.inline("slots")).select(*EDGE, "live")
        dealt = self.deal(_as_inserts(slots, "live").unionByName(batch.withColumn("live", F.lit(True)))).withColumn("dead", ~F.col("live")).drop("live")
        marked = mark_oldest_first(dealt, ["src", "shard", "dst", "dead"]).withColumn("live", F.col("live") & ~F.col("dead"))
        placed = marked.withColumn("at", (F.row_number().over(Window.partitionBy("src", "shard").orderBy("seq")) - 1).cast("bigint"))
        return replace(self, table=rest.unionByName(place(placed, ["src", "shard"])))

    def merge(self) -> DataFrame:
        """(src, seg, slots, used, cap): pieces put together again in insertion order, by segments."""
        return place(rank_within(self.flat().drop("at"), ["src"], ["seq"], "at", self.order), ["src"])


def priority(dst: Column, lam: Column, seed: int = 7) -> Column:
    """Integer mix of a neighbour and a label."""
    return lehmer(dst * 4099 + lam, seed)


def with_priority(edges: DataFrame, seed: int = 7) -> DataFrame:
    return edges.withColumn("prio", priority(F.col("dst"), F.col("lam"), seed))


NODE = ["dst", "lam", "w", "seq", "prio"]


def _tree_batches(batches, batch_mode):
    """Rows sorted by (src, seg), held nodes (kind 0) in key order before updates (kind 1) in theirs -> one row with the next nodes each.

    Only the rows of one batch and of the part that runs on from the batch before are held.
    """
    work, wait = treap.settle if batch_mode else treap.replay, None

    def settled(rows: pa.RecordBatch, starts: list[int]) -> pa.RecordBatch:
        dst, prio, op = (rows.column(c).to_pylist() for c in ("dst", "prio", "op"))
        kind, src, seg = (rows.column(c).to_numpy(zero_copy_only=False) for c in ("kind", "src", "seg"))
        taken, depth, ends, heights, updates, visits = [], [], [0], [], [], []
        for lo, hi in zip(starts, starts[1:]):
            held = int((kind[lo:hi] == 0).sum())
            left, depths, seen = work(held, dst[lo:hi], prio[lo:hi], op[lo:hi])
            taken += [lo + i for i in left]
            depth += depths
            ends.append(len(taken))
            heights.append(max(depths, default=-1) + 1)
            updates.append(hi - lo - held)
            visits.append(seen)
        nodes = rows.select(NODE).take(pa.array(taken, pa.int64()))
        struct = pa.StructArray.from_arrays([*nodes.columns, pa.array(depth, pa.int32())], names=[*NODE, "depth"])
        firsts = starts[:-1]
        return pa.RecordBatch.from_arrays(
            [pa.array(src[firsts], pa.int64()), pa.array(seg[firsts], pa.int32()), pa.ListArray.from_arrays(pa.array(ends, pa.int32()), struct),
             pa.array(heights, pa.int32()), pa.array(updates, pa.int64()), pa.array(visits, pa.int64())], names=["src", "seg", "nodes", "height", "updates", "visits"])

    for b in batches:
        if not b.num_rows:
            continue
        rows = b if wait is None else pa.Table.from_batches([wait, b]).combine_chunks().to_batches()[0]
        src, seg = (rows.column(c).to_numpy(zero_copy_only=False) for c in ("src", "seg"))
        starts = [0, *(np.flatnonzero((src[1:] != src[:-1]) | (seg[1:] != seg[:-1])) + 1).tolist()]
        if len(starts) > 1:
            yield settled(rows, starts)
        wait = rows.slice(starts[-1])
    if wait is not None:
        yield settled(wait, [0, wait.num_rows])


@dataclass(frozen=True)
class TreeStore(Store):
    """Treap per vertex: a delete really removes the node.

    ``table`` holds (src, seg, nodes, height, updates, visits), the nodes in key order with priority and
    depth; ``updates`` and ``visits`` are those of the last batch.  With ``batch`` a batch is
    settled at once instead of update by update.  A vertex that exceeds ``segment`` nodes is dealt over
    2**k trees by neighbour, so that every pair stays in one of them.
    """

    seed: int = 7
    batch: bool = False
    segment: int = SEGMENT

    def _parts(self, rows: DataFrame) -> DataFrame:
        """(src, parts): trees of a vertex, a power of two."""
        n = rows.filter("op = 1").groupBy("src").agg(F.count("*").alias("n"))
        return n.filter(F.col("n") > self.segment).select("src", F.pow(F.lit(2), F.ceil(F.log2(F.col("n") / self.segment))).cast("int").alias("parts"))

    def _next(self, batch: DataFrame) -> "TreeStore":
        return replace(self, table=self.replayed(None if self.table is None else self.table, batch))

    def replayed(self, table: DataFrame | None, batch: DataFrame, promoted: DataFrame | None = None) -> DataFrame:
        """Next table from held trees, nodes of ``promoted`` vertices (seq, op, src, dst, lam, w) and a batch."""
        ship_code(batch.sparkSession)
        numbers = batch.withColumn("kind", F.lit(1))
        rest = None
        if table is not None:
            mine, rest = _touched(table, batch)
            numbers = numbers.unionByName(_as_inserts(mine.select("src", F.inline("nodes"))).withColumn("kind", F.lit(0)))
        if promoted is not None:
            numbers = numbers.unionByName(promoted.select(*UPDATE).withColumn("kind", F.lit(0)))
        seg = F.pmod(F.xxhash64("dst"), F.coalesce("parts", F.lit(1))).cast("int")
        rows = with_priority(numbers.join(self._parts(numbers), "src", "left").withColumn("seg", seg).drop("parts"), self.seed)
        seq = dict(batch.dtypes)["seq"]
        schema = f"src bigint, seg int, nodes array<struct<dst:bigint,lam:bigint,w:bigint,seq:{seq},prio:bigint,depth:int>>, height int, updates bigint, visits bigint"
        # held nodes go by their keys, updates by their order
        dealt = rows.repartition("src", "seg").sortWithinPartitions("src", "seg", "kind", F.when(F.col("kind") == 0, F.col("dst")), "seq")
        settle_at_once = self.batch
        new = dealt.mapInArrow(lambda it: _tree_batches(it, settle_at_once), schema)
        return new if rest is None else rest.withColumns({"updates": F.lit(0).cast("bigint"), "visits": F.lit(0).cast("bigint")}).unionByName(new)

    def flat(self) -> DataFrame:
        return self.table.select("src", F.inline("nodes")).select(*EDGE, F.lit(True).alias("live"), F.lit(None).cast("bigint").alias("at"))

    def nodes(self) -> DataFrame:
        """(src, dst, lam, w, seq, prio, depth)."""
        return self.table.select("src", F.inline("nodes"))

    def degree(self) -> DataFrame:
        n = F.sum(F.size("nodes").cast("bigint"))
        return self.table.groupBy("src").agg(n.alias("slots"), n.alias("deg")).filter("deg > 0")

    def heights(self) -> DataFrame:
        return self.table.groupBy("src").agg(F.max("height").alias("height"), F.sum(F.size("nodes")).alias("deg"))

    def union(self, other: "TreeStore") -> DataFrame:
        return self._keys().unionByName(other._keys()).distinct()

    def intersect(self, other: "TreeStore") -> DataFrame:
        return self._keys().distinct().join(other._keys(), ["src", "dst"], "left_semi")

    def difference(self, other: "TreeStore") -> DataFrame:
        return self._keys().distinct().join(other._keys(), ["src", "dst"], "left_anti")

    def _keys(self) -> DataFrame:
        return self.edges().select("src", "dst")


@dataclass(frozen=True)
class HybridStore(Store):
    """Arrays up to ``degree_thresh`` neighbours, ordered trees above it.

    ``low`` holds array lists, ``high`` trees.  A batch decides every named vertex's form by its
    degree after the batch: a tree above the threshold, an array at ``hysteresis`` times it
    or below, otherwise what it was.  A list that changes form carries over its live slots.
    """

    degree_thresh: int = 32
    hysteresis: float = 0.5
    low: DataFrame | None = None
    high: DataFrame | None = None
    moved: DataFrame | None = None
    seed: int = 7

    def build(self, updates: DataFrame) -> "HybridStore":
        return replace(self, low=None, high=None)._next(updates.select(*UPDATE))

    def apply(self, updates: DataFrame) -> "HybridStore":
        return self._next(updates.select(*UPDATE))

    def _forms(self, marked: DataFrame, batch: DataFrame) -> DataFrame:
        """(src, was, form) of the vertices a batch names."""
        deg = marked.groupBy("src").agg(F.count_if("live").alias("deg"))
        named = batch.select("src").distinct().join(deg, "src", "left").withColumn("deg", F.coalesce("deg", F.lit(0)))
        if self.high is None:
            known = named.withColumn("was", F.lit("array"))
        else:
            trees = self.high.select("src").distinct().withColumn("was", F.lit("tree"))
            known = named.join(trees, "src", "left").withColumn("was", F.coalesce("was", F.lit("array")))
        form = F.when(F.col("deg") > self.degree_thresh, "tree").when(F.col("deg") <= self.degree_thresh * self.hysteresis, "array").otherwise(F.col("was"))
        return known.select("src", "was", form.alias("form"))

    def _next(self, batch: DataFrame) -> "HybridStore":
        array, tree = ArrayStore(order=self.order), TreeStore(seed=self.seed)
        low, low_rest, high, high_rest, held = None, None, None, None, None
        if self.low is not None:
            low, low_rest = _touched(self.low, batch)
            high, high_rest = _touched(self.high, batch)
            held = _as_inserts(replace(array, table=low).edges()).unionByName(_as_inserts(replace(tree, table=high).edges()))
        marked = mark_oldest_first(batch if held is None else held.unionByName(batch))
        forms = materialise(self._forms(marked, batch), "hybrid-forms")
        as_array, as_tree = (forms.filter(F.col("form") == f) for f in ("array", "tree"))
        # low part: arrays stay arrays with their dead slots, demoted trees bring what is alive
        stay = as_array.filter("was = 'array'").select("src")
        sink = as_array.filter("was = 'tree'").select("src")
        own = batch.join(stay, "src", "left_semi")
        if low is None:
            next_low, next_high = array.build(own).table, tree.replayed(None, batch.join(as_tree.select("src"), "src", "left_semi"))
        else:
            kept = replace(array, table=low.join(stay, "src", "left_semi"), cap0=array.policy.size)
            next_low = low_rest.unionByName(kept._next(own).table)
            fallen = marked.join(sink, "src", "left_semi").filter("live").drop("live")
            next_low = next_low.unionByName(array.build(fallen.select(*UPDATE)).table)
            rise = as_tree.filter("was = 'array'").select("src")
            promoted = _as_inserts(replace(array, table=low.join(rise, "src", "left_semi")).edges())
            trees = high.join(as_tree.select("src"), "src", "left_semi")
            idle = high_rest.withColumns({"updates": F.lit(0).cast("bigint"), "visits": F.lit(0).cast("bigint")})
            next_high = idle.unionByName(tree.replayed(trees, batch.join(as_tree.select("src"), "src", "left_semi"), promoted))
        moved = forms.filter("was <> form").select(F.col("src").alias("vid"), F.col("was").alias("from_form"), F.col("form").alias("to_form"))
        return replace(self, low=next_low, high=next_high, moved=moved)

    def flat(self) -> DataFrame:
        return ArrayStore(table=self.low).flat().unionByName(TreeStore(table=self.high).flat())

    def degree(self) -> DataFrame:
        return ArrayStore(table=self.low).degree().unionByName(TreeStore(table=self.high).degree())

    def neighbors(self, vids: DataFrame) -> DataFrame:
        return ArrayStore(table=self.low).neighbors(vids).unionByName(TreeStore(table=self.high).neighbors(vids))

    def compact(self) -> "HybridStore":
        return replace(self, low=ArrayStore(table=self.low, order=self.order).compact().table)

    def layout(self) -> tuple[DataFrame, DataFrame]:
        return self.low, self.high

    def save(self, name: str) -> "HybridStore":
        return replace(self, low=materialise(self.low, f"{name}-low"), high=materialise(self.high, f"{name}-high"))

    def routes(self) -> DataFrame:
        """(vid, deg, form)."""
        low = ArrayStore(table=self.low).degree().select(F.col("src").alias("vid"), "deg", F.lit("array").alias("form"))
        return low.unionByName(TreeStore(table=self.high).degree().select(F.col("src").alias("vid"), "deg", F.lit("tree").alias("form")))

    def migrations(self, updates: DataFrame, size: int) -> DataFrame:
        """(vid, batch, from_form, to_form): changes of form after each batch of ``size`` updates."""
        return migrations(updates, size, self.degree_thresh, self.hysteresis)


def migrations(updates: DataFrame, size: int, degree_thresh: int = 32, hysteresis: float = 0.5) -> DataFrame:
    """Forms decided at batch ends from integer-numbered updates.

    A vertex's degree changes by the difference of its pairs' live counts; between the two
    limits the last decided form is carried on, so no state has to be replayed.
    """
    counted = micro_batches(live_counts(updates), size)
    before = F.lag("alive", 1, 0).over(Window.partitionBy("src", "dst").orderBy("seq"))
    moved = counted.withColumn("delta", F.col("alive") - before).groupBy("src", "batch").agg(F.sum("delta").alias("delta"))
    so_far = Window.partitionBy("src").orderBy("batch").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    deg = F.sum("delta").over(so_far)
    decided = F.when(F.col("deg") > degree_thresh, "tree").when(F.col("deg") <= degree_thresh * hysteresis, "array")
    formed = moved.withColumn("deg", deg).withColumn("decided", decided).withColumn(
        "form", F.coalesce(F.last("decided", ignorenulls=True).over(so_far), F.lit("array")))
    old = F.lag("form", 1, "array").over(Window.partitionBy("src").orderBy("batch"))
    return formed.withColumn("was", old).filter("was <> form").select(
        F.col("src").alias("vid"), "batch", F.col("was").alias("from_form"), F.col("form").alias("to_form"))


def suggest_threshold(histogram: dict[int, int], insert_share: float, candidates=(8, 16, 32, 64, 128)) -> int:
    """Threshold with the least expected cost over a degree histogram and an insert share.

    An array insert costs 1 and a delete half the degree; a tree costs log2(degree) + 1 for either.
    """
    import math

    def cost(t):
        total = 0.0
        for deg, n in histogram.items():
            tree = math.log2(max(2, deg)) + 1
            each = insert_share * 1 + (1 - insert_share) * deg / 2 if deg <= t else 1.4 * tree
            total += n * deg * each
        return total

    return min(candidates, key=lambda t: (cost(t), t))


def csr(edges: DataFrame, segment: int = SEGMENT) -> DataFrame:
    """Static form: (vid, seg, start, deg, neighbours sorted) in rows of at most ``segment`` neighbours.

    ``start`` counts the neighbours of all smaller ids and of the vertex's earlier rows.
    """
    placed = rank_within(edges.select("src", "dst"), ["src"], [], "nth", "dst").withColumn("seg", F.expr(f"nth div {segment}"))
    lists = placed.groupBy(F.col("src").alias("vid"), "seg").agg(F.array_sort(F.collect_list("dst")).alias("neighbours"), F.count("*").alias("deg"))
    return running_start(lists, "vid", "deg", "start", ["seg"])


STORES = {"array": ArrayStore, "presized": PresizedStore, "batched": BatchedStore, "vertex_sharded": VertexShardedStore,
          "edge_sharded": EdgeShardedStore, "tree": TreeStore, "hybrid": HybridStore}
