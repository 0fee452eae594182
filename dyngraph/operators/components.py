"""Connected components by hooking to the least neighbour and contracting (K7).

Every round hooks each vertex to its least neighbour, flattens the resulting pointer
forest by doubling, and rewrites the edges between the roots.  At least half of the
vertices that still have an edge lose their root role per round, so rounds are
logarithmic whatever the diameter; only edge and pointer tables move, never to the driver.
A remainder of at most ``SMALL`` contracted edges, by count, is finished in one task.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dyngraph.plans.durable import counted, forget, materialise, ship_code, tidy

SMALL = 100_000


def flatten(pointers: DataFrame, name: str) -> DataFrame:
    """(vid, parent) -> (vid, parent) with every parent a root, by pointer doubling; roots point to themselves or are no vid."""
    while True:
        up = pointers.select(F.col("vid").alias("parent"), F.col("parent").alias("grand"))
        step = pointers.join(up, "parent", "left").select("vid", F.coalesce("grand", "parent").alias("parent"), (F.col("grand") != F.col("parent")).alias("moved"))
        new = materialise(step, name)
        done = new.filter("moved").isEmpty()
        forget(pointers)
        pointers = new.select("vid", "parent")
        pointers.durable_path = new.durable_path
        if done:
            return pointers


def _least_of_groups(batches):
    """All edges of a bounded table -> (vid, parent): the least vertex of its group, by union-find."""
    edges = [np.stack([b.column(0).to_numpy(), b.column(1).to_numpy()], axis=1) for b in batches if b.num_rows]
    if not edges:
        return
    ids, flat = np.unique(np.concatenate(edges), return_inverse=True)
    root = list(range(len(ids)))
    for a, b in flat.reshape(-1, 2).tolist():
        while root[a] != a:
            root[a] = a = root[root[a]]
        while root[b] != b:
            root[b] = b = root[root[b]]
        if a != b:
            root[max(a, b)] = min(a, b)
    for i in range(len(root)):  # pointers lead downwards, so one pass in ascending order settles all
        root[i] = root[root[i]]
    yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(ids[root])], names=["vid", "parent"])


@tidy
def components(edges: DataFrame, name: str = "components") -> DataFrame:
    """(src, dst) of any integer type -> (vid, component), component = least reachable vid.

    Only vertices with an edge to another vertex appear.  Null ends, self loops, repeats
    and both orientations are accepted; an empty table gives an empty result.
    """
    ship_code(edges.sparkSession)
    live, left = counted(
        edges.filter("src is not null and dst is not null and src <> dst")
        .select(F.greatest("src", "dst").alias("src"), F.least("src", "dst").alias("dst")).distinct(), f"{name}-edges")
    labels = None
    while left:
        finish = labels is not None and left <= SMALL
        if finish:
            root = materialise(live.select(F.col("src").cast("bigint"), F.col("dst").cast("bigint")).coalesce(1).mapInArrow(_least_of_groups, "vid bigint, parent bigint"), f"{name}-rest")
        else:
            both = live.unionByName(live.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
            hook = materialise(
                both.groupBy(F.col("src").alias("vid")).agg(F.min("dst").alias("least"))
                .select("vid", F.least("vid", "least").alias("parent")), f"{name}-hook")
            root = flatten(hook, f"{name}-hook")
        if labels is None:
            new = root.select("vid", F.col("parent").alias("component"))
        else:
            new = labels.join(root.select(F.col("vid").alias("component"), "parent"), "component", "left").select(
                "vid", F.coalesce("parent", "component").alias("component"))
        new = materialise(new, f"{name}-labels")
        forget(labels)
        labels = new
        if finish:
            break
        rest = (live.join(root.select(F.col("vid").alias("src"), F.col("parent").alias("a")), "src")
                .join(root.select(F.col("vid").alias("dst"), F.col("parent").alias("b")), "dst")
                .filter("a <> b").select(F.greatest("a", "b").alias("src"), F.least("a", "b").alias("dst")).distinct())
        rest, left = counted(rest, f"{name}-edges")
        forget(live)
        forget(root)
        live = rest
    if labels is None:
        return live.select(F.col("src").alias("vid"), F.col("dst").alias("component"))
    return labels
