"""Minimum spanning forest in rounds of least outgoing edges (K23)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dyngraph.operators.components import components
from dyngraph.operators.traverse import union_all
from dyngraph.plans.durable import counted, materialise, tidy


@tidy
def minimum_spanning_forest(edges: DataFrame, name: str = "msf") -> DataFrame:
    """(src, dst, w) -> chosen edges (src < dst).

    Every tree takes its least outgoing edge, ties broken by the ends, so no cycle can close;
    the trees are then contracted.  Rounds are logarithmic in the number of vertices.
    """
    pairs = edges.filter("src <> dst").select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"), "w")
    live, left = counted(pairs.groupBy("src", "dst").agg(F.min("w").alias("w")).select("src", "dst", "w", F.col("src").alias("a"), F.col("dst").alias("b")), name)
    chosen = []
    while left:
        ends = live.select(F.explode(F.array("a", "b")).alias("tree"), F.struct("w", "src", "dst", "a", "b").alias("e"))
        best = materialise(ends.groupBy("tree").agg(F.min("e").alias("e")).select("e.*").distinct(), name)
        chosen.append(best.select("src", "dst", "w"))
        label = materialise(components(best.select(F.col("a").alias("src"), F.col("b").alias("dst")), name), name)
        x, y = label.select(F.col("vid").alias("a"), F.col("component").alias("x")), label.select(F.col("vid").alias("b"), F.col("component").alias("y"))
        moved = live.join(x, "a", "left").join(y, "b", "left").select(
            "src", "dst", "w", F.coalesce("x", "a").alias("a"), F.coalesce("y", "b").alias("b"))
        live, left = counted(moved.filter("a <> b"), name)
    return union_all(chosen) if chosen else live.select("src", "dst", "w")
