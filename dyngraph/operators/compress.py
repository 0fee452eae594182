"""Compressed adjacency: gaps, runs of consecutive neighbours, shared lists, reordering."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def _pairs(edges: DataFrame) -> DataFrame:
    return edges.select("src", "dst").distinct()


def gap_encode(edges: DataFrame) -> DataFrame:
    """(src, n, bits): variable-byte size of sorted neighbours as differences (7 bits a byte)."""
    gap = F.col("dst") - F.coalesce(F.lag("dst").over(Window.partitionBy("src").orderBy("dst")), F.lit(0))
    size = F.size(F.filter(F.sequence(F.lit(1), F.lit(9)), lambda b: F.pow(F.lit(128), b).cast("bigint") <= F.col("gap"))) + 1
    return _pairs(edges).withColumn("gap", gap).groupBy("src").agg(F.count("*").alias("n"), F.sum(size * 8).cast("bigint").alias("bits"))


def interval_runs(edges: DataFrame, step: int = 1) -> DataFrame:
    """(src, first, length): maximal runs of neighbours that are ``step`` apart."""
    order = Window.partitionBy("src").orderBy("dst")
    island = _pairs(edges).withColumn("g", F.expr(f"dst div {step}") - F.row_number().over(order)).withColumn("r", F.pmod("dst", F.lit(step)))
    return island.groupBy("src", "g", "r").agg(F.min("dst").alias("first"), F.count("*").alias("length")).drop("g", "r")


def reference_lists(edges: DataFrame) -> DataFrame:
    """(src, reference, n): vertices whose whole neighbour list equals that of the least such vertex."""
    lists = _pairs(edges).groupBy("src").agg(F.count("*").alias("n"), F.bit_xor(F.xxhash64("dst")).alias("x"), F.sum(F.xxhash64("dst", F.lit(1)).cast("decimal(38,0)")).alias("y"))
    least = lists.groupBy("n", "x", "y").agg(F.min("src").alias("reference"))
    return lists.join(least, ["n", "x", "y"]).filter("src <> reference").select("src", "reference", "n")


def reorder(edges: DataFrame, by: str = "degree", levels: DataFrame | None = None) -> DataFrame:
    """Edges with ids renamed to ranks: by descending degree, or by BFS level where levels are given."""
    from dyngraph.plans.ordering import running_start
    ends = edges.select(F.explode(F.array("src", "dst")).alias("vid"))
    weight = ends.groupBy("vid").agg((-F.count("*")).alias("rank_by")) if by == "degree" else levels.select("vid", F.col("level").alias("rank_by"))
    ranked = running_start(weight.withColumn("one", F.lit(1)), "rank_by", "one", "rank", ["vid"]).select("vid", "rank")
    a = ranked.select(F.col("vid").alias("src"), F.col("rank").alias("a"))
    b = ranked.select(F.col("vid").alias("dst"), F.col("rank").alias("b"))
    return edges.join(a, "src").join(b, "dst").select(F.col("a").alias("src"), F.col("b").alias("dst"))
