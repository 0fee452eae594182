"""Induced subgraphs by label interval, vertex set, moment or predicate (K10)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dyngraph.operators.updates import replay


def inside(lo, hi, closed: str = "neither", label: str = "lam") -> Column:
    """lo < label < hi, with the ends that ``closed`` names ('neither', 'left', 'right', 'both')."""
    c = F.col(label)
    low = c >= lo if closed in ("left", "both") else c > lo
    high = c <= hi if closed in ("right", "both") else c < hi
    return low & high


def scaled_label(span: int = 2501, levels: int = 100) -> Column:
    """Label 1..levels of a day label."""
    return F.expr(f"1 + lam * {levels} div {span}")


def induced_subgraph(edges: DataFrame, lo, hi, closed: str = "neither", strategy: str = "build", label: str = "lam") -> DataFrame:
    """Edges whose label lies in the interval.

    ``build`` makes a new edge table by a pushed-down filter; ``delete`` removes the complement
    from the old one by edge id; ``auto`` counts once and takes the side with fewer edges.
    """
    keep = inside(lo, hi, closed, label)
    if strategy == "auto":
        row = edges.agg(F.count_if(keep).alias("kept"), F.count("*").alias("m")).first()
        strategy = "build" if 2 * row["kept"] <= row["m"] else "delete"
    if strategy == "build":
        return edges.filter(keep)
    gone = edges.filter(~keep | F.col(label).isNull()).select("eid")
    return edges.join(gone, "eid", "left_anti").select(*edges.columns)


def interval_cost(edges: DataFrame, lo, hi, closed: str = "neither", label: str = "lam") -> DataFrame:
    """(kept, dropped, branch, visits): every edge is seen once, and the smaller side once more."""
    c = edges.agg(F.count_if(inside(lo, hi, closed, label)).alias("kept"), F.count("*").alias("m"))
    dropped = F.col("m") - F.col("kept")
    return c.select("kept", dropped.alias("dropped"), F.when(2 * F.col("kept") <= F.col("m"), "build").otherwise("delete").alias("branch"),
                    (F.col("m") + F.least(F.col("kept"), dropped)).alias("visits"))


def induced_by_vertices(edges: DataFrame, vids: DataFrame) -> DataFrame:
    """Edges with both ends among ``vids`` (vid)."""
    v = vids.select("vid").distinct()
    return edges.join(v.withColumnRenamed("vid", "src"), "src", "left_semi").join(v.withColumnRenamed("vid", "dst"), "dst", "left_semi")


def snapshot(updates: DataFrame, until, semantics: str = "set") -> DataFrame:
    """State of an update stream after all updates with seq <= until."""
    return replay(updates.filter(F.col("seq") <= until), semantics)


def alive_at(lives: DataFrame, moment) -> DataFrame:
    """Vertices (vid, born, gone) that exist at a moment: born <= moment < gone, or no end."""
    return lives.filter((F.col("born") <= moment) & (F.col("gone").isNull() | (F.col("gone") > moment)))


def where_edges(edges: DataFrame, condition: Column | str) -> DataFrame:
    return edges.filter(condition)
