"""Data model: edge table with time labels, vertices, arcs.

An edge is (src, dst, lam, w, eid): two vertex ids, a non-negative time label of any
orderable type, a positive integer weight, and an orderable edge id that is also the
insertion order.  Several rows of one pair are several contacts (a bag).  A typed vertex id
is ``key * 4 + kind`` (0 customer, user or page, 1 supplier, 2 part, item or link, 3 other).
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

EDGE_COLUMNS = ("src", "dst", "lam", "w", "eid")


def vid(key: str | Column, kind: int) -> Column:
    return (F.col(key) if isinstance(key, str) else key).cast("bigint") * 4 + kind


@dataclass(frozen=True)
class TemporalGraph:
    """Edges (src, dst, lam, w, eid) and, where given, vertices (vid, kind, born, gone)."""

    edges: DataFrame
    vertices: DataFrame | None = None
    directed: bool = False

    def arcs(self) -> DataFrame:
        """Both directions of every edge, with one edge id; the edge itself if directed."""
        cols = [c for c in EDGE_COLUMNS if c in self.edges.columns]
        there = self.edges.select(*cols)
        if self.directed:
            return there
        turned = {"src": "dst", "dst": "src"}
        return there.unionByName(self.edges.filter("src <> dst").select(*[F.col(turned.get(c, c)).alias(c) for c in cols]))

    def vertex_ids(self) -> DataFrame:
        if self.vertices is not None:
            return self.vertices.select("vid").distinct()
        return self.edges.select(F.explode(F.array("src", "dst")).alias("vid")).distinct()


def validate(g: TemporalGraph) -> TemporalGraph:
    """Checks names and types at once; values are checked by ``violations``."""
    kinds = dict(g.edges.dtypes)
    for name in ("src", "dst"):
        if kinds.get(name) not in ("bigint", "int"):
            raise ValueError(f"{name} must be an integer column")
    if "w" in kinds and kinds["w"] not in ("bigint", "int"):
        raise ValueError("weights are integers")
    return g


def violations(g: TemporalGraph) -> DataFrame:
    """Edges with a null end, a negative label or a weight below 1."""
    wrong = F.col("src").isNull() | F.col("dst").isNull()
    kinds = dict(g.edges.dtypes)
    if kinds.get("lam") in ("bigint", "int"):
        wrong = wrong | F.col("lam").isNull() | (F.col("lam") < 0)
    if "w" in kinds:
        wrong = wrong | F.col("w").isNull() | (F.col("w") < 1)
    return g.edges.filter(wrong)


def lifetimes(edges: DataFrame) -> DataFrame:
    """(vid, born, gone): first and last label met at a vertex; pre-aggregated per task."""
    ends = edges.select(F.explode(F.array("src", "dst")).alias("vid"), "lam")
    return ends.groupBy("vid").agg(F.min("lam").alias("born"), F.max("lam").alias("gone"))
