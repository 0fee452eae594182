"""SQL surface: temporary SQL functions, table functions and views over the engine."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dyngraph.sources.rmat import PRIME, STEP


def register(spark: SparkSession) -> None:
    """mix31(x), vid(key, kind), label_of(day), scaled(lam): plain SQL expressions, inlined by the optimizer."""
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION mix31(x BIGINT) RETURNS BIGINT RETURN ((x * 2654435 + 7) % {PRIME}) * {STEP} % {PRIME}")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION vid(k BIGINT, kind INT) RETURNS BIGINT RETURN k * 4 + kind")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION label_of(d DATE) RETURNS BIGINT RETURN datediff(d, DATE'1995-01-01')")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION scaled(lam BIGINT) RETURNS BIGINT RETURN 1 + lam * 100 div 2501")


@F.udtf(returnType="target string, ordinal int")
class EdgesFromHtml:
    """Link targets of a page; for pages whose markup the built-in expression can't express."""

    def eval(self, html: str):
        import re

        for i, target in enumerate(re.findall(r'href="([^"]*)"', html or "")):
            yield target, i


@F.udtf(returnType="step int, vid bigint")
class WalkToRoot:
    """The way from a vertex to its root over a map of parent pointers; for single queries on small forests."""

    def eval(self, vid: int, parents: dict):
        step, seen = 0, set()
        while vid is not None and vid not in seen:
            seen.add(vid)
            yield step, vid
            vid, step = parents.get(vid), step + 1


def register_table_functions(spark: SparkSession) -> None:
    spark.udtf.register("edges_from_html", EdgesFromHtml)
    spark.udtf.register("walk_to_root", WalkToRoot)


def varint_bytes(column: str):
    """Bytes of a non-negative integer in 7-bit groups, as a built-in expression."""
    c = F.col(column)
    return F.size(F.filter(F.sequence(F.lit(1), F.lit(8)), lambda b: F.pow(F.lit(128), b).cast("bigint") <= c)) + 1


def betweenness_view(spark: SparkSession, name: str, arcs: DataFrame, vertices: DataFrame, **how) -> None:
    """Makes scores available to SQL as a temporary view."""
    from dyngraph.operators.centrality import temporal_betweenness

    temporal_betweenness(arcs, vertices, **how).createOrReplaceTempView(name)
