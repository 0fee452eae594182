"""Global order without a single-task window: range buckets, then one row per bucket.

``bucketed`` cuts the key range at quantiles; a bucket number is an expression of the key, so
it is the same on every read.  Only one row per bucket ever meets in one place.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def cuts(df: DataFrame, key: str, buckets: int) -> list:
    """At most ``buckets - 1`` cut points of a numeric key (approximate quantiles)."""
    if buckets < 2:
        return []
    at = [i / buckets for i in range(1, buckets)]
    found = df.filter(F.col(key).isNotNull()).agg(F.percentile_approx(key, at, max(1000, 20 * buckets)).alias("q")).first()["q"]
    return sorted(set(found or []))


def bucket_of(key: str, points: list) -> Column:
    """Bucket 0..len(points) of a key, by a search tree of comparisons; nulls go first."""
    def search(lo: int, hi: int) -> Column:
        if lo == hi:
            return F.lit(lo)
        mid = (lo + hi) // 2
        return F.when(F.col(key) >= F.lit(points[mid]), search(mid + 1, hi)).otherwise(search(lo, mid))

    return search(0, len(points)).cast("int")


def buckets_for(df: DataFrame) -> int:
    return max(2, int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")))


def running_start(df: DataFrame, key: str, amount: str, out: str, tie: list[str] = ()) -> DataFrame:
    """Adds ``out``: sum of ``amount`` over all rows before this one in ascending ``key``."""
    points = cuts(df, key, buckets_for(df))
    placed = df.withColumn("__b", bucket_of(key, points))
    totals = placed.groupBy("__b").agg(F.sum(amount).alias("__t"))
    before = totals.select("__b", (F.sum("__t").over(Window.orderBy("__b")) - F.col("__t")).alias("__base"))
    own = Window.partitionBy("__b").orderBy(key, *tie).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return (placed.withColumn(out, F.sum(amount).over(own) - F.col(amount)).join(F.broadcast(before), "__b")
            .withColumn(out, (F.col(out) + F.col("__base")).cast("bigint")).drop("__b", "__base"))


def successor(ids: DataFrame, key: str) -> DataFrame:
    """Distinct keys -> (key, next): the following key; the first after the last."""
    points = cuts(ids, key, buckets_for(ids))
    placed = ids.select(key).filter(F.col(key).isNotNull()).distinct().withColumn("__b", bucket_of(key, points))
    heads = placed.groupBy("__b").agg(F.min(key).alias("__head"))
    ordered = Window.orderBy("__b")
    after = heads.select(
        "__b", F.coalesce(F.lead("__head").over(ordered),
                          F.first("__head").over(ordered.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))).alias("__after"))
    own = Window.partitionBy("__b").orderBy(key)
    return (placed.withColumn("__lead", F.lead(key).over(own)).join(F.broadcast(after), "__b")
            .select(key, F.coalesce("__lead", "__after").alias("next")))


def rank_within(df: DataFrame, keys: list[str], order: list[str], out: str, number: str, like: DataFrame | None = None) -> DataFrame:
    """Adds ``out``: 0-based position of a row among the rows of its keys, by ``order``.

    ``number`` is a numeric column that leads the order.  Rows are ranked inside buckets of it and
    the buckets' counts are summed up per key, so a key with a third of all rows is ranked by as
    many tasks as there are buckets.  ``like`` is a cheaper table to take the cut points from.
    """
    points = cuts(df if like is None else like, number, buckets_for(df))
    placed = df.withColumn("__b", bucket_of(number, points))
    counts = placed.groupBy(*keys, "__b").agg(F.count("*").alias("__n"))
    before = Window.partitionBy(*keys).orderBy("__b").rowsBetween(Window.unboundedPreceding, -1)
    base = counts.select(*[F.col(k).alias(f"__k{i}") for i, k in enumerate(keys)], F.col("__b").alias("__bb"),
                         F.coalesce(F.sum("__n").over(before), F.lit(0)).alias("__base"))
    own = Window.partitionBy(*keys, "__b").orderBy(number, *order)
    same = F.col("__b") == F.col("__bb")
    for i, k in enumerate(keys):
        same = same & F.col(k).eqNullSafe(F.col(f"__k{i}"))
    return (placed.withColumn("__r", F.row_number().over(own)).join(base, same)
            .withColumn(out, (F.col("__base") + F.col("__r") - 1).cast("bigint"))
            .drop("__b", "__r", "__base", "__bb", *[f"__k{i}" for i in range(len(keys))]))


def overlaps(spans: DataFrame, key: str, born: str = "born", gone: str = "gone") -> DataFrame:
    """Distinct keys with closed integer spans -> (a, b), a < b: every pair of keys whose spans overlap, once.

    Of an overlapping pair the later start lies in the earlier span.  A span is cut into aligned blocks
    of 1, 2, 4, ... labels, at most two a size, and a start names its block of each size: a start meets
    a span in exactly one block and in no other way, so the join makes only such pairs, however long
    spans are.  Neither side is broadcast.
    """
    held = spans.select(F.col(key).alias("__k"), F.col(born).cast("bigint").alias("__lo"), F.col(gone).cast("bigint").alias("__hi")).filter("__lo <= __hi")
    most = held.agg(F.max(F.expr("__hi - __lo + 1")).alias("__most"))
    sizes = held.crossJoin(F.broadcast(most)).withColumn("__size", F.explode(F.expr("sequence(0, cast(floor(log2(__most)) as int) + 1)")))
    # the span from first to end, end left out, in units of a block
    cut = sizes.withColumn("__first", -F.expr("shiftright(-__lo, __size)")).withColumn("__end", F.expr("shiftright(__hi + 1, __size)"))
    blocks = cut.filter("__first < __end").select("__k", "__lo", "__size", F.explode(F.expr(
        "filter(array(if(__first & 1 = 1, __first, null), if(__end & 1 = 1, __end - 1, null)), x -> x is not null)")).alias("__block"))
    starts = sizes.select(F.col("__k").alias("__k2"), F.col("__lo").alias("__lo2"), "__size", F.expr("shiftright(__lo, __size)").alias("__block"))
    later = F.expr("__lo2 > __lo or __lo2 = __lo and __k2 > __k")
    return blocks.hint("merge").join(starts, ["__size", "__block"]).filter(later).select(F.least("__k", "__k2").alias("a"), F.greatest("__k", "__k2").alias("b"))
