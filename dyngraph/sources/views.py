"""Graph views of the relational tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from dyngraph.model import vid

EPOCH, CLOCK = "1995-01-01", "2024-01-01 00:00:00"
MONTH, WEEK = (425, 455), (425, 431)  # labels of March 1996 and of its first week


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _day(column: str):
    return F.date_diff(F.col(column), F.lit(EPOCH).cast("date")).cast("bigint")


def _seconds(column: str):
    return F.timestamp_diff("SECOND", F.lit(CLOCK).cast("timestamp_ntz"), F.col(column)).cast("bigint")


def trade(spark: SparkSession, sf_dir: str, lo: int | None = None, hi: int | None = None) -> DataFrame:
    """One edge per lineitem between its customer and supplier; optional closed label range.

    A range is a filter on the ship date, so it reaches the Parquet scan.
    """
    line = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_shipdate")
    if lo is not None:
        line = line.filter(F.expr(f"l_shipdate >= timestamp_ntz'{EPOCH} 00:00:00' + interval {lo} days"))
    if hi is not None:
        line = line.filter(F.expr(f"l_shipdate < timestamp_ntz'{EPOCH} 00:00:00' + interval {hi + 1} days"))
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    eid = F.struct("l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey")
    return line.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).select(
        vid("o_custkey", 0).alias("src"), vid("l_suppkey", 1).alias("dst"), _day("l_shipdate").alias("lam"),
        F.col("l_quantity").cast("bigint").alias("w"), eid.alias("eid"))


def supply(spark, sf_dir) -> DataFrame:
    return table(spark, sf_dir, "lineitem").select(
        vid("l_partkey", 2).alias("src"), vid("l_suppkey", 1).alias("dst"), _day("l_shipdate").alias("lam"), F.col("l_quantity").cast("bigint").alias("w"),
        F.struct("l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey").alias("eid"))


def item_of(column: str = "props"):
    return F.from_json(F.col(column), "k BIGINT")["k"]


def engage(spark, sf_dir) -> DataFrame:
    return table(spark, sf_dir, "events").select(
        vid("user_id", 0).alias("src"), vid(item_of(), 2).alias("dst"), _seconds("ts").alias("lam"), F.lit(1).cast("bigint").alias("w"), F.col("event_id").alias("eid"))


def event_ids(spark, sf_dir) -> DataFrame:
    """(id) of every event, from which a recursive-matrix graph draws one edge each."""
    return table(spark, sf_dir, "events").select(F.col("event_id").alias("id"))


def handoff(spark, sf_dir) -> DataFrame:
    """Previous user of the same item -> this user; the window is partitioned by the item."""
    items = table(spark, sf_dir, "events").select("event_id", "ts", "user_id", item_of().alias("item"))
    turn = Window.partitionBy("item").orderBy("ts", "event_id")
    return items.withColumn("before", F.lag("user_id").over(turn)).filter("before is not null").select(
        vid("before", 0).alias("src"), vid("user_id", 0).alias("dst"), _seconds("ts").alias("lam"), F.lit(1).cast("bigint").alias("w"), F.col("event_id").alias("eid"))


def links(spark, sf_dir) -> DataFrame:
    """(page_id, host, target): every href of a page."""
    pages = table(spark, sf_dir, "pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"), "html")
    return pages.select("page_id", "host", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("target"))


PACK = 1 << 20


def _packed(high: str, low: str):
    """high * 2**20 + low; raises where ``low`` does not fit, rather than give two things one number."""
    fits = F.col(low).isNull() | F.col(low).between(0, PACK - 1)
    return F.when(fits, F.col(high) * PACK + F.col(low)).otherwise(F.raise_error(F.lit(f"{low} exceeds {PACK - 1}")).cast("bigint"))


def web(spark, sf_dir) -> DataFrame:
    """Pages and link targets as numbers, kinds 0 and 2: a target's key is the least page that links to it
    and its place among the targets first met there, 20 bits of it; more targets on one page raise."""
    found = links(spark, sf_dir).select("page_id", "target")
    named = found.groupBy("target").agg(F.min("page_id").alias("first"))
    place = F.row_number().over(Window.partitionBy("first").orderBy("target"))
    named = named.withColumn("place", place).select("target", _packed("first", "place").alias("key"))
    return found.join(named, "target").select(vid("page_id", 0).alias("src"), vid("key", 2).alias("dst"), F.lit(0).cast("bigint").alias("lam"),
                                              F.lit(1).cast("bigint").alias("w"), F.struct("page_id", "target").alias("eid"))


def hierarchy(spark, sf_dir) -> DataFrame:
    """Foreign keys as a forest (vid, parent): key * 8 + 0 region, 1 nation, 2 customer, 3 supplier, 4 order."""
    def pack(key, kind):
        return F.col(key).cast("bigint") * 8 + kind
    parts = [("region", "r_regionkey", 0, None, None), ("nation", "n_nationkey", 1, "n_regionkey", 0), ("customer", "c_custkey", 2, "c_nationkey", 1),
             ("supplier", "s_suppkey", 3, "s_nationkey", 1), ("orders", "o_orderkey", 4, "o_custkey", 2)]
    out = None
    for name, key, kind, up, up_kind in parts:
        part = table(spark, sf_dir, name).select(pack(key, kind).alias("vid"), (pack(up, up_kind) if up else F.lit(None).cast("bigint")).alias("parent"))
        out = part if out is None else out.unionByName(part)
    return out


def reply(spark, sf_dir) -> DataFrame:
    """Conversation turns as chains (vid, parent): vid = conv_id * 2**20 + turn."""
    turns = table(spark, sf_dir, "conversations").select("conv_id", "turn").distinct()
    before = F.lag("turn").over(Window.partitionBy("conv_id").orderBy("turn"))
    return turns.withColumn("before", before).select(_packed("conv_id", "turn").alias("vid"), _packed("conv_id", "before").alias("parent"))
