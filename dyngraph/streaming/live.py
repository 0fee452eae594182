"""Structured Streaming: update streams, windows, stateful adjacency, micro-batch maintenance."""

from __future__ import annotations

import json
from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dyngraph.model import vid
from dyngraph.operators.updates import replay
from dyngraph.plans.lake import EdgeLake
from dyngraph.plans.ordering import bucket_of, cuts
from dyngraph.sources.views import item_of

EVENT_SCHEMA = "event_id BIGINT, ts TIMESTAMP_NTZ, user_id BIGINT, event_type STRING, value DOUBLE, props STRING"
MIX_PRIME, MIX_STEP = 2147483647, 48271


def events(spark: SparkSession, path: str, files_per_trigger: int = 1, watermark: str | None = "2 days") -> DataFrame:
    """Event files as a stream with event time; repeated events within the watermark go.

    Rows later than the watermark are dropped by stateful operators.  ``watermark=None`` leaves every
    row in: for logs that ``seq`` orders, and for ``split_late``, which keeps late rows aside.
    """
    raw = spark.readStream.schema(EVENT_SCHEMA).option("maxFilesPerTrigger", files_per_trigger).parquet(path)
    timed = raw.withColumn("at", F.col("ts").cast("timestamp"))
    return timed if watermark is None else timed.withWatermark("at", watermark).dropDuplicatesWithinWatermark(["event_id"])


def lay_out(rows: DataFrame, path: str, order: str, files: int = 4) -> str:
    """Writes a table as ``files`` files one after another, so that a file source, which goes by
    modification time, reads them in ascending ``order``."""
    points = cuts(rows, order, files)
    for part in range(len(points) + 1):
        rows.filter(bucket_of(order, points) == part).coalesce(1).sortWithinPartitions(order).write.mode("append").parquet(path)
    return path


def contacts(stream: DataFrame) -> DataFrame:
    """(seq, src, dst, at): a user meets an item."""
    return stream.select(F.col("event_id").alias("seq"), vid("user_id", 0).alias("src"), vid(item_of(), 2).alias("dst"), "at")


def rates(stream: DataFrame, length: str = "1 hour", slide: str | None = None) -> DataFrame:
    """(start, n): updates per tumbling or sliding window."""
    w = F.window("at", length, slide) if slide else F.window("at", length)
    return stream.groupBy(w).agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "n")


def sessions(stream: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """(user_id, start, n): sessions of a user."""
    return stream.groupBy(F.session_window("at", gap), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("session_window.start").alias("start"), "n")


def degrees(stream: DataFrame) -> DataFrame:
    """(src, deg, last): running degree and last contact, for update or complete mode."""
    return contacts(stream).groupBy("src").agg(F.count("*").alias("deg"), F.max("seq").alias("last"))


def two_steps(left: DataFrame, right: DataFrame, gap: str = "10 minutes") -> DataFrame:
    """Stream-stream join: contact of an item by u, then by v within ``gap`` -> (item, u, v, at)."""
    a = contacts(left).select(F.col("dst").alias("item"), F.col("src").alias("u"), F.col("at").alias("a_at"), F.col("seq").alias("a_seq"))
    b = contacts(right).select(F.col("dst").alias("item_b"), F.col("src").alias("v"), F.col("at").alias("b_at"), F.col("seq").alias("b_seq"))
    near = F.expr(f"item = item_b and b_at > a_at and b_at <= a_at + interval {gap}")
    return a.join(b, near).select("item", "u", "v", F.col("b_at").alias("at"))


def with_static(stream: DataFrame, table: DataFrame, key: str) -> DataFrame:
    return stream.join(table, key)


def adjacency(key, frames, state) -> "pd.DataFrame":
    """Stateful adjacency of one vertex: live neighbours oldest first, and its form by degree.

    Set up for ``applyInPandasWithState``: a delete (op -1) removes the oldest live instance.
    Batches have to come in the order of ``seq``; where they may not, ``state_of`` is exact.
    """
    held = json.loads(state.get[0]) if state.exists else []
    moved = 0
    for frame in frames:
        for row in frame.sort_values("seq").itertuples():
            if row.op > 0:
                held.append([int(row.dst), int(row.seq)])
            else:
                at = next((i for i, (dst, _) in enumerate(held) if dst == row.dst), None)
                if at is not None:
                    del held[at]
            moved += 1
    state.update((json.dumps(held),))
    yield pd.DataFrame([{"src": key[0], "deg": len(held), "form": "tree" if len(held) > 32 else "array", "updates": moved}])


def live_adjacency(updates: DataFrame) -> DataFrame:
    """(src, deg, form, updates) after every micro-batch in update mode."""
    return updates.groupBy("src").applyInPandasWithState(
        adjacency, "src BIGINT, deg BIGINT, form STRING, updates BIGINT", "held STRING", "update", "NoTimeout")


def op_of(stream: DataFrame) -> DataFrame:
    """Insert / delete stream (seq, op, src, dst, lam, w): every fourth event deletes its own pair."""
    return contacts(stream).select("seq", F.when(F.col("seq") % 4 == 3, -1).otherwise(1).cast("tinyint").alias("op"), "src", "dst",
                                   F.unix_seconds("at").alias("lam"), F.lit(1).cast("bigint").alias("w"))


def split_late(stream: DataFrame, target: str, late: str, clocks: str, checkpoint: str, delay: str = "2 days") -> None:
    """Late-data policy: rows within ``delay`` of the greatest time of earlier batches go to ``target``, others to ``late``.

    Nothing is lost: the two tables together are the stream.  Folders are named by the batch, so a
    batch that is tried again replaces its own; ``clocks`` keeps the greatest time met up to each batch.
    """
    def keep(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        before = spark.read.parquet(f"{clocks}/b={number - 1}").first()["clock"] if number else None
        on_time = F.lit(True) if before is None else F.coalesce(F.col("at") >= F.lit(before) - F.expr(f"interval {delay}"), F.lit(False))
        batch.filter(on_time).write.mode("overwrite").parquet(f"{target}/b={number}")
        batch.filter(~on_time).write.mode("overwrite").parquet(f"{late}/b={number}")
        now = batch.agg(F.greatest(F.max("at"), F.lit(before).cast("timestamp")).alias("clock"))
        now.coalesce(1).write.mode("overwrite").parquet(f"{clocks}/b={number}")

    stream.writeStream.foreachBatch(keep).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()


def upsert(stream: DataFrame, target: str, checkpoint: str) -> None:
    """Update-mode rows of a stream as one folder a batch; ``latest`` reads the newest row of every key."""
    def keep(batch: DataFrame, number: int) -> None:
        batch.withColumn("batch", F.lit(number)).write.mode("overwrite").parquet(f"{target}/b={number}")

    stream.writeStream.outputMode("update").foreachBatch(keep).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()


def latest(spark: SparkSession, target: str, keys: list[str]) -> DataFrame:
    """Newest row of every key of an upserted table."""
    rows = spark.read.option("recursiveFileLookup", "true").parquet(target)
    rest = [c for c in rows.columns if c not in keys and c != "batch"]
    return rows.groupBy(*keys).agg(F.max_by(F.struct(*rest), "batch").alias("r")).select(*keys, "r.*")


def maintain(updates: DataFrame, lake: EdgeLake, checkpoint: str, after: Callable[[DataFrame, int], None] | None = None):
    """foreachBatch: appends a micro-batch to the update log as a delta and compacts now and then.

    The log is ordered by ``seq``, so late and repeated rows do no harm and no watermark is set.  Delta n
    is the batch n, so a batch that is tried again gives the same log.
    """
    def apply(batch: DataFrame, number: int) -> None:
        lake.append(batch.select("seq", "op", "src", "dst", "lam", "w"), number)
        lake.compact(label_bucket=86_400 * 30)  # labels are seconds: a folder a month
        if after:
            after(lake.log(), number)

    return updates.writeStream.foreachBatch(apply).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def state_of(lake: EdgeLake) -> DataFrame:
    """Live edges from the log; ``seq`` makes late, repeated and split batches harmless."""
    return replay(lake.log().dropDuplicates(["seq"]), "fifo")


def drain(stream: DataFrame, target: str, checkpoint: str, mode: str = "append") -> None:
    """Runs a stream over what is there now into Parquet."""
    stream.writeStream.format("parquet").outputMode(mode).option("path", target).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
