"""Streams over the event table, run to the end of what is there."""

from pyspark.sql import functions as F

from dyngraph.plans.durable import scratch_path
from dyngraph.plans.lake import EdgeLake
from dyngraph.queries.base import ENGAGE, Area
from dyngraph.streaming import live

area = Area()


def _source(spark, sf, files=4):
    """The event table as a folder of files, written one after another in order of event_id."""
    return live.lay_out(spark.read.parquet(f"{sf}/events.parquet"), scratch_path(spark, "events"), "event_id", files)


def _maintained(spark, sf, files=4):
    lake = EdgeLake(spark, scratch_path(spark, "lake"))
    updates = live.op_of(live.events(spark, _source(spark, sf, files), watermark=None))
    live.maintain(updates, lake, scratch_path(spark, "marks")).awaitTermination()
    return lake


PAIR = f"""WITH {ENGAGE}, mix AS (SELECT eid AS seq, CASE WHEN eid % 4 = 3 THEN -1 ELSE 1 END AS op, src, dst FROM engage),
q AS (SELECT src, dst, list(op ORDER BY seq) AS ops FROM mix GROUP BY src, dst)
SELECT src, dst, CAST(list_reduce(list_prepend(0, ops), lambda a, x: greatest(a + x, 0)) AS BIGINT) AS live FROM q"""


@area.add(f"SELECT * FROM ({PAIR}) WHERE live > 0")
def stream_maintained_edges(spark, sf):
    """foreachBatch maintenance of the update log; the live edges after the last batch."""
    return live.state_of(_maintained(spark, sf)).groupBy("src", "dst").agg(F.count("*").alias("live"))


@area.add(f"SELECT src, CAST(sum(live) AS BIGINT) AS deg FROM ({PAIR}) WHERE live > 0 GROUP BY src")
def stream_batch_equality(spark, sf):
    """Degrees of the streamed store after ten batches and a compaction; the SQL replays the table at once."""
    return live.state_of(_maintained(spark, sf, 10)).groupBy("src").agg(F.count("*").alias("deg"))


@area.add("SELECT strftime(date_trunc('hour', ts), '%Y-%m-%d %H:%M:%S') AS hour, count(*) AS n FROM events GROUP BY 1")
def stream_hourly_rates(spark, sf):
    """Tumbling windows of a stream in update mode; the newest count of every window."""
    target = scratch_path(spark, "rates")
    live.upsert(live.rates(live.events(spark, _source(spark, sf), watermark="1 hour")), target, scratch_path(spark, "marks"))
    return live.latest(spark, target, ["start"]).select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("hour"), "n")


@area.add("SELECT user_id, count(*) AS n FROM events GROUP BY user_id")
def stream_user_counts(spark, sf):
    """Running counts per user of a stream that is read in two files a batch."""
    target = scratch_path(spark, "users")
    counted = live.events(spark, _source(spark, sf), 2, watermark=None).groupBy("user_id").agg(F.count("*").alias("n"))
    live.upsert(counted, target, scratch_path(spark, "marks"))
    return live.latest(spark, target, ["user_id"])


@area.add("""WITH c AS (SELECT event_id % 4 AS part, max(max(ts)) OVER (ORDER BY event_id % 4 ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS clock FROM events GROUP BY event_id % 4)
SELECT event_id, coalesce(ts < clock - INTERVAL 2 DAYS, false) AS late FROM events JOIN c ON part = event_id % 4""")
def stream_late_rows(spark, sf):
    """Every event of a stream that arrives in four interleaved files, with whether the late-data policy put it aside."""
    e, path = spark.read.parquet(f"{sf}/events.parquet"), scratch_path(spark, "mixed")
    for part in range(4):
        e.filter(F.col("event_id") % 4 == part).coalesce(1).write.mode("append").parquet(path)
    on_time, late = scratch_path(spark, "ontime"), scratch_path(spark, "late")
    live.split_late(live.events(spark, path, 1, watermark=None), on_time, late, scratch_path(spark, "clocks"), scratch_path(spark, "marks"))
    read = spark.read.option("recursiveFileLookup", "true")
    return read.parquet(on_time).select("event_id", F.lit(False).alias("late")).unionByName(read.parquet(late).select("event_id", F.lit(True).alias("late")))


@area.add(f"""WITH {ENGAGE} SELECT src, count(*) AS deg, max(eid) AS last FROM engage GROUP BY src""")
def stream_degrees(spark, sf):
    """Running degrees: the newest row per vertex of an update-mode stream."""
    out = scratch_path(spark, "degrees")
    live.upsert(live.degrees(live.events(spark, _source(spark, sf), watermark=None)), out, scratch_path(spark, "marks"))
    return live.latest(spark, out, ["src"])


QUERIES, ORACLE = area.queries, area.oracle
