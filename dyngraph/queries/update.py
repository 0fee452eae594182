"""Update streams and their replay."""

from pyspark.sql import functions as F

from dyngraph.operators import updates as U
from dyngraph.queries.base import ENGAGE, MIX, TRADE, Area
from dyngraph.sources import views

area = Area()


def mix(spark, sf):
    return U.from_events(views.engage(spark, sf))


def _pairs(left):
    return left.groupBy("src", "dst").agg(F.count("*").alias("live"), F.sum("seq").alias("seqs"))


@area.add(f"WITH {MIX} SELECT seq, op, src, dst FROM mix")
def update_mix_stream(spark, sf):
    return mix(spark, sf).select("seq", F.col("op").cast("int").alias("op"), "src", "dst")


@area.add(f"WITH {MIX}, l AS (SELECT src, dst, max(seq) AS seq FROM mix GROUP BY src, dst) SELECT m.src, m.dst, m.seq FROM mix m JOIN l USING (src, dst, seq) WHERE op = 1")
def update_mix_set(spark, sf):
    return U.replay(mix(spark, sf), "set").select("src", "dst", "seq")


# the oracle replays every pair's queue as a list, one operation after another
QUEUE = """q AS (SELECT src, dst, list(struct_pack(op := op, seq := seq) ORDER BY seq) AS ops FROM mix GROUP BY src, dst),
sim AS (SELECT src, dst, list_reduce(list_prepend(CAST([] AS BIGINT[]), list_transform(ops, lambda o: [CASE WHEN o.op = 1 THEN o.seq ELSE CAST(-1 AS BIGINT) END])),
  lambda held, o: CASE WHEN o[1] >= 0 THEN list_append(held, o[1]) ELSE {drop} END) AS held FROM q)
SELECT src, dst, len(held) AS live, CAST(list_sum(held) AS BIGINT) AS seqs FROM sim WHERE len(held) > 0"""


@area.add(f"WITH {MIX}, " + QUEUE.format(drop="held[2:]"))
def update_mix_fifo(spark, sf):
    return _pairs(U.replay(mix(spark, sf), "fifo"))


@area.add(f"WITH {MIX}, " + QUEUE.format(drop="held[:greatest(len(held) - 1, 0)]"))
def update_mix_lifo(spark, sf):
    return _pairs(U.replay(mix(spark, sf), "lifo"))


@area.add(f"""WITH {MIX}, s AS (SELECT src, dst, lam, sum(op) AS n, max(seq) FILTER (op = 1) AS seq FROM mix GROUP BY ALL)
SELECT src, dst, count(*) AS live, CAST(sum(seq) AS BIGINT) AS seqs FROM s WHERE n > 0 GROUP BY ALL""")
def update_exact_tuple(spark, sf):
    return _pairs(U.replay(mix(spark, sf), "fifo", match="tuple"))


@area.add(f"WITH {ENGAGE} SELECT src, dst, lam FROM engage WHERE (src // 4) NOT IN (SELECT user_id FROM events WHERE event_type = 'error' AND value > 95)")
def update_vertex_delete(spark, sf):
    gone = views.table(spark, sf, "events").filter("event_type = 'error' and value > 95").select((F.col("user_id") * 4).alias("vid"))
    return U.apply_vertex_deletes(views.engage(spark, sf), gone).select("src", "dst", "lam")


@area.add(f"""WITH {MIX}, r AS (SELECT *, sum(op) OVER (PARTITION BY src, dst ORDER BY seq) AS s FROM mix),
a AS (SELECT *, s - least(0, min(s) OVER (PARTITION BY src, dst ORDER BY seq)) AS alive FROM r),
b AS (SELECT seq // 1000 AS batch, op, CASE WHEN op = -1 AND coalesce(lag(alive) OVER (PARTITION BY src, dst ORDER BY seq), 0) = 0 THEN 1 ELSE 0 END AS noop FROM a)
SELECT batch, op, count(*) AS n, CAST(sum(noop) AS BIGINT) AS noops FROM b GROUP BY GROUPING SETS ((batch, op), (batch), ())""")
def update_audit(spark, sf):
    return U.audit(mix(spark, sf), 1000).withColumn("op", F.col("op").cast("int"))


@area.add(f"WITH {MIX} SELECT src, count(*) AS n, min(seq) AS first, max(seq) AS last FROM mix GROUP BY src")
def update_semisort(spark, sf):
    return U.semisort(mix(spark, sf)).groupBy("src").agg(F.count("*").alias("n"), F.min("seq").alias("first"), F.max("seq").alias("last"))


@area.add(f"""WITH {TRADE}, c AS (SELECT count(*) AS n FROM trade) SELECT n AS edges, n AS shuffled FROM c""")
def update_shuffle_invariance(spark, sf):
    """Edges alive after the plain and after a permuted insert stream."""
    from dyngraph.operators.stores import ArrayStore, inserts_of
    plain = inserts_of(views.trade(spark, sf))
    a = ArrayStore().build(plain).edges().agg(F.count("*").alias("edges"))
    return a.crossJoin(ArrayStore().build(U.shuffle_updates(plain, 8)).edges().agg(F.count("*").alias("shuffled")))


@area.add(f"""WITH {TRADE}, v AS (SELECT src AS vid, min(lam) AS born FROM trade GROUP BY src), n AS (SELECT c_custkey * 4 AS vid, c_nationkey AS born FROM customer)
SELECT coalesce(v.vid, n.vid) AS vid, CAST(least(coalesce(v.born, n.born), coalesce(n.born, v.born)) AS BIGINT) AS born FROM v FULL JOIN n ON v.vid = n.vid""")
def update_vertex_insert(spark, sf):
    """All customers join the vertices met in trade, each with its least moment."""
    known = views.trade(spark, sf).groupBy(F.col("src").alias("vid")).agg(F.min("lam").alias("born"))
    new = views.table(spark, sf, "customer").select((F.col("c_custkey") * 4).alias("vid"), F.col("c_nationkey").cast("bigint").alias("born"))
    return U.apply_vertex_inserts(known, new)


@area.add(f"""WITH {ENGAGE}, d AS (SELECT src, dst, count(*) AS n FROM engage GROUP BY ALL),
h AS (SELECT src, dst, count(*) AS gone FROM engage WHERE (((eid * 2654435 + 7) % 2147483647) * 48271 % 2147483647) % 10000 < 3333 GROUP BY ALL)
SELECT src, dst, n - coalesce(gone, 0) AS live FROM d LEFT JOIN h USING (src, dst) WHERE n > coalesce(gone, 0)""")
def update_make_mix(spark, sf):
    """Live edges after all events were inserted and a hashed third of them deleted: three inserts to a delete."""
    left = U.replay(U.make_mix(views.engage(spark, sf), 0.75), "fifo")
    return left.groupBy("src", "dst").agg(F.count("*").alias("live"))


QUERIES, ORACLE = area.queries, area.oracle
