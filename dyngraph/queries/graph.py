"""Graph views, data model and generator."""

from pyspark.sql import functions as F

from dyngraph.model import TemporalGraph, lifetimes, violations
from dyngraph.operators.cost import degrees
from dyngraph.queries.base import ENGAGE, TRADE, Area
from dyngraph.sources import views
from dyngraph.sources.rmat import rmat_of

area = Area()
EDGE = ("src", "dst", "lam", "w")


@area.add(f"WITH {TRADE} SELECT src, dst, lam, w FROM trade")
def graph_trade_edges(spark, sf):
    return views.trade(spark, sf).select(*EDGE)


@area.add("""SELECT l_partkey * 4 + 2 AS src, l_suppkey * 4 + 1 AS dst, CAST(date_diff('day', DATE '1995-01-01', CAST(l_shipdate AS DATE)) AS BIGINT) AS lam,
CAST(l_quantity AS BIGINT) AS w FROM lineitem""")
def graph_supply_edges(spark, sf):
    return views.supply(spark, sf).select(*EDGE)


@area.add(f"WITH {ENGAGE} SELECT src, dst, lam, CAST(1 AS BIGINT) AS w FROM engage")
def graph_engage_edges(spark, sf):
    return views.engage(spark, sf).select(*EDGE)


@area.add("""WITH e AS (SELECT *, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events),
h AS (SELECT lag(user_id) OVER (PARTITION BY k ORDER BY ts, event_id) AS before, user_id, ts FROM e)
SELECT before * 4 AS src, user_id * 4 AS dst, CAST(date_diff('second', TIMESTAMP '2024-01-01', ts) AS BIGINT) AS lam FROM h WHERE before IS NOT NULL""")
def graph_handoff_edges(spark, sf):
    return views.handoff(spark, sf).select("src", "dst", "lam")


LINKS = """links AS (SELECT page_id, regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1) AS host, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS target FROM pages)"""
WEB = LINKS + """,
named AS (SELECT target, min(page_id) AS first FROM links GROUP BY target),
keyed AS (SELECT target, first * 1048576 + row_number() OVER (PARTITION BY first ORDER BY target) AS key FROM named),
web AS (SELECT page_id * 4 AS src, key * 4 + 2 AS dst FROM links JOIN keyed USING (target))"""


@area.add(f"WITH {WEB} SELECT src, dst, count(*) AS n FROM web GROUP BY ALL")
def graph_web_edges(spark, sf):
    return views.web(spark, sf).groupBy("src", "dst").agg(F.count("*").alias("n"))


@area.add(f"WITH {LINKS} SELECT host, target, count(*) AS n, min(page_id) AS first_page FROM links GROUP BY ALL")
def graph_host_edges(spark, sf):
    return views.links(spark, sf).groupBy("host", "target").agg(F.count("*").alias("n"), F.min("page_id").alias("first_page"))


HIERARCHY = """hier AS (
  SELECT CAST(r_regionkey AS BIGINT) * 8 AS vid, CAST(NULL AS BIGINT) AS parent FROM region
  UNION ALL SELECT CAST(n_nationkey AS BIGINT) * 8 + 1, CAST(n_regionkey AS BIGINT) * 8 FROM nation
  UNION ALL SELECT c_custkey * 8 + 2, CAST(c_nationkey AS BIGINT) * 8 + 1 FROM customer
  UNION ALL SELECT s_suppkey * 8 + 3, CAST(s_nationkey AS BIGINT) * 8 + 1 FROM supplier
  UNION ALL SELECT o_orderkey * 8 + 4, o_custkey * 8 + 2 FROM orders)"""


@area.add(f"WITH {HIERARCHY} SELECT * FROM hier")
def graph_hierarchy(spark, sf):
    return views.hierarchy(spark, sf)


@area.add("""SELECT DISTINCT c.conv_id * 1048576 + c.turn AS vid, c.conv_id * 1048576 + (SELECT max(d.turn) FROM conversations d WHERE d.conv_id = c.conv_id AND d.turn < c.turn) AS parent FROM conversations c""")
def graph_reply_chains(spark, sf):
    return views.reply(spark, sf)


@area.add(f"""WITH {TRADE}, e AS (SELECT src AS vid, lam FROM trade UNION ALL SELECT dst, lam FROM trade)
SELECT vid, min(lam) AS born, max(lam) AS gone FROM e GROUP BY vid""")
def graph_vertex_lifetimes(spark, sf):
    return lifetimes(views.trade(spark, sf))


@area.add(f"WITH {TRADE} SELECT src, dst, count(*) AS n, min(lam) AS first, max(lam) AS last FROM trade GROUP BY src, dst HAVING count(*) > 1")
def graph_multilabels(spark, sf):
    return views.trade(spark, sf).groupBy("src", "dst").agg(F.count("*").alias("n"), F.min("lam").alias("first"), F.max("lam").alias("last")).filter("n > 1")


@area.add(f"WITH {TRADE} SELECT count(*) AS edges, 2 * count(*) AS arcs, CAST(0 AS BIGINT) AS violations FROM trade")
def graph_validate(spark, sf):
    g = TemporalGraph(views.trade(spark, sf))
    return g.edges.agg(F.count("*").alias("edges")).crossJoin(g.arcs().agg(F.count("*").alias("arcs"))).crossJoin(violations(g).agg(F.count("*").alias("violations")))


RMAT = """RECURSIVE gen(id, level, s, r, c) AS (
  SELECT i, 0, ((i * 2654435 + 7) % 2147483647) * 48271 % 2147483647, CAST(0 AS BIGINT), CAST(0 AS BIGINT) FROM (SELECT event_id AS i FROM events)
  UNION ALL
  SELECT id, level + 1, (xor(s, s // 65536) * 48271 + 7) % 2147483647,
         r * 2 + CASE WHEN xor(s, s // 65536) % 100 >= 75 THEN 1 ELSE 0 END,
         c * 2 + CASE WHEN xor(s, s // 65536) % 100 BETWEEN 60 AND 74 OR xor(s, s // 65536) % 100 >= 90 THEN 1 ELSE 0 END
  FROM gen WHERE level < 10),
rmat AS (SELECT r AS src, c AS dst, 1 + s % 100 AS lam FROM gen WHERE level = 10)"""


@area.add(f"WITH {RMAT} SELECT * FROM rmat")
def gen_rmat(spark, sf):
    return rmat_of(views.event_ids(spark, sf), 10).select("src", "dst", "lam")


@area.add(f"WITH {RMAT}, d AS (SELECT src, count(*) AS deg FROM rmat GROUP BY src) SELECT deg, count(*) AS n FROM d GROUP BY deg")
def gen_rmat_degrees(spark, sf):
    return degrees(rmat_of(views.event_ids(spark, sf), 10)).groupBy("deg").agg(F.count("*").alias("n"))


@area.add(f"WITH {RMAT} SELECT CAST((src // 512) * 2 + dst // 512 AS BIGINT) AS quadrant, count(*) AS n FROM rmat GROUP BY 1")
def gen_rmat_quadrants(spark, sf):
    return rmat_of(views.event_ids(spark, sf), 10).groupBy(F.expr("(src div 512) * 2 + dst div 512").alias("quadrant")).agg(F.count("*").alias("n"))


QUERIES, ORACLE = area.queries, area.oracle
