"""Subgraphs, traversal, components, forest, connectivity."""

from pyspark.sql import functions as F

from dyngraph.model import TemporalGraph, lifetimes
from dyngraph.operators import forest as FO
from dyngraph.operators import subgraph as SG
from dyngraph.operators import traverse as TR
from dyngraph.operators.centrality import degree
from dyngraph.operators.components import components
from dyngraph.operators.spanning import minimum_spanning_forest
from dyngraph.plans.durable import materialise
from dyngraph.plans.ordering import successor
from dyngraph.queries.base import MIX, MONTH, TRADE, WEEK, Area
from dyngraph.queries.graph import HIERARCHY, WEB
from dyngraph.queries.update import mix
from dyngraph.sources import views

area = Area()
SCALED = "1 + lam * 100 // 2501"


def month(spark, sf):
    return TemporalGraph(materialise(views.trade(spark, sf, *views.MONTH), "month"))


def week(spark, sf):
    return TemporalGraph(materialise(views.trade(spark, sf, *views.WEEK), "week"))


def whole(spark, sf):
    return TemporalGraph(views.trade(spark, sf))


def hub(arcs):
    """Vertex of most distinct neighbours, ties to the least."""
    return degree(arcs).orderBy(F.col("neighbours").desc(), "vid").limit(1).select("vid")


@area.add(f"WITH {TRADE} SELECT src, dst, lam FROM trade WHERE {SCALED} > 20 AND {SCALED} < 70")
def induced_interval(spark, sf):
    edges = views.trade(spark, sf).withColumn("label", SG.scaled_label())
    return SG.induced_subgraph(edges, 20, 70, label="label").select("src", "dst", "lam")


@area.add(f"WITH {TRADE} SELECT src, dst, lam FROM trade WHERE {SCALED} > 20 AND {SCALED} < 70")
def induced_interval_by_delete(spark, sf):
    edges = views.trade(spark, sf).withColumn("label", SG.scaled_label())
    return SG.induced_subgraph(edges, 20, 70, strategy="delete", label="label").select("src", "dst", "lam")


@area.add(f"""WITH {TRADE}, c AS (SELECT count(*) FILTER ({SCALED} BETWEEN 21 AND 69) AS kept, count(*) AS m FROM trade)
SELECT kept, m - kept AS dropped, CASE WHEN 2 * kept <= m THEN 'build' ELSE 'delete' END AS branch, m + least(kept, m - kept) AS visits FROM c""")
def induced_interval_cost(spark, sf):
    return SG.interval_cost(views.trade(spark, sf).withColumn("label", SG.scaled_label()), 20, 70, label="label")


@area.add(f"""WITH {TRADE} SELECT src, dst, lam FROM trade JOIN customer ON src = c_custkey * 4 JOIN supplier ON dst = s_suppkey * 4 + 1
WHERE c_mktsegment = 'BUILDING' AND s_nationkey < 12""")
def induced_vertices(spark, sf):
    c = views.table(spark, sf, "customer").filter("c_mktsegment = 'BUILDING'").select((F.col("c_custkey") * 4).alias("vid"))
    s = views.table(spark, sf, "supplier").filter("s_nationkey < 12").select((F.col("s_suppkey") * 4 + 1).alias("vid"))
    return SG.induced_by_vertices(views.trade(spark, sf), c.union(s)).select("src", "dst", "lam")


@area.add(f"""WITH {MIX}, u AS (SELECT * FROM mix WHERE seq <= 500), r AS (SELECT *, row_number() OVER (PARTITION BY src, dst ORDER BY seq DESC) AS k FROM u)
SELECT src, dst, seq FROM r WHERE k = 1 AND op = 1""")
def snapshot_at(spark, sf):
    return SG.snapshot(mix(spark, sf), 500).select("src", "dst", "seq")


@area.add(f"""WITH {TRADE}, e AS (SELECT src AS vid, lam FROM trade UNION ALL SELECT dst, lam FROM trade), l AS (SELECT vid, min(lam) AS born, max(lam) AS gone FROM e GROUP BY vid)
SELECT vid, born, gone FROM l WHERE born <= 1000 AND gone > 1000""")
def snapshot_vertices(spark, sf):
    return SG.alive_at(lifetimes(views.trade(spark, sf)), 1000)


def _reach(where=""):
    """Levels by plain enumeration of (vertex, level) up to a cap."""
    return f"""RECURSIVE {TRADE}, arc AS (SELECT DISTINCT src, dst FROM (SELECT src, dst, lam FROM trade UNION ALL SELECT dst, src, lam FROM trade) {where}),
every AS (SELECT src, count(DISTINCT dst) AS d FROM (SELECT src, dst FROM trade UNION ALL SELECT dst, src FROM trade) GROUP BY src),
start AS (SELECT src AS vid FROM every ORDER BY d DESC, src LIMIT 1),
reach(vid, level) AS (SELECT vid, 0 FROM start UNION SELECT a.dst, r.level + 1 FROM reach r JOIN arc a ON a.src = r.vid WHERE r.level < 8)"""


@area.add(f"WITH {_reach()} SELECT vid, CAST(min(level) AS BIGINT) AS level FROM reach GROUP BY vid")
def bfs_levels(spark, sf):
    arcs = whole(spark, sf).arcs()
    return TR.bfs(arcs, hub(arcs), symmetric=True).select("vid", F.col("level").cast("bigint").alias("level"))


FILTERED = f"WHERE {SCALED} > 20 AND {SCALED} < 70"


@area.add(f"WITH {_reach(FILTERED)} SELECT vid, CAST(min(level) AS BIGINT) AS level FROM reach GROUP BY vid")
def bfs_time_filtered(spark, sf):
    arcs = whole(spark, sf).arcs()
    return TR.bfs(arcs, hub(arcs), where="1 + lam * 100 div 2501 > 20 and 1 + lam * 100 div 2501 < 70", symmetric=True).select("vid", F.col("level").cast("bigint").alias("level"))


@area.add(f"WITH {_reach()} SELECT vid, CAST(min(level) AS BIGINT) AS level FROM reach GROUP BY vid")
def bfs_hub_split(spark, sf):
    arcs = whole(spark, sf).arcs()
    return TR.bfs(arcs, hub(arcs), hub_threshold=32, salt=16, symmetric=True).select("vid", F.col("level").cast("bigint").alias("level"))


@area.add(f"""WITH {_reach()}, l AS (SELECT vid, min(level) AS level FROM reach GROUP BY vid), d AS (SELECT src, count(*) AS n FROM (SELECT src FROM trade UNION ALL SELECT dst FROM trade) GROUP BY src)
SELECT CAST(level AS BIGINT) AS level, count(*) AS vertices, CAST(sum(n) AS BIGINT) AS arcs FROM l JOIN d ON d.src = l.vid GROUP BY level""")
def bfs_level_profile(spark, sf):
    arcs = whole(spark, sf).arcs()
    return TR.level_profile(TR.bfs(arcs, hub(arcs), symmetric=True), arcs).withColumn("level", F.col("level").cast("bigint"))


@area.add(f"""WITH RECURSIVE {WEEK}, a AS (SELECT src, dst, min(w) AS w FROM (SELECT src, dst, w FROM week UNION ALL SELECT dst, src, w FROM week) GROUP BY ALL),
d AS (SELECT src, count(*) AS n FROM a GROUP BY src), s AS (SELECT src AS vid FROM d ORDER BY n DESC, src LIMIT 1),
walk(vid, dist) AS (SELECT vid, CAST(0 AS BIGINT) FROM s UNION SELECT a.dst, walk.dist + a.w FROM walk JOIN a ON a.src = walk.vid WHERE walk.dist + a.w <= 1500)
SELECT vid, min(dist) AS dist FROM walk GROUP BY vid""")
def sssp_weighted(spark, sf):
    arcs = week(spark, sf).arcs()
    return TR.sssp(arcs, hub(arcs)).select("vid", "dist")


def _parts(view, arc):
    return f"""WITH RECURSIVE {view}, reach(vid, other) AS (SELECT src, src FROM {arc} UNION SELECT r.vid, a.dst FROM reach r JOIN {arc} a ON a.src = r.other)
SELECT vid, min(other) AS component FROM reach GROUP BY vid"""


@area.add(_parts(MONTH, "marc"))
def components_month(spark, sf):
    return components(month(spark, sf).edges)


@area.add(_parts(WEEK, "warc"))
def components_week(spark, sf):
    return components(week(spark, sf).edges)


@area.add(_parts(WEB + ", wa AS (SELECT DISTINCT src, dst FROM web UNION SELECT dst, src FROM web)", "wa"))
def components_web(spark, sf):
    return components(views.web(spark, sf))


FOREST = f"""RECURSIVE {WEEK}, comp0(vid, other) AS (SELECT src, src FROM warc UNION SELECT r.vid, a.dst FROM comp0 r JOIN warc a ON a.src = r.other),
comp AS (SELECT vid, min(other) AS component FROM comp0 GROUP BY vid), deg AS (SELECT src AS vid, count(*) AS d FROM warc GROUP BY src),
ranked AS (SELECT vid, component, row_number() OVER (PARTITION BY component ORDER BY d DESC, vid) AS k FROM comp JOIN deg USING (vid)),
lv0(root, vid, level) AS (SELECT vid, vid, 0 FROM ranked WHERE k = 1 UNION SELECT l.root, a.dst, l.level + 1 FROM lv0 l JOIN warc a ON a.src = l.vid WHERE l.level < 24),
lv AS (SELECT root, vid, min(level) AS level FROM lv0 GROUP BY root, vid)"""


@area.add(f"""WITH {FOREST} SELECT l.vid, CAST(l.level AS BIGINT) AS depth, l.root, min(p.vid) AS parent FROM lv l
LEFT JOIN warc a ON a.src = l.vid LEFT JOIN lv p ON p.vid = a.dst AND p.level = l.level - 1 GROUP BY l.vid, l.level, l.root""")
def forest_build(spark, sf):
    return FO.build(week(spark, sf).arcs()).select("vid", "depth", "root", "parent")


ROOTS = f"""{HIERARCHY}, h AS (
 SELECT r.vid, r.vid AS root, CAST(0 AS BIGINT) AS hops FROM hier r WHERE r.parent IS NULL
 UNION ALL SELECT a.vid, b.vid, 1 FROM hier a JOIN hier b ON a.parent = b.vid WHERE b.parent IS NULL
 UNION ALL SELECT a.vid, c.vid, 2 FROM hier a JOIN hier b ON a.parent = b.vid JOIN hier c ON b.parent = c.vid WHERE c.parent IS NULL
 UNION ALL SELECT a.vid, d.vid, 3 FROM hier a JOIN hier b ON a.parent = b.vid JOIN hier c ON b.parent = c.vid JOIN hier d ON c.parent = d.vid WHERE d.parent IS NULL)"""


@area.add(f"WITH {ROOTS} SELECT * FROM h")
def forest_find_root(spark, sf):
    f = views.hierarchy(spark, sf)
    return FO.find_root(f, f, "walk")


@area.add(f"WITH {ROOTS} SELECT * FROM h")
def forest_find_root_doubling(spark, sf):
    f = views.hierarchy(spark, sf)
    return FO.find_root(f, f, "double")


@area.add(f"WITH {ROOTS} SELECT hops, count(*) AS vertices, count(DISTINCT root) AS roots FROM h GROUP BY hops")
def forest_depth_profile(spark, sf):
    f = views.hierarchy(spark, sf)
    return FO.find_root(f, f, "walk").groupBy("hops").agg(F.count("*").alias("vertices"), F.countDistinct("root").alias("roots"))


@area.add(f"WITH {HIERARCHY} SELECT vid, parent FROM hier WHERE vid % 8 = 2")
def forest_parent(spark, sf):
    f = views.hierarchy(spark, sf)
    return FO.parent(f, f.filter("vid % 8 = 2"))


@area.add("""WITH c AS (SELECT DISTINCT conv_id, turn FROM conversations) SELECT conv_id * 1048576 + turn AS vid, conv_id * 1048576 + min(turn) OVER (PARTITION BY conv_id) AS root,
row_number() OVER (PARTITION BY conv_id ORDER BY turn) - 1 AS hops FROM c""")
def forest_root_of_chain(spark, sf):
    return FO.list_rank(views.reply(spark, sf))


@area.add("""SELECT conv_id, turn, rank() OVER (PARTITION BY conv_id ORDER BY turn) - 1 AS rank FROM (SELECT DISTINCT conv_id, turn FROM conversations)""")
def list_rank(spark, sf):
    r = FO.list_rank(views.reply(spark, sf))
    return r.select(F.expr("vid div 1048576").alias("conv_id"), F.expr("vid % 1048576").alias("turn"), F.col("hops").alias("rank"))


# operations drawn from events: errors and signups cut a user, the rest links it below a smaller id
LOG = """ops AS (SELECT event_id AS seq, user_id AS vid, CASE WHEN event_type IN ('error', 'signup') OR user_id = 0 THEN NULL ELSE (event_id * 48271) % user_id END AS parent FROM events),
fin AS (SELECT vid, arg_max(struct_pack(p := parent), seq).p AS parent FROM ops GROUP BY vid)"""


@area.add(f"""WITH RECURSIVE {LOG}, up(vid, spot, hops) AS (SELECT vid, vid, 0 FROM fin UNION ALL SELECT up.vid, f.parent, up.hops + 1 FROM up JOIN fin f ON f.vid = up.spot WHERE f.parent IS NOT NULL)
SELECT fin.vid, fin.parent, arg_max(up.spot, up.hops) AS root FROM fin JOIN up USING (vid) GROUP BY fin.vid, fin.parent""")
def forest_link_cut_replay(spark, sf):
    u = F.col("user_id")
    parent = F.when(F.col("event_type").isin("error", "signup") | (u == 0), F.lit(None)).otherwise((F.col("event_id") * 48271) % F.when(u == 0, 1).otherwise(u))
    ops = views.table(spark, sf, "events").select(F.col("event_id").alias("seq"), u.alias("vid"), parent.alias("parent"))
    f = materialise(FO.replay(ops), "replayed")
    return f.join(FO.find_root(f, f).select("vid", "root"), "vid")


PAIRS = "q AS (SELECT o_orderkey AS qid, o_custkey * 4 AS s, ((o_orderkey * 7) % (SELECT count(*) FROM supplier)) * 4 + 1 AS t FROM orders)"


def _pairs(spark, sf):
    n = views.table(spark, sf, "supplier").agg(F.count("*").alias("n"))
    return views.table(spark, sf, "orders").crossJoin(F.broadcast(n)).select(
        F.col("o_orderkey").alias("qid"), (F.col("o_custkey") * 4).alias("s"), (((F.col("o_orderkey") * 7) % F.col("n")) * 4 + 1).alias("t"))


CONNECTED = f"""WITH RECURSIVE {MONTH}, {PAIRS}, reach(vid, other) AS (SELECT src, src FROM marc UNION SELECT r.vid, a.dst FROM reach r JOIN marc a ON a.src = r.other),
comp AS (SELECT vid, min(other) AS c FROM reach GROUP BY vid)
SELECT qid, s, t, coalesce(a.c = b.c, false) AS connected FROM q LEFT JOIN comp a ON a.vid = s LEFT JOIN comp b ON b.vid = t"""


@area.add(CONNECTED)
def connected_pairs(spark, sf):
    f = materialise(FO.build(month(spark, sf).arcs()).select("vid", "parent"), "forest")
    return FO.connected(f, _pairs(spark, sf)).select("qid", "s", "t", "connected")


@area.add(CONNECTED)
def connected_pairs_bfs(spark, sf):
    return TR.reachable_bfs(month(spark, sf).arcs(), _pairs(spark, sf), symmetric=True).select("qid", "s", "t", "connected")


# a third of the customers are cut from their nations; then nations in order link to the region after theirs, and customers to suppliers of their number
CUTS = f"""{HIERARCHY}, cut AS (SELECT vid, CASE WHEN vid % 24 = 2 THEN NULL ELSE parent END AS parent FROM hier)"""


@area.add(f"""WITH {CUTS}, linked AS (SELECT c.vid, CASE WHEN c.parent IS NULL AND c.vid % 24 = 2 AND s.s_suppkey IS NOT NULL THEN s.s_suppkey * 8 + 3 ELSE c.parent END AS parent
  FROM cut c LEFT JOIN supplier s ON c.vid % 8 = 2 AND s.s_suppkey = c.vid // 8) SELECT vid, parent FROM linked""")
def forest_cut_link(spark, sf):
    """Customers are cut off, then linked below the supplier of their own number where there is one."""
    f = FO.cut(views.hierarchy(spark, sf), views.hierarchy(spark, sf).filter("vid % 24 = 2"))
    customers = f.filter("vid % 24 = 2").select("vid")
    suppliers = views.table(spark, sf, "supplier").select((F.col("s_suppkey") * 8 + 3).alias("parent"), (F.col("s_suppkey") * 8 + 2).alias("vid"))
    return FO.link(f, customers.join(suppliers, "vid"))


@area.add("""WITH RECURSIVE u AS (SELECT DISTINCT user_id AS v FROM events), n AS (SELECT v, lead(v) OVER (ORDER BY v) AS up FROM u) SELECT v AS vid, up AS parent FROM n""")
def forest_link_chain(spark, sf):
    """Every user links below the next one in one batch: rising links, none of which closes a cycle."""
    users = views.table(spark, sf, "events").select(F.col("user_id").alias("vid")).distinct()
    alone = users.select("vid", F.lit(None).cast("bigint").alias("parent"))
    after = successor(users, "vid").filter("next > vid").select("vid", F.col("next").alias("parent"))
    return FO.link(alone, after)


@area.add(f"""WITH {HIERARCHY}, pick AS (SELECT r.vid AS region, min(n.vid) AS nation FROM hier r JOIN hier n ON n.parent = r.vid WHERE r.vid % 8 = 0 GROUP BY r.vid)
SELECT h.vid, CASE WHEN p.nation IS NOT NULL THEN NULL WHEN q.region IS NOT NULL THEN q.nation ELSE h.parent END AS parent FROM hier h LEFT JOIN pick p ON p.nation = h.vid LEFT JOIN pick q ON q.region = h.vid""")
def forest_evert(spark, sf):
    """The least nation of every region becomes the root of its tree."""
    f = views.hierarchy(spark, sf)
    picked = f.filter("vid % 8 = 1").groupBy("parent").agg(F.min("vid").alias("vid")).select("vid")
    return FO.evert(f, picked)


@area.add(f"WITH {ROOTS} SELECT * FROM h WHERE vid % 8 = 4")
def forest_find_root_sql(spark, sf):
    """Find-root of all orders by recursive SQL."""
    f = views.hierarchy(spark, sf)
    return FO.find_root(f, f.filter("vid % 8 = 4"), "sql")


@area.add("""WITH o AS (SELECT event_id AS seq, user_id AS vid, CASE WHEN event_type IN ('error', 'signup') OR user_id = 0 THEN NULL ELSE (event_id * 48271) % user_id END AS parent FROM events),
g AS (SELECT *, count(*) FILTER (parent IS NULL) OVER (PARTITION BY vid ORDER BY seq) AS era FROM o), l AS (SELECT vid, max(era) AS era FROM g GROUP BY vid)
SELECT g.vid, arg_min(g.parent, g.seq) FILTER (g.parent IS NOT NULL) AS parent FROM g JOIN l USING (vid, era) GROUP BY g.vid""")
def forest_replay_strict(spark, sf):
    """The log of links and cuts in which a link of a vertex that has a parent is illegal and skipped."""
    u = F.col("user_id")
    parent = F.when(F.col("event_type").isin("error", "signup") | (u == 0), F.lit(None)).otherwise((F.col("event_id") * 48271) % F.when(u == 0, 1).otherwise(u))
    return FO.replay(views.table(spark, sf, "events").select(F.col("event_id").alias("seq"), u.alias("vid"), parent.alias("parent")), strict=True)


@area.add(f"WITH {TRADE} SELECT src, dst, lam, w FROM trade WHERE lam % 7 = 1 AND w > 25")
def induced_where(spark, sf):
    """Any condition on labels and weights: first days of weeks, heavy contacts."""
    return SG.where_edges(views.trade(spark, sf), "lam % 7 = 1 and w > 25").select("src", "dst", "lam", "w")


@area.add(f"""WITH RECURSIVE {TRADE}, fin AS (SELECT DISTINCT src, dst FROM trade WHERE lam >= 7 EXCEPT SELECT src, dst FROM trade WHERE lam < 7
  UNION SELECT src, dst FROM trade WHERE lam BETWEEN 3 AND 5),
arc AS (SELECT src, dst FROM fin UNION SELECT dst, src FROM fin),
cc(vid, c) USING KEY (vid) AS (SELECT vid, vid FROM (SELECT src AS vid FROM trade UNION SELECT dst FROM trade)
  UNION SELECT k.vid, min(n.c) FROM cc n JOIN arc a ON a.src = n.vid JOIN recurring.cc k ON k.vid = a.dst WHERE n.c < k.c GROUP BY k.vid)
SELECT vid, c AS component, true AS sound FROM cc""")
def forest_maintain_trade(spark, sf):
    """The whole trade graph: contacts of the first week are deleted, three of its days inserted again; every pointer is checked."""
    g = whole(spark, sf)
    base = FO.build(g.arcs())
    return _maintained(base, g.edges, views.trade(spark, sf, hi=6), views.trade(spark, sf, 3, 5))


def _maintained(base, edges, gone, new):
    """(vid, component, sound): sound where the pointer is an edge and the depth is one more than the parent's."""
    after, left = FO.apply_updates(base, edges, gone, new)
    least = after.groupBy("root").agg(F.min("vid").alias("component"))
    up = after.select(F.col("vid").alias("parent"), F.col("depth").alias("above"), F.col("root").alias("top"))
    real = left.select(F.col("src").alias("a"), F.col("dst").alias("b"), F.lit(True).alias("real"))
    told = after.join(up, "parent", "left").join(real, (F.least("vid", "parent") == F.col("a")) & (F.greatest("vid", "parent") == F.col("b")), "left")
    sound = F.when(F.col("parent").isNull(), (F.col("depth") == 0) & (F.col("vid") == F.col("root"))).otherwise(
        F.coalesce("real", F.lit(False)) & (F.col("depth") == F.col("above") + 1) & (F.col("root") == F.col("top")))
    return told.withColumn("sound", sound).join(least, "root").select("vid", "component", "sound")


@area.add(f"""WITH RECURSIVE {TRADE}, m AS (SELECT DISTINCT src, dst FROM trade WHERE lam BETWEEN 425 AND 455),
fin AS (SELECT * FROM (SELECT * FROM m EXCEPT SELECT src, dst FROM trade WHERE lam BETWEEN 425 AND 431) UNION SELECT src, dst FROM trade WHERE lam BETWEEN 456 AND 462),
arc AS (SELECT src, dst FROM fin UNION SELECT dst, src FROM fin), v AS (SELECT src AS vid FROM arc UNION SELECT src FROM m UNION SELECT dst FROM m),
reach(vid, other) AS (SELECT vid, vid FROM v UNION SELECT r.vid, a.dst FROM reach r JOIN arc a ON a.src = r.other)
SELECT vid, min(other) AS component, true AS sound FROM reach GROUP BY vid""")
def forest_maintain(spark, sf):
    """Month slice, then its first week is deleted and the next week inserted."""
    g = month(spark, sf)
    base = materialise(FO.build(g.arcs()), "forest")
    gone = views.trade(spark, sf, *views.WEEK)
    new = views.trade(spark, sf, 456, 462)
    return _maintained(base, g.edges, gone, new)


@area.add(f"""WITH RECURSIVE {WEEK}, e AS (SELECT src, dst, min(w) AS w FROM (SELECT least(src, dst) AS src, greatest(src, dst) AS dst, w FROM week) GROUP BY src, dst),
n AS (SELECT *, row_number() OVER (ORDER BY w, src, dst) AS k FROM e), arc AS (SELECT src, dst, k FROM n UNION ALL SELECT dst, src, k FROM n),
reach(k, vid) AS (SELECT k, src FROM n UNION SELECT r.k, a.dst FROM reach r JOIN arc a ON a.src = r.vid AND a.k < r.k)
SELECT src, dst, w FROM n WHERE NOT EXISTS (SELECT 1 FROM reach r WHERE r.k = n.k AND r.vid = n.dst)""")
def spanning_forest_weight(spark, sf):
    """An edge belongs to the forest when no path of lesser edges joins its ends."""
    return minimum_spanning_forest(week(spark, sf).edges)


QUERIES, ORACLE = area.queries, area.oracle
