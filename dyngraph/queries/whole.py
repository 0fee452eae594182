"""Kernels over the whole trade graph and over recursive-matrix graphs, with a million connectivity queries."""

from pyspark.sql import functions as F

from dyngraph.model import TemporalGraph
from dyngraph.operators import forest as FO
from dyngraph.operators import subgraph as SG
from dyngraph.operators import temporal as T
from dyngraph.operators import traverse as TR
from dyngraph.operators.centrality import sample_sources, temporal_betweenness
from dyngraph.operators.components import components
from dyngraph.operators.spanning import minimum_spanning_forest
from dyngraph.plans.durable import materialise
from dyngraph.queries.base import TRADE, Area
from dyngraph.sources import views
from dyngraph.sources.rmat import lehmer, rmat, rmat_of

area = Area()
SCALE, QUERIES_ASKED = 10, 1_000_000


def rmat_sql(scale: int, ids: str | None = None) -> str:
    return f"""gen(id, level, s, r, c) AS (
  SELECT i, 0, ((i * 2654435 + 7) % 2147483647) * 48271 % 2147483647, CAST(0 AS BIGINT), CAST(0 AS BIGINT) FROM {ids or f'range({10 << scale}) t(i)'}
  UNION ALL
  SELECT id, level + 1, (xor(s, s // 65536) * 48271 + 7) % 2147483647,
         r * 2 + CASE WHEN xor(s, s // 65536) % 100 >= 75 THEN 1 ELSE 0 END,
         c * 2 + CASE WHEN xor(s, s // 65536) % 100 BETWEEN 60 AND 74 OR xor(s, s // 65536) % 100 >= 90 THEN 1 ELSE 0 END
  FROM gen WHERE level < {scale}),
rmat AS (SELECT r AS src, c AS dst, 1 + s % 100 AS lam, id AS eid FROM gen WHERE level = {scale}),
arc AS (SELECT DISTINCT src, dst FROM (SELECT src, dst FROM rmat UNION ALL SELECT dst, src FROM rmat) WHERE src <> dst)"""


WHOLE = f"{TRADE}, arc AS (SELECT DISTINCT src, dst FROM (SELECT src, dst FROM trade UNION ALL SELECT dst, src FROM trade) WHERE src <> dst)"
RMAT = rmat_sql(SCALE)
EVENT_IDS = "(SELECT event_id AS i FROM events)"
# every vertex holds the least vertex heard of; a round passes it on along the arcs of those that changed
LABELS = """cc(vid, c) USING KEY (vid) AS (SELECT DISTINCT src, src FROM arc
  UNION SELECT k.vid, min(n.c) FROM cc n JOIN arc a ON a.src = n.vid JOIN recurring.cc k ON k.vid = a.dst WHERE n.c < k.c GROUP BY k.vid)"""
LEVELS = LABELS + """, deg AS (SELECT src AS vid, count(*) AS d FROM arc GROUP BY src),
ranked AS (SELECT vid, c, row_number() OVER (PARTITION BY c ORDER BY d DESC, vid) AS k FROM cc JOIN deg USING (vid)),
lv(vid, root, depth) USING KEY (vid) AS (SELECT vid, vid, 0 FROM ranked WHERE k = 1
  UNION SELECT a.dst, min(l.root), min(l.depth) + 1 FROM lv l JOIN arc a ON a.src = l.vid WHERE a.dst NOT IN (SELECT vid FROM recurring.lv) GROUP BY a.dst)"""


def graph(spark, sf, kind, scale=SCALE):
    """(edges, name): the whole trade graph, or a recursive-matrix graph of 2**scale vertices and ten edges each."""
    return TemporalGraph(views.trade(spark, sf) if kind == "trade" else rmat(spark, scale, 10 << scale))


def pairs(spark, n, low, high):
    """``n`` queries between hashed vertices: s from ``low(h)``, t from ``high(h)``."""
    q = spark.range(n).select(F.col("id").alias("qid"), lehmer(F.col("id"), 1).alias("h"), lehmer(F.col("id"), 2).alias("g"))
    return q.select("qid", low(F.col("h")).alias("s"), high(F.col("g")).alias("t"))


def _asked(spark, sf, kind):
    if kind == "rmat":
        return pairs(spark, QUERIES_ASKED, lambda h: h % (1 << SCALE), lambda g: g % (1 << SCALE))
    c, s = (views.table(spark, sf, t).count() for t in ("customer", "supplier"))
    return pairs(spark, QUERIES_ASKED, lambda h: h % c * 4, lambda g: g % s * 4 + 1)


def _ask_sql(kind):
    hashed = "((i * 2654435 + {salt}) % 2147483647) * 48271 % 2147483647"
    h, g = hashed.format(salt=1), hashed.format(salt=2)
    if kind == "rmat":
        s, t = f"({h}) % {1 << SCALE}", f"({g}) % {1 << SCALE}"
    else:
        s, t = f"({h}) % (SELECT count(*) FROM customer) * 4", f"({g}) % (SELECT count(*) FROM supplier) * 4 + 1"
    return f"""q AS (SELECT i AS qid, {s} AS s, {t} AS t FROM range({QUERIES_ASKED}) x(i))
SELECT qid, s, t, coalesce(a.c = b.c, s = t) AS connected FROM q LEFT JOIN cc a ON a.vid = s LEFT JOIN cc b ON b.vid = t"""


def _register():
    for kind, view in (("trade", WHOLE), ("rmat", RMAT)):
        def parts(spark, sf, kind=kind):
            return components(graph(spark, sf, kind).edges)

        def tree(spark, sf, kind=kind):
            return FO.build(graph(spark, sf, kind).arcs()).select("vid", "depth", "root", "parent")

        def linked(spark, sf, kind=kind):
            """A million find-root queries on the forest of the whole graph."""
            f = materialise(FO.build(graph(spark, sf, kind).arcs()).select("vid", "parent"), "forest")
            return FO.connected(f, _asked(spark, sf, kind)).select("qid", "s", "t", "connected")

        def two(spark, sf, kind=kind):
            g = graph(spark, sf, kind) if kind == "trade" else TemporalGraph(rmat_of(views.event_ids(spark, sf), SCALE))
            return T.two_paths(g.arcs())

        def spanning(spark, sf, kind=kind):
            """(w, n): edges of the minimum spanning forest by weight; labels are the weights of the recursive-matrix graph."""
            e = graph(spark, sf, kind).edges
            return minimum_spanning_forest(e.withColumn("w", F.col("lam")) if kind == "rmat" else e).groupBy("w").agg(F.count("*").alias("n"))

        area.add(f"WITH RECURSIVE {view}, {LABELS} SELECT vid, c AS component FROM cc", f"components_{kind}")(parts)
        area.add(f"""WITH RECURSIVE {view}, {LEVELS} SELECT l.vid, CAST(l.depth AS BIGINT) AS depth, l.root, min(p.vid) AS parent FROM lv l
LEFT JOIN arc a ON a.src = l.vid LEFT JOIN lv p ON p.vid = a.dst AND p.depth = l.depth - 1 GROUP BY l.vid, l.depth, l.root""", f"forest_{kind}")(tree)
        area.add(f"WITH RECURSIVE {view}, {LABELS}, {_ask_sql(kind)}", f"connected_million_{kind}")(linked)
        rows = "trade" if kind == "trade" else "rmat"
        both = f"both_ AS (SELECT src, dst, lam FROM {rows} UNION ALL SELECT dst, src, lam FROM {rows}{' WHERE src <> dst' if kind == 'rmat' else ''})"
        area.add(f"""WITH RECURSIVE {view if kind == 'trade' else rmat_sql(SCALE, EVENT_IDS)}, {both}, h AS (SELECT dst AS vid, lam, count(*) AS n FROM both_ GROUP BY ALL), o AS (SELECT src AS vid, lam, count(*) AS n FROM both_ GROUP BY ALL)
SELECT vid, CAST(sum(h.n * o.n) AS BIGINT) AS paths FROM h JOIN o USING (vid) WHERE h.lam < o.lam GROUP BY vid""", f"temporal_two_paths_{kind}")(two)
        weight = "w" if kind == "trade" else "lam"
        # a forest of the edges up to a weight has as many edges as vertices less components
        area.add(f"""WITH RECURSIVE {view}, e AS (SELECT src, dst, min({weight}) AS w FROM (SELECT src, dst, {weight} FROM {rows} UNION ALL SELECT dst, src, {weight} FROM {rows}) WHERE src <> dst GROUP BY ALL),
ws AS (SELECT DISTINCT w AS t FROM e), v AS (SELECT DISTINCT src AS vid FROM e),
cw(t, vid, c) USING KEY (t, vid) AS (SELECT t, vid, vid FROM ws, v
  UNION SELECT k.t, k.vid, min(n.c) FROM cw n JOIN e ON e.src = n.vid AND e.w <= n.t JOIN recurring.cw k ON k.vid = e.dst AND k.t = n.t WHERE n.c < k.c GROUP BY k.t, k.vid),
m AS (SELECT t, (SELECT count(*) FROM v) - count(DISTINCT c) AS edges FROM cw GROUP BY t)
SELECT w, n FROM (SELECT t AS w, CAST(edges - coalesce(lag(edges) OVER (ORDER BY t), 0) AS BIGINT) AS n FROM m) WHERE n > 0""", f"spanning_weights_{kind}")(spanning)


_register()


@area.add(f"WITH RECURSIVE {RMAT}, {LABELS}, {_ask_sql('rmat')}")
def connected_million_rmat_bfs(spark, sf):
    """The same million queries by traversal, a search per distinct source."""
    return TR.reachable_bfs(graph(spark, sf, "rmat").arcs(), _asked(spark, sf, "rmat")).select("qid", "s", "t", "connected")


def _search(where=""):
    return f"""hub AS (SELECT src AS vid FROM arc GROUP BY src ORDER BY count(*) DESC, src LIMIT 1),
walk AS (SELECT DISTINCT src, dst FROM (SELECT src, dst, lam FROM rmat UNION ALL SELECT dst, src, lam FROM rmat) {where}),
lv(vid, level) USING KEY (vid) AS (SELECT vid, 0 FROM hub UNION SELECT a.dst, min(l.level) + 1 FROM lv l JOIN walk a ON a.src = l.vid WHERE a.dst NOT IN (SELECT vid FROM recurring.lv) GROUP BY a.dst)
SELECT vid, CAST(level AS BIGINT) AS level FROM lv"""


def _hub(arcs):
    from dyngraph.queries.kernel import hub
    return hub(arcs.filter("src <> dst"))


@area.add(f"WITH RECURSIVE {RMAT}, {_search()}")
def bfs_rmat(spark, sf):
    arcs = graph(spark, sf, "rmat").arcs()
    return TR.bfs(arcs, _hub(arcs), symmetric=True, direction="auto").select("vid", F.col("level").cast("bigint").alias("level"))


@area.add(f"WITH RECURSIVE {RMAT}, {_search('WHERE lam > 20 AND lam < 70')}")
def bfs_rmat_filtered(spark, sf):
    arcs = graph(spark, sf, "rmat").arcs()
    return TR.bfs(arcs, _hub(arcs), where="lam > 20 and lam < 70", symmetric=True).select("vid", F.col("level").cast("bigint").alias("level"))


@area.add(f"WITH RECURSIVE {rmat_sql(12, EVENT_IDS)} SELECT src, dst, lam FROM rmat WHERE lam > 20 AND lam < 70")
def induced_rmat(spark, sf):
    return SG.induced_subgraph(rmat_of(views.event_ids(spark, sf), 12), 20, 70).select("src", "dst", "lam")


@area.add(f"""WITH RECURSIVE {RMAT}, s AS (SELECT src AS vid FROM (SELECT src FROM rmat UNION SELECT dst FROM rmat) ORDER BY ((vid * 2654435 + 7) % 2147483647) * 48271 % 2147483647, vid LIMIT 16),
met(root, vid, lam) USING KEY (root, vid) AS (SELECT vid, vid, CAST(-1 AS BIGINT) FROM s
  UNION SELECT n.root, n.vid, n.lam FROM (SELECT a.root, r.dst AS vid, min(r.lam) AS lam FROM met a JOIN rmat r ON r.src = a.vid AND r.lam > a.lam GROUP BY ALL) n
  LEFT JOIN recurring.met k ON k.root = n.root AND k.vid = n.vid WHERE k.lam IS NULL OR n.lam < k.lam)
SELECT root, vid, lam FROM met WHERE root <> vid""")
def temporal_earliest_rmat(spark, sf):
    """Earliest arrival over directed labelled edges from 16 sampled sources."""
    g = TemporalGraph(rmat(spark, SCALE, 10 << SCALE), directed=True)
    return TR.earliest_arrival(g.arcs(), sample_sources(g.vertex_ids(), 16))


@area.add()
def bc_temporal_rmat_sampled(spark, sf):
    """Temporal betweenness of a recursive-matrix graph from 256 sampled sources."""
    g = graph(spark, sf, "rmat")
    return temporal_betweenness(g.arcs(), g.vertex_ids(), sources=256).select("vid", F.round("score", 6).alias("score"))


QUERIES, ORACLE = area.queries, area.oracle
