"""Adjacency stores: builds, deletes, routes, set operations, cost counters."""

from pyspark.sql import functions as F

from dyngraph.operators import compress, cost, stores
from dyngraph.operators.stores import STORES, inserts_of
from dyngraph.plans.durable import materialise
from dyngraph.queries.base import MIX, TRADE, Area
from dyngraph.queries.update import mix
from dyngraph.sources import views
from dyngraph.sources.rmat import lehmer, rmat

area = Area()
NUMBERED = """t AS (SELECT *, row_number() OVER (PARTITION BY src, dst ORDER BY l_shipdate, l_orderkey, l_linenumber, l_partkey, l_suppkey) AS j,
  row_number() OVER (PARTITION BY src ORDER BY l_shipdate, l_orderkey, l_linenumber, l_partkey, l_suppkey) AS at,
  ((l_orderkey * 64 + l_linenumber * 8 + l_partkey % 8) * 2654435 % 2147483647) * 48271 % 2147483647 % 1000 < 75 AS hit FROM trade)"""
LIVE = "live AS (SELECT *, j > (count(*) FILTER (hit) OVER (PARTITION BY src, dst)) AS live FROM t)"


def summary(store):
    """Slots and live neighbours of every vertex with a checksum of what is alive, read from the store's own lists."""
    alive = F.when(F.col("live"), F.col("dst") * 31 + F.col("lam") * 17 + F.col("w"))
    return store.flat().groupBy("src").agg(F.count("*").alias("slots"), F.count_if("live").alias("live"), F.coalesce(F.sum(alive), F.lit(0)).alias("checksum"))


def deletes_of(edges):
    """7.5 % of the edges, drawn by an integer hash, as deletes of their pairs after the build."""
    e = F.col("eid")
    drawn = lehmer(e["l_orderkey"] * 64 + e["l_linenumber"] * 8 + e["l_partkey"] % 8) % 1000 < 75
    last = F.struct(F.lit("9999-12-31").cast("timestamp_ntz").alias("l_shipdate"), *[e[c].alias(c) for c in ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey")])
    return edges.filter(drawn).select(last.alias("seq"), F.lit(-1).cast("tinyint").alias("op"), "src", "dst", "lam", "w")


LADDER = "CASE " + " ".join(f"WHEN {{c}} * {1 << r} >= deg THEN {r}" for r in range(24)) + " END"
DEG = "d AS (SELECT src, count(*) AS deg FROM trade GROUP BY src)"
BUILD = f"WITH {TRADE} SELECT src, count(*) AS slots, count(*) AS live, CAST(sum(dst * 31 + lam * 17 + w) AS BIGINT) AS checksum FROM trade GROUP BY src"
SUMS = "count(*) FILTER (live) AS live, CAST(coalesce(sum(dst * 31 + lam * 17 + w) FILTER (live), 0) AS BIGINT) AS checksum"
GONE = f"WITH {TRADE}, {NUMBERED}, {LIVE} SELECT src, {{slots}} AS slots, {SUMS} FROM live GROUP BY src {{having}}"
TREE_SLOTS = dict(slots="count(*) FILTER (live)", having="HAVING count(*) FILTER (live) > 0")
# a vertex above the threshold after the build is a tree, which keeps no dead slots
HYBRID_SLOTS = dict(slots="CASE WHEN count(*) > 32 THEN count(*) FILTER (live) ELSE count(*) END", having="HAVING NOT (count(*) > 32 AND count(*) FILTER (live) = 0)")
MIXED = f"""WITH {MIX}, q AS (SELECT src, dst, list(struct_pack(op := op, seq := seq) ORDER BY seq) AS ops FROM mix GROUP BY src, dst),
sim AS (SELECT src, list_reduce(list_prepend(CAST([] AS BIGINT[]), list_transform(ops, lambda o: [CASE WHEN o.op = 1 THEN o.seq ELSE CAST(-1 AS BIGINT) END])),
  lambda held, o: CASE WHEN o[1] >= 0 THEN list_append(held, o[1]) ELSE held[2:] END) AS held FROM q)
SELECT src, CAST(sum(len(held)) AS BIGINT) AS live, CAST(sum(list_sum(held)) AS BIGINT) AS seqs FROM sim WHERE len(held) > 0 GROUP BY src"""


def _register():
    for kind, make in STORES.items():
        def build(spark, sf, make=make):
            return summary(make().build(inserts_of(views.trade(spark, sf))))

        def delete(spark, sf, make=make):
            edges = views.trade(spark, sf)
            return summary(make().build(inserts_of(edges)).save("store").apply(deletes_of(edges)))

        def mixed(spark, sf, make=make):
            """The stream of three inserts to a delete in four batches, each on the store that the last one left."""
            ops = materialise(mix(spark, sf), "mix")
            last = ops.agg(F.max("seq")).first()[0]
            store, cuts = make(order="seq"), [last * i // 4 for i in range(1, 4)]
            for lo, hi in zip([-1, *cuts], [*cuts, last]):
                store = store.apply(ops.filter(F.col("seq").between(lo + 1, hi))).save("store")
            return store.edges().groupBy("src").agg(F.count("*").alias("live"), F.sum("seq").alias("seqs"))

        area.add(BUILD, f"store_{kind}_build")(build)
        form = {"tree": TREE_SLOTS, "hybrid": HYBRID_SLOTS}.get(kind, dict(slots="count(*)", having=""))
        area.add(GONE.format(**form), f"store_{kind}_delete")(delete)
        area.add(MIXED, f"store_{kind}_mix")(mixed)


_register()


@area.add(f"WITH {TRADE} SELECT src, count(*) AS used, CAST(sum(dst) AS BIGINT) AS dsts, first(dst ORDER BY l_shipdate, l_orderkey, l_linenumber, l_partkey, l_suppkey) AS first_dst FROM trade GROUP BY src")
def store_array_layout(spark, sf):
    """Segments of slots in insertion order."""
    rows = stores.ArrayStore().build(inserts_of(views.trade(spark, sf))).layout()
    return rows.groupBy("src").agg(F.sum("used").alias("used"), F.sum(F.aggregate(F.transform("slots", lambda s: s["dst"]), F.lit(0).cast("bigint"), lambda a, b: a + b)).alias("dsts"),
                                   F.min_by(F.col("slots")[0]["dst"], "seg").alias("first_dst"))


@area.add(f"WITH {TRADE} SELECT src, count(*) AS n, CAST(sum(dst) AS BIGINT) AS dsts FROM trade GROUP BY src")
def store_edge_sharded_merge(spark, sf):
    """Pieces of hubs put together again, by segments."""
    rows = stores.EdgeShardedStore().build(inserts_of(views.trade(spark, sf))).merge()
    each = F.aggregate(F.transform("slots", lambda s: s["dst"]), F.lit(0).cast("bigint"), lambda a, b: a + b)
    return rows.groupBy("src").agg(F.sum("used").cast("bigint").alias("n"), F.sum(each).alias("dsts"))


@area.add(f"""WITH {TRADE}, d AS (SELECT src, count(*) AS n FROM trade GROUP BY src) SELECT src, coalesce(CAST(sum(n) OVER (ORDER BY src ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS BIGINT), 0) AS start, n AS size FROM d""")
def store_presized_index(spark, sf):
    """First address and size of every vertex in the slab, counted before anything is placed."""
    return stores.PresizedStore().build(inserts_of(views.trade(spark, sf))).index.select("src", "start", "size")


@area.add(f"""WITH {TRADE}, {DEG}, s AS (SELECT src, 2 * deg AS deg FROM d) SELECT src, deg, CASE WHEN deg > 32 THEN 'tree' ELSE 'array' END AS form FROM s""")
def store_hybrid_regrown(spark, sf):
    """Forms after every edge was inserted twice, in two batches: arrays that grew past the threshold are trees."""
    edges = views.trade(spark, sf)
    store = stores.HybridStore().build(inserts_of(edges)).save("store").apply(inserts_of(edges))
    return store.routes().select(F.col("vid").alias("src"), "deg", "form")


@area.add()
def store_work(spark, sf):
    """(graph, phase, store, updates, touched): slots written, copied and scanned, or nodes visited, by the inserts and then the deletes.

    On the trade graph and on a recursive-matrix graph of 2**12 vertices with ten edges a vertex.
    """
    e = rmat(spark, 12, 10 << 12)
    drawn = e.filter(lehmer(F.col("eid"), 3) % 1000 < 75).select((F.col("eid") + (1 << 40)).alias("seq"), F.lit(-1).cast("tinyint").alias("op"), "src", "dst", "lam", "w")
    t = views.trade(spark, sf)
    graphs = {"rmat": (inserts_of(e), drawn, "seq"), "trade": (inserts_of(t), deletes_of(t), "lam")}
    out = None
    for name, (ins, dels, order) in graphs.items():
        rows = cost.store_work(ins, dels, order).select(F.lit(name).alias("graph"), "phase", "store", "updates", "touched")
        out = rows if out is None else out.unionByName(rows)
    return out


@area.add(BUILD)
def store_vertex_sharded_read_all(spark, sf):
    return summary(stores.VertexShardedStore(read_all=True).build(inserts_of(views.trade(spark, sf))))


@area.add(f"WITH {TRADE} SELECT src AS vid, count(*) AS deg, CASE WHEN count(*) > 32 THEN 'tree' ELSE 'array' END AS form FROM trade GROUP BY src")
def store_hybrid_routes(spark, sf):
    return stores.HybridStore().build(inserts_of(views.trade(spark, sf))).routes()


@area.add(f"""WITH {MIX}, r AS (SELECT *, sum(op) OVER (PARTITION BY src, dst ORDER BY seq) AS s FROM mix),
a AS (SELECT *, s - least(0, min(s) OVER (PARTITION BY src, dst ORDER BY seq)) AS alive FROM r),
d AS (SELECT src, seq // 500 AS batch, alive - coalesce(lag(alive) OVER (PARTITION BY src, dst ORDER BY seq), 0) AS delta FROM a),
b AS (SELECT src, batch, sum(sum(delta)) OVER (PARTITION BY src ORDER BY batch) AS deg FROM d GROUP BY src, batch),
n AS (SELECT *, (SELECT max(b2.batch) FROM b b2 WHERE b2.src = b.src AND b2.batch <= b.batch AND (b2.deg > 32 OR b2.deg <= 16)) AS told FROM b),
f AS (SELECT n.src, n.batch, CASE WHEN o.deg > 32 THEN 'tree' ELSE 'array' END AS form FROM n LEFT JOIN b o ON o.src = n.src AND o.batch = n.told),
g AS (SELECT *, coalesce(lag(form) OVER (PARTITION BY src ORDER BY batch), 'array') AS was FROM f)
SELECT src AS vid, batch, was AS from_form, form AS to_form FROM g WHERE was <> form""")
def store_hybrid_migrations(spark, sf):
    return stores.HybridStore().migrations(mix(spark, sf), 500)


@area.add(f"""WITH {TRADE}, a AS (SELECT DISTINCT src, dst FROM trade WHERE lam BETWEEN 425 AND 455), b AS (SELECT DISTINCT src, dst FROM trade WHERE lam BETWEEN 440 AND 500)
SELECT 'union' AS op, src, dst FROM (SELECT * FROM a UNION SELECT * FROM b) UNION ALL SELECT 'intersect', src, dst FROM (SELECT * FROM a INTERSECT SELECT * FROM b)
UNION ALL SELECT 'difference', src, dst FROM (SELECT * FROM a EXCEPT SELECT * FROM b)""")
def store_tree_setops(spark, sf):
    a = stores.TreeStore().build(inserts_of(views.trade(spark, sf, 425, 455)))
    b = stores.TreeStore().build(inserts_of(views.trade(spark, sf, 440, 500)))
    parts = [("union", a.union(b)), ("intersect", a.intersect(b)), ("difference", a.difference(b))]
    out = None
    for name, rows in parts:
        rows = rows.select(F.lit(name).alias("op"), "src", "dst")
        out = rows if out is None else out.unionByName(rows)
    return out


@area.add(f"WITH {TRADE}, d AS (SELECT src AS vid, count(*) AS deg FROM trade GROUP BY src) SELECT vid, CAST(coalesce(sum(deg) OVER (ORDER BY vid ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS start, deg FROM d")
def store_csr(spark, sf):
    return stores.csr(views.trade(spark, sf)).select("vid", "start", "deg")


def _ladder(policies):
    return f"""WITH {TRADE}, {DEG}, p(policy, cap0) AS (VALUES {policies}),
r AS (SELECT policy, cap0, deg, {LADDER.format(c='cap0')} AS r FROM d, p)
SELECT policy, CAST(cap0 AS BIGINT) AS cap0, count(*) AS vertices, CAST(sum(r) AS BIGINT) AS resizes, CAST(sum(cap0 * ((1 << r) - 1)) AS BIGINT) AS copied,
CAST(sum(cap0 * (1 << r)) AS BIGINT) AS capacity FROM r GROUP BY ALL"""


@area.add(_ladder("('fixed16', 16)"))
def cost_resizes_fixed16(spark, sf):
    return cost.capacity_summary(views.trade(spark, sf), {"fixed16": 16})


@area.add(_ladder("('average', greatest(1, (SELECT 2 * count(*) // count(DISTINCT src) FROM trade)))"))
def cost_resizes_avg(spark, sf):
    edges = views.trade(spark, sf)
    return cost.capacity_summary(edges, {"average": cost.average_start(edges)})


@area.add(_ladder("('c1', 1), ('c4', 4), ('c16', 16), ('c64', 64), ('c256', 256)"))
def cost_capacity_sweep(spark, sf):
    return cost.capacity_summary(views.trade(spark, sf), {f"c{c}": c for c in (1, 4, 16, 64, 256)})


@area.add(f"""WITH {TRADE}, {DEG}, r AS (SELECT deg, CAST(deg AS BIGINT) AS cap FROM d) SELECT count(*) AS vertices, CAST(0 AS BIGINT) AS resizes, CAST(sum(cap) AS BIGINT) AS capacity FROM r""")
def cost_presized(spark, sf):
    return cost.degrees(views.trade(spark, sf)).agg(F.count("*").alias("vertices"), F.lit(0).cast("bigint").alias("resizes"), F.sum("deg").alias("capacity"))


@area.add(f"""WITH {TRADE}, {NUMBERED}, dl AS (SELECT src, dst, row_number() OVER (PARTITION BY src, dst ORDER BY l_orderkey) AS j FROM t WHERE hit)
SELECT dl.src, count(*) AS deletes, CAST(0 AS BIGINT) AS noops, CAST(sum(t.at) AS BIGINT) AS scanned FROM dl JOIN t USING (src, dst, j) GROUP BY dl.src""")
def cost_delete_scan(spark, sf):
    edges = views.trade(spark, sf)
    return cost.delete_scans(inserts_of(edges), deletes_of(edges))


@area.add(f"""WITH {TRADE}, n AS (SELECT src, dst, lam, row_number() OVER (PARTITION BY src ORDER BY dst, lam) AS pos,
  (((dst * 4099 + lam) * 2654435 + 7) % 2147483647) * 48271 % 2147483647 AS prio FROM trade),
g AS (SELECT src, list(struct_pack(p := prio, a := -pos) ORDER BY pos) AS ps FROM n GROUP BY src),
x AS (SELECT src, ps, unnest(range(1, len(ps) + 1)) AS i FROM g),
y AS (SELECT src, ps, i, unnest(range(1, len(ps) + 1)) AS j FROM x),
dep AS (SELECT src, i, count(*) FILTER (i <> j AND ps[j] = list_max(ps[least(i, j):greatest(i, j)])) AS depth FROM y GROUP BY src, i)
SELECT src, count(*) AS deg, max(depth) AS max_depth, CAST(sum(depth) AS BIGINT) AS sum_depth FROM dep GROUP BY src""")
def cost_tree_depth(spark, sf):
    return cost.tree_depths(inserts_of(views.trade(spark, sf))).groupBy("src").agg(F.count("*").alias("deg"), F.max("depth").alias("max_depth"), F.sum("depth").alias("sum_depth"))


@area.add(f"""WITH {TRADE}, {DEG}, p(threshold) AS (VALUES (8), (16), (32), (64), (128)),
x AS (SELECT threshold, deg, deg <= threshold AS low, CAST(length(bin(deg)) AS BIGINT) AS lg FROM d, p)
SELECT CAST(threshold AS BIGINT) AS threshold, count(*) FILTER (low) AS low, count(*) FILTER (NOT low) AS high,
CAST(sum(CASE WHEN low THEN deg * ((deg + 1) // 2) ELSE deg * lg END) AS BIGINT) AS delete_cost, CAST(sum(CASE WHEN low THEN deg ELSE deg * lg END) AS BIGINT) AS insert_cost FROM x GROUP BY threshold""")
def cost_hybrid_sweep(spark, sf):
    return cost.hybrid_cost(views.trade(spark, sf), [8, 16, 32, 64, 128])


@area.add(f"""WITH {TRADE}, {DEG}, c AS (SELECT deg, 16 * (1 << {LADDER.format(c='16')}) AS cap FROM d)
SELECT CAST(size AS BIGINT) AS chunk, CAST(ceil(sum(cap) / size) AS BIGINT) AS chunks, CAST(ceil(sum(cap) / size) * size - sum(cap) AS BIGINT) AS spare FROM c, (VALUES (1024), (4096), (16384)) s(size) GROUP BY size""")
def cost_chunks(spark, sf):
    return cost.chunks(views.trade(spark, sf), [1024, 4096, 16384])


@area.add(f"""WITH {TRADE}, {DEG}, x AS (SELECT deg, CAST(length(bin(deg)) AS BIGINT) AS lg FROM d)
SELECT CAST(sum(deg * lg) AS BIGINT) AS balanced_visits, max(lg) AS balanced_height, CAST(sum(deg * ((deg + 1) // 2)) AS BIGINT) AS array_scans FROM x""")
def cost_balanced(spark, sf):
    return cost.balanced(views.trade(spark, sf))


@area.add(f"WITH {MIX}, c AS (SELECT count(*) AS k FROM mix) SELECT CAST(w AS BIGINT) AS workers, CAST(w * k AS BIGINT) AS reads FROM c, (VALUES (1), (2), (4), (8), (64)) p(w)")
def cost_read_all(spark, sf):
    k = mix(spark, sf).agg(F.count("*").alias("k"))
    grid = F.explode(F.array(*[F.lit(w).cast("bigint") for w in (1, 2, 4, 8, 64)])).alias("workers")
    return k.select("k", grid).select("workers", (F.col("workers") * F.col("k")).alias("reads"))


@area.add(f"WITH {MIX}, p AS (SELECT seq // 1000 AS batch, src, count(*) AS n FROM mix GROUP BY ALL) SELECT batch, CAST(sum(n) AS BIGINT) AS n, count(*) AS vertices, max(n) AS most FROM p GROUP BY batch")
def cost_imbalance(spark, sf):
    return cost.imbalance(mix(spark, sf), 1000)


@area.add(f"""WITH {TRADE}, {DEG}, c AS (SELECT deg, 16 * (1 << {LADDER.format(c='16')}) AS cap FROM d)
SELECT 'array' AS store, CAST(sum(cap) * 16 AS BIGINT) AS bytes FROM c UNION ALL SELECT 'presized', CAST(sum(deg) * 16 AS BIGINT) FROM c UNION ALL SELECT 'tree', CAST(sum(deg) * 48 AS BIGINT) FROM c
UNION ALL SELECT 'balanced', CAST(sum(deg) * 40 AS BIGINT) FROM c UNION ALL SELECT 'hybrid', CAST(sum(CASE WHEN deg <= 32 THEN cap * 16 ELSE deg * 48 END) AS BIGINT) FROM c""")
def cost_footprint(spark, sf):
    return cost.footprint(views.trade(spark, sf))


@area.add(f"""WITH {TRADE}, u AS (SELECT DISTINCT src, dst FROM trade), g AS (SELECT src, dst - coalesce(lag(dst) OVER (PARTITION BY src ORDER BY dst), 0) AS gap FROM u)
SELECT src, count(*) AS n, CAST(sum(8 * CASE WHEN gap < 128 THEN 1 WHEN gap < 16384 THEN 2 WHEN gap < 2097152 THEN 3 ELSE 4 END) AS BIGINT) AS bits FROM g GROUP BY src""")
def compress_gaps(spark, sf):
    return compress.gap_encode(views.trade(spark, sf))


@area.add(f"""WITH {TRADE}, u AS (SELECT DISTINCT src, dst FROM trade), s AS (SELECT u.* FROM u ANTI JOIN u v ON u.src = v.src AND v.dst = u.dst - 4),
e AS (SELECT u.* FROM u ANTI JOIN u v ON u.src = v.src AND v.dst = u.dst + 4)
SELECT s.src, s.dst AS first, CAST((min(e.dst) - s.dst) // 4 + 1 AS BIGINT) AS length FROM s JOIN e ON e.src = s.src AND e.dst >= s.dst GROUP BY s.src, s.dst""")
def compress_runs(spark, sf):
    return compress.interval_runs(views.trade(spark, sf), 4)


@area.add("""WITH e AS (SELECT DISTINCT user_id AS src, CAST(json_extract(props, '$.k') AS BIGINT) % 3 AS dst FROM events), l AS (SELECT src, list(dst ORDER BY dst) AS ds FROM e GROUP BY src)
SELECT l.src, (SELECT min(m.src) FROM l m WHERE m.ds = l.ds) AS reference, len(l.ds) AS n FROM l WHERE l.src <> (SELECT min(m.src) FROM l m WHERE m.ds = l.ds)""")
def compress_reference(spark, sf):
    e = views.table(spark, sf, "events").select(F.col("user_id").alias("src"), (views.item_of() % 3).alias("dst"))
    return compress.reference_lists(e)


@area.add(f"""WITH {TRADE}, x AS (SELECT src AS v FROM trade UNION ALL SELECT dst FROM trade), r AS (SELECT v, row_number() OVER (ORDER BY count(*) DESC, v) - 1 AS rank FROM x GROUP BY v)
SELECT a.rank AS src, b.rank AS dst FROM trade JOIN r a ON a.v = src JOIN r b ON b.v = dst""")
def compress_reorder(spark, sf):
    return compress.reorder(views.trade(spark, sf))


QUERIES, ORACLE = area.queries, area.oracle
