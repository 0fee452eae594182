"""Relational surface around the graph tasks."""

from pyspark.sql import Window
from pyspark.sql import functions as F

from dyngraph.functions.registry import register
from dyngraph.operators.updates import from_events
from dyngraph.plans.durable import partitioned, scratch_path
from dyngraph.plans.skew import salted_count, salted_join
from dyngraph.plans.ordering import overlaps, rank_within
from dyngraph.queries.base import ENGAGE, MIX, TRADE, Area
from dyngraph.sources import io, views
from dyngraph.sources.rmat import lehmer

area = Area()


def _t(spark, sf, name):
    return views.table(spark, sf, name)


@area.add("SELECT l_suppkey, l_quantity FROM lineitem WHERE l_shipdate >= TIMESTAMP '1996-03-01' AND l_shipdate < TIMESTAMP '1996-04-01' AND l_quantity > 40")
def scan_edges(spark, sf):
    return _t(spark, sf, "lineitem").filter("l_shipdate >= timestamp_ntz'1996-03-01 00:00:00' and l_shipdate < timestamp_ntz'1996-04-01 00:00:00' and l_quantity > 40").select("l_suppkey", "l_quantity")


@area.add(f"WITH {TRADE}, f(form) AS (VALUES ('csv'), ('json'), ('orc'), ('text'), ('parquet')) SELECT form, count(*) AS n, CAST(sum(src * 3 + dst * 5 + lam + w) AS BIGINT) AS checksum FROM trade, f GROUP BY form")
def io_roundtrip(spark, sf):
    edges, out = views.trade(spark, sf), None
    for form in ("csv", "json", "orc", "text", "parquet"):
        path = scratch_path(spark, f"edges-{form}")
        io.write_edges(edges, path, form)
        row = io.read_edges(spark, path, form).agg(F.lit(form).alias("form"), F.count("*").alias("n"), F.sum(F.expr("src * 3 + dst * 5 + lam + w")).alias("checksum"))
        out = row if out is None else out.unionByName(row)
    return out


@area.add(f"WITH {TRADE} SELECT lam // 100 AS lam_bucket, count(*) AS n FROM trade WHERE lam >= 500 AND lam < 700 GROUP BY 1")
def sink_partitioned(spark, sf):
    path = scratch_path(spark, "by-label")
    io.write_edges(views.trade(spark, sf), path, label_bucket=100)
    return spark.read.parquet(path).filter("lam_bucket between 5 and 6").groupBy(F.col("lam_bucket").cast("bigint").alias("lam_bucket")).agg(F.count("*").alias("n"))


@area.add("SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events")
def parse_props(spark, sf):
    return _t(spark, sf, "events").select("event_id", views.item_of().alias("k"))


@area.add(f"WITH {TRADE} SELECT src AS a, dst AS b, lam FROM trade UNION ALL SELECT dst, src, lam FROM trade")
def project_arcs(spark, sf):
    ends = F.array(F.struct(F.col("src").alias("a"), F.col("dst").alias("b")), F.struct(F.col("dst").alias("a"), F.col("src").alias("b")))
    return views.trade(spark, sf).select(F.explode(ends).alias("e"), "lam").select("e.a", "e.b", "lam")


@area.add("SELECT event_id FROM events WHERE event_type IN ('click', 'view') AND value BETWEEN 10 AND 60 AND NOT (user_id = 3 OR props LIKE '%7%')")
def filter_predicates(spark, sf):
    c = F.col
    return _t(spark, sf, "events").filter(c("event_type").isin("click", "view") & c("value").between(10, 60) & ~((c("user_id") == 3) | c("props").like("%7%"))).select("event_id")


@area.add("SELECT c_custkey, regexp_extract(c_name, '([0-9]+)', 1) AS digits FROM customer WHERE regexp_matches(c_name, '[13579]$') AND c_mktsegment IS NOT NULL")
def filter_regex(spark, sf):
    return _t(spark, sf, "customer").filter(F.col("c_name").rlike("[13579]$") & F.col("c_mktsegment").isNotNull()).select("c_custkey", F.regexp_extract("c_name", "([0-9]+)", 1).alias("digits"))


@area.add("SELECT n_name, count(*) AS lines, CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS qty FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey GROUP BY n_name")
def join_trade(spark, sf):
    s = _t(spark, sf, "supplier").join(_t(spark, sf, "nation"), F.col("s_nationkey") == F.col("n_nationkey"))
    return _t(spark, sf, "lineitem").join(s, F.col("l_suppkey") == F.col("s_suppkey")).groupBy("n_name").agg(F.count("*").alias("lines"), F.sum(F.col("l_quantity").cast("bigint")).alias("qty"))


@area.add("SELECT l_suppkey, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY l_suppkey")
def join_hints(spark, sf):
    line, orders = _t(spark, sf, "lineitem").select("l_orderkey", "l_suppkey"), _t(spark, sf, "orders").select(F.col("o_orderkey").alias("l_orderkey"))
    return line.join(orders.hint("merge"), "l_orderkey").groupBy("l_suppkey").agg(F.count("*").alias("n"))


@area.add("SELECT o_orderkey, count(l_orderkey) AS n FROM orders LEFT JOIN lineitem ON l_orderkey = o_orderkey GROUP BY o_orderkey HAVING count(l_orderkey) = 0")
def join_degree0(spark, sf):
    return _t(spark, sf, "orders").join(_t(spark, sf, "lineitem"), F.col("l_orderkey") == F.col("o_orderkey"), "left").groupBy("o_orderkey").agg(F.count("l_orderkey").alias("n")).filter("n = 0")


@area.add("SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderpriority = '1-URGENT')")
def join_semi_urgent(spark, sf):
    urgent = _t(spark, sf, "orders").filter("o_orderpriority = '1-URGENT'")
    return _t(spark, sf, "customer").join(urgent, F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey")


@area.add("SELECT p_partkey FROM part WHERE p_partkey NOT IN (SELECT l_partkey FROM lineitem WHERE l_returnflag = 'R')")
def join_anti_returned(spark, sf):
    back = _t(spark, sf, "lineitem").filter("l_returnflag = 'R'").select(F.col("l_partkey").alias("p_partkey"))
    return _t(spark, sf, "part").join(back, "p_partkey", "left_anti").select("p_partkey")


@area.add("SELECT coalesce(c_nationkey, s_nationkey) AS nationkey, c.n AS customers, s.n AS suppliers FROM (SELECT c_nationkey, count(*) AS n FROM customer GROUP BY 1) c FULL JOIN (SELECT s_nationkey, count(*) AS n FROM supplier GROUP BY 1) s ON c_nationkey = s_nationkey")
def join_full_outer(spark, sf):
    c = _t(spark, sf, "customer").groupBy("c_nationkey").agg(F.count("*").alias("customers"))
    s = _t(spark, sf, "supplier").groupBy("s_nationkey").agg(F.count("*").alias("suppliers"))
    return c.join(s, F.col("c_nationkey") == F.col("s_nationkey"), "full_outer").select(F.coalesce("c_nationkey", "s_nationkey").alias("nationkey"), "customers", "suppliers")


@area.add(f"WITH {TRADE}, m AS (SELECT * FROM trade WHERE lam BETWEEN 425 AND 455) SELECT a.src AS u, a.dst AS v, b.src AS w FROM m a JOIN m b ON a.dst = b.dst AND b.lam > a.lam AND a.src <> b.src")
def join_increasing_pairs(spark, sf):
    m = views.trade(spark, sf, *views.MONTH)
    a, b = m.select(F.col("src").alias("u"), F.col("dst").alias("v"), F.col("lam").alias("la")), m.select(F.col("src").alias("w"), F.col("dst").alias("v2"), F.col("lam").alias("lb"))
    return a.join(b, (F.col("v") == F.col("v2")) & (F.col("lb") > F.col("la")) & (F.col("u") != F.col("w"))).select("u", "v", "w")


@area.add("""WITH l AS (SELECT user_id, min(event_id) AS born, max(event_id) AS gone FROM events WHERE event_type = 'error' GROUP BY user_id)
SELECT a.user_id AS a, b.user_id AS b FROM l a JOIN l b ON a.user_id < b.user_id AND a.born <= b.gone AND b.born <= a.gone""")
def join_lifetimes(spark, sf):
    l = _t(spark, sf, "events").filter("event_type = 'error'").groupBy("user_id").agg(F.min("event_id").alias("born"), F.max("event_id").alias("gone"))
    return overlaps(l, "user_id").select("a", "b")


@area.add("""SELECT p.event_id, c.event_id AS click FROM events p ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'click') c ON p.user_id = c.user_id AND p.ts >= c.ts WHERE p.event_type = 'purchase'""")
def join_asof_contact(spark, sf):
    """Latest earlier click of the buyer: one sorted pass over the union of both sides."""
    e = _t(spark, sf, "events").filter("event_type in ('click', 'purchase')")
    w = Window.partitionBy("user_id").orderBy("ts", F.when(F.col("event_type") == "click", 0).otherwise(1)).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return e.withColumn("click", F.last(F.when(F.col("event_type") == "click", F.col("event_id")), ignorenulls=True).over(w)).filter("event_type = 'purchase'").select("event_id", "click")


@area.add("SELECT o_custkey, o_orderkey FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderdate DESC, o_orderkey DESC) AS k FROM orders) WHERE k = 1")
def lateral_latest(spark, sf):
    """Latest order of every customer by a lateral subquery.

    The subquery picks the greatest (date, key) by an aggregate: the engine drops the sort of an ORDER BY ... LIMIT 1
    there and takes any order of the customer.  A null customer is one group, as in the SQL.
    """
    o = _t(spark, sf, "orders").select("o_custkey", "o_orderkey", "o_orderdate")
    return spark.sql("""SELECT c.o_custkey, l.o_orderkey FROM (SELECT DISTINCT o_custkey FROM {o}) c,
        LATERAL (SELECT max(struct(x.o_orderdate, x.o_orderkey)).o_orderkey AS o_orderkey FROM {o} x WHERE x.o_custkey <=> c.o_custkey) l""", o=o)


@area.add("SELECT o_custkey, max(o_orderdate) AS latest FROM orders GROUP BY o_custkey")
def agg_latest_by_struct(spark, sf):
    return _t(spark, sf, "orders").groupBy("o_custkey").agg(F.max_by("o_orderdate", F.struct("o_orderdate", "o_orderkey")).alias("latest"))


@area.add(f"WITH {TRADE}, n AS (SELECT count(*) AS n FROM trade JOIN supplier ON dst = s_suppkey * 4 + 1) SELECT hint, n FROM n, (VALUES ('broadcast'), ('merge'), ('shuffle_hash')) h(hint)")
def join_hints(spark, sf):
    """One join by three strategies; the hint names the side, the count is the same."""
    s = _t(spark, sf, "supplier").select((F.col("s_suppkey") * 4 + 1).alias("dst"))
    out = None
    for hint in ("broadcast", "merge", "shuffle_hash"):
        row = views.trade(spark, sf).join(s.hint(hint), "dst").agg(F.lit(hint).alias("hint"), F.count("*").alias("n"))
        out = row if out is None else out.unionByName(row)
    return out


@area.add(f"WITH {TRADE} SELECT src, count(*) AS n, CAST(sum(dst) AS BIGINT) AS dsts FROM trade GROUP BY src")
def sink_bucketed(spark, sf):
    """Edges written in buckets of src and read back; the aggregation needs no exchange."""
    e = partitioned(views.trade(spark, sf).select("src", "dst", "lam", "w"), "src", "bucketed")
    return e.groupBy("src").agg(F.count("*").alias("n"), F.sum("dst").alias("dsts"))


@area.add("""WITH h AS (SELECT event_type, event_id, ((event_id * 2654435 + 5) % 2147483647) * 48271 % 2147483647 % 1000 AS h FROM events)
SELECT event_type, event_id FROM h WHERE h < CASE event_type WHEN 'error' THEN 1000 WHEN 'purchase' THEN 500 ELSE 50 END""")
def sample_by_kind(spark, sf):
    """Stratified sample: all errors, half of the purchases, a twentieth of the rest, by a hash of the id."""
    share = F.when(F.col("event_type") == "error", 1000).when(F.col("event_type") == "purchase", 500).otherwise(50)
    return _t(spark, sf, "events").filter(lehmer(F.col("event_id"), 5) % 1000 < share).select("event_type", "event_id")


@area.add(f"WITH {TRADE} SELECT src, count(*) AS n, min(lam) AS lo, max(lam) AS hi, round(avg(w), 6) AS mean_w, round(stddev_samp(w), 6) AS sd_w, count(*) FILTER (w > 25) AS heavy FROM trade GROUP BY src")
def agg_degree(spark, sf):
    return views.trade(spark, sf).groupBy("src").agg(F.count("*").alias("n"), F.min("lam").alias("lo"), F.max("lam").alias("hi"), F.round(F.avg("w"), 6).alias("mean_w"),
                                                     F.round(F.stddev_samp("w"), 6).alias("sd_w"), F.count_if(F.col("w") > 25).alias("heavy"))


@area.add(f"WITH {TRADE} SELECT src, count(DISTINCT dst) AS neighbours, arg_max(dst, struct_pack(l := lam, d := dst)) AS latest FROM trade GROUP BY src")
def agg_neighbors(spark, sf):
    return views.trade(spark, sf).groupBy("src").agg(F.countDistinct("dst").alias("neighbours"), F.max_by("dst", F.struct("lam", "dst")).alias("latest"))


@area.add()
def agg_neighbors_approx(spark, sf):
    return views.trade(spark, sf).groupBy("src").agg(F.approx_count_distinct("dst").alias("neighbours"), F.percentile_approx("lam", 0.5).alias("median_lam"))


@area.add(f"WITH {MIX} SELECT op, dst % 3 AS grp, count(*) AS n FROM mix GROUP BY CUBE (op, dst % 3)")
def agg_cube_ops(spark, sf):
    m = from_events(views.engage(spark, sf)).select(F.col("op").cast("int").alias("op"), (F.col("dst") % 3).alias("grp"))
    return m.cube("op", "grp").agg(F.count("*").alias("n"))


@area.add(f"WITH {MIX} SELECT seq // 1000 AS batch, count(*) FILTER (op = 1) AS ins, count(*) FILTER (op = -1) AS del FROM mix GROUP BY 1")
def agg_pivot_ops(spark, sf):
    m = from_events(views.engage(spark, sf)).select(F.expr("seq div 1000").alias("batch"), F.when(F.col("op") == 1, "ins").otherwise("del").alias("kind"))
    return m.groupBy("batch").pivot("kind", ["ins", "del"]).agg(F.count(F.lit(1))).fillna(0)


@area.add("SELECT o_orderpriority, round(quantile_cont(o_totalprice, 0.5), 4) AS median, round(corr(o_totalprice, o_custkey), 6) AS r FROM orders GROUP BY 1")
def agg_percentile(spark, sf):
    return _t(spark, sf, "orders").groupBy("o_orderpriority").agg(F.round(F.percentile("o_totalprice", 0.5), 4).alias("median"), F.round(F.corr("o_totalprice", "o_custkey"), 6).alias("r"))


@area.add("SELECT event_type, count(*) AS n FROM events GROUP BY 1")
def agg_salted(spark, sf):
    return salted_count(_t(spark, sf, "events"), "event_type")


@area.add("SELECT e.event_type, count(*) AS n FROM events e JOIN (SELECT event_type, max(value) AS top FROM events GROUP BY 1) t ON e.event_type = t.event_type AND e.value <= t.top GROUP BY 1")
def join_salted(spark, sf):
    e = _t(spark, sf, "events").select("event_type", "value")
    top = e.groupBy("event_type").agg(F.max("value").alias("top"))
    return salted_join(e, top, "event_type").filter("value <= top").groupBy("event_type").agg(F.count("*").alias("n"))


@area.add(f"""WITH {TRADE}, d AS (SELECT src, count(*) AS deg FROM trade GROUP BY src) SELECT src, rank() OVER w AS rnk, dense_rank() OVER w AS dense, row_number() OVER (ORDER BY deg DESC, src) AS num,
CAST(ntile(4) OVER (ORDER BY deg DESC, src) AS BIGINT) AS quart, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM d WINDOW w AS (ORDER BY deg DESC)""")
def win_rank(spark, sf):
    """All rank functions of a whole table: classes of equal degree are ranked (a row each), vertices inside their class by ranges."""
    d = views.trade(spark, sf).groupBy("src").agg(F.count("*").alias("deg"))
    classes = d.groupBy("deg").agg(F.count("*").alias("n"))
    down = Window.orderBy(F.col("deg").desc())
    placed = classes.select(F.col("deg").alias("c"), "n", (F.sum("n").over(down) - F.col("n")).alias("before"), F.row_number().over(down).cast("bigint").alias("dense"))
    rows = rank_within(d, ["deg"], [], "nth", "src").join(placed, F.col("deg") == F.col("c")).crossJoin(d.agg(F.count("*").alias("all")))
    num = F.col("before") + F.col("nth") + 1
    few, more = F.expr("all div 4"), F.expr("all % 4")
    long = more * (few + 1)  # rows in the tiles that hold one more
    quart = F.when(F.col("num") <= long, F.floor((F.col("num") - 1) / (few + 1)) + 1).otherwise(more + F.floor((F.col("num") - 1 - long) / F.greatest(few, F.lit(1))) + 1)
    return rows.withColumn("num", num).select("src", (F.col("before") + 1).alias("rnk"), "dense", "num", quart.cast("bigint").alias("quart"),
                                              F.round(F.when(F.col("all") > 1, F.col("before") / (F.col("all") - 1)).otherwise(0.0), 6).alias("pr"), F.round((F.col("before") + F.col("n")) / F.col("all"), 6).alias("cd"))


@area.add("SELECT event_id, event_id - lag(event_id) OVER w AS gap, lead(event_id, 2) OVER w AS later, first_value(event_id) OVER w AS opening FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id)")
def win_lag_lead(spark, sf):
    w = Window.partitionBy("user_id").orderBy("event_id")
    return _t(spark, sf, "events").select("event_id", (F.col("event_id") - F.lag("event_id").over(w)).alias("gap"), F.lead("event_id", 2).over(w).alias("later"), F.first("event_id").over(w).alias("opening"))


@area.add("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS nth, min(event_id) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN 1 FOLLOWING AND UNBOUNDED FOLLOWING) AS next_id FROM events")
def win_running(spark, sf):
    w = Window.partitionBy("user_id").orderBy("event_id")
    return _t(spark, sf, "events").select("event_id", F.count("*").over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("nth"), F.min("event_id").over(w.rowsBetween(1, Window.unboundedFollowing)).alias("next_id"))


@area.add(f"WITH {ENGAGE} SELECT eid, count(*) OVER (PARTITION BY src ORDER BY lam RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS hour_n FROM engage")
def win_range(spark, sf):
    w = Window.partitionBy("src").orderBy("lam").rangeBetween(-3600, 0)
    return views.engage(spark, sf).select("eid", F.count("*").over(w).alias("hour_n"))


@area.add(f"WITH {TRADE} SELECT dst, count(*) AS deg FROM trade GROUP BY dst ORDER BY deg DESC, dst LIMIT 10")
def topk_hubs(spark, sf):
    return views.trade(spark, sf).groupBy("dst").agg(F.count("*").alias("deg")).orderBy(F.col("deg").desc(), "dst").limit(10)


@area.add("SELECT c_nationkey, c_custkey FROM (SELECT *, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS k FROM customer) WHERE k <= 3")
def topk_per_group(spark, sf):
    w = Window.partitionBy("c_nationkey").orderBy(F.col("c_acctbal").desc(), "c_custkey")
    return _t(spark, sf, "customer").withColumn("k", F.row_number().over(w)).filter("k <= 3").select("c_nationkey", "c_custkey")


@area.add(f"""WITH {TRADE}, a AS (SELECT src, dst FROM trade WHERE lam < 1000), b AS (SELECT src, dst FROM trade WHERE lam >= 1000)
SELECT 'intersect_all' AS op, count(*) AS n FROM (SELECT * FROM a INTERSECT ALL SELECT * FROM b) UNION ALL SELECT 'except_all', count(*) FROM (SELECT * FROM a EXCEPT ALL SELECT * FROM b)
UNION ALL SELECT 'intersect', count(*) FROM (SELECT * FROM a INTERSECT SELECT * FROM b) UNION ALL SELECT 'union', count(*) FROM (SELECT * FROM a UNION SELECT * FROM b)""")
def set_snapshots(spark, sf):
    t = views.trade(spark, sf).select("src", "dst", "lam")
    a, b = t.filter("lam < 1000").drop("lam"), t.filter("lam >= 1000").drop("lam")
    parts = [("intersect_all", a.intersectAll(b)), ("except_all", a.exceptAll(b)), ("intersect", a.intersect(b)), ("union", a.union(b).distinct())]
    out = None
    for name, rows in parts:
        row = rows.agg(F.lit(name).alias("op"), F.count("*").alias("n"))
        out = row if out is None else out.unionByName(row)
    return out


@area.add("SELECT page_id, regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1) AS host, CAST(length(url) AS INTEGER) AS size, upper(substr(url, 1, 5)) AS scheme, CAST(levenshtein(url, 'https://example.org/') AS INTEGER) AS far FROM pages")
def fn_host(spark, sf):
    return _t(spark, sf, "pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"), F.length("url").alias("size"), F.upper(F.substring("url", 1, 5)).alias("scheme"), F.levenshtein("url", F.lit("https://example.org/")).alias("far"))


@area.add("SELECT o_orderkey, CAST(date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS INTEGER) AS lam, CAST(year(o_orderdate) AS INTEGER) AS y, CAST(date_trunc('month', o_orderdate) AS DATE)::VARCHAR AS m, CAST(CAST(o_orderdate AS DATE) + 7 AS DATE)::VARCHAR AS week_later FROM orders")
def fn_labels(spark, sf):
    d = F.col("o_orderdate").cast("date")
    return _t(spark, sf, "orders").select("o_orderkey", F.date_diff(d, F.lit("1995-01-01").cast("date")).alias("lam"), F.year(d).alias("y"), F.trunc(d, "month").cast("string").alias("m"), F.date_add(d, 7).cast("string").alias("week_later"))


@area.add(f"WITH {TRADE}, g AS (SELECT src, list(DISTINCT dst) AS d FROM trade GROUP BY src) SELECT src, len(d)::INTEGER AS n, list_sum(list_filter(d, lambda x: x % 8 = 1))::BIGINT AS odd_sum, list_max(d) AS top FROM g")
def fn_slots(spark, sf):
    g = views.trade(spark, sf).groupBy("src").agg(F.array_sort(F.collect_set("dst")).alias("d"))
    picked = F.filter("d", lambda x: x % 8 == 1)
    return g.select("src", F.size("d").alias("n"), F.when(F.size(picked) > 0, F.aggregate(picked, F.lit(0).cast("bigint"), lambda a, x: a + x)).alias("odd_sum"), F.array_max("d").alias("top"))


@area.add("SELECT user_id, count(*) FILTER (event_type = 'click') AS clicks, count(DISTINCT event_type) AS kinds FROM events GROUP BY user_id")
def fn_map(spark, sf):
    per = _t(spark, sf, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    m = per.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return m.select("user_id", F.coalesce(F.try_element_at("m", F.lit("click")), F.lit(0)).alias("clicks"), F.size(F.map_keys("m")).cast("bigint").alias("kinds"))


@area.add(f"WITH {TRADE}, r AS (SELECT src, count(*) AS deg FROM trade GROUP BY src) SELECT src, '{{\"src\":' || src || ',\"deg\":' || deg || '}}' AS js FROM r")
def fn_json(spark, sf):
    return views.trade(spark, sf).groupBy("src").agg(F.count("*").alias("deg")).select("src", F.to_json(F.struct("src", "deg")).alias("js"))


@area.add("SELECT event_id, coalesce(nullif(event_type, 'view'), 'seen') AS kind, CASE WHEN value < 20 THEN 'low' WHEN value < 80 THEN 'mid' ELSE 'high' END AS band FROM events")
def fn_cond(spark, sf):
    v = F.col("value")
    return _t(spark, sf, "events").select("event_id", F.coalesce(F.nullif("event_type", F.lit("view")), F.lit("seen")).alias("kind"), F.when(v < 20, "low").when(v < 80, "mid").otherwise("high").alias("band"))


@area.add("SELECT event_id, ((event_id * 2654435 + 7) % 2147483647) * 48271 % 2147483647 AS mixed, user_id * 4 AS v FROM events")
def fn_sql_registered(spark, sf):
    register(spark)
    _t(spark, sf, "events").createOrReplaceTempView("events_for_functions")
    return spark.sql("SELECT event_id, mix31(event_id) AS mixed, vid(user_id, 0) AS v FROM events_for_functions")


@area.add("SELECT event_id % 97 AS bucket, bit_xor(event_id) AS x, CAST(sum(event_id & 255) AS BIGINT) AS low, max(event_id << 3) AS shifted FROM events GROUP BY 1")
def fn_math(spark, sf):
    return _t(spark, sf, "events").groupBy((F.col("event_id") % 97).alias("bucket")).agg(
        F.bit_xor("event_id").alias("x"), F.sum(F.col("event_id").bitwiseAND(255)).alias("low"), F.max(F.shiftleft("event_id", 3)).alias("shifted"))


QUERIES, ORACLE = area.queries, area.oracle
