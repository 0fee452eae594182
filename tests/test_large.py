"""What larger tables met: limits, paths through the driver, searches repeated for every source."""

import datetime
import random
from fractions import Fraction

import duckdb

from dyngraph.model import TemporalGraph
from dyngraph.operators import centrality, forest, temporal, traverse
from dyngraph.plans import durable
from dyngraph.plans.ordering import overlaps
from dyngraph.queries import collect


def test_overlaps_are_each_pair_once_and_no_other(spark):
    rng = random.Random(4)
    spans = {k: (lo := rng.randrange(-40, 300), lo + rng.choice((0, 0, 1, 5, 64, 700))) for k in range(90)} | {90: (7, 7), 91: (7, 7), 92: (8, 8)}
    df = spark.createDataFrame([(k, *v) for k, v in spans.items()], "k bigint, born bigint, gone bigint")
    pairs = overlaps(df, "k")
    want = sorted((a, b) for a in spans for b in spans if a < b and spans[a][0] <= spans[b][1] and spans[b][0] <= spans[a][1])
    assert sorted(map(tuple, pairs.collect())) == want
    plan = pairs._jdf.queryExecution().executedPlan().toString()
    assert "SortMergeJoin" in plan and "BroadcastHashJoin" not in plan


def test_recursive_sql_has_no_limit_of_rows_or_rounds(spark):
    row_limit = "spark.sql.cteRecursionRowLimit"
    before = spark.conf.get(row_limit)
    spark.conf.set(row_limit, "50")
    try:
        f = spark.createDataFrame([(0, None), *((i, i - 1) for i in range(1, 115))], "vid bigint, parent bigint")
        asked = f.filter("vid > 100")
        assert {tuple(r) for r in forest.find_root(f, asked, "sql").collect()} == {(i, 0, i) for i in range(101, 115)}
        assert spark.conf.get(row_limit) == "50"
    finally:
        spark.conf.set(row_limit, before)


def test_hub_split_sends_no_large_side_through_the_driver(spark):
    rng = random.Random(6)
    arcs = spark.createDataFrame([(i % 7 if i < 300 else rng.randrange(90), rng.randrange(90)) for i in range(500)], "src bigint, dst bigint").distinct()
    front = spark.createDataFrame([(r, v) for r in range(3) for v in range(90)], "root bigint, vid bigint")
    met = traverse.salted_step(front, traverse.split_hubs(arcs, 20, 4), 4, traverse.BIG + 1)
    assert "Broadcast" not in met._jdf.queryExecution().executedPlan().toString()
    want = front.join(arcs, front["vid"] == arcs["src"]).select("root", "vid", "dst")
    assert sorted(map(tuple, met.collect())) == sorted(map(tuple, want.collect()))


def test_one_search_for_all_sources_equals_forest_connectivity(spark):
    rng = random.Random(9)
    for m in (0, 18, 45):
        edges = [(rng.randrange(40), rng.randrange(40)) for _ in range(m)] + ([(i, i + 1) for i in range(50, 62)] if m else [])
        arcs = spark.createDataFrame([*edges, *((b, a) for a, b in edges)], "src bigint, dst bigint")
        pairs = spark.createDataFrame([(i, rng.randrange(64), rng.randrange(64)) for i in range(80)] + [(80, 50, 62), (81, None, 3), (82, 3, None)], "qid bigint, s bigint, t bigint")
        one, each = (({r.qid: r.connected for r in traverse.reachable_bfs(arcs, pairs, symmetric=how).collect()}) for how in (True, False))
        assert one == each and len(one) == 83


def matching(spark, n):
    """n edges without a common vertex."""
    return TemporalGraph(spark.range(n).selectExpr("id * 2 as src", "id * 2 + 1 as dst", "id % 9 as lam", "1L as w", "id as eid"))


def test_exact_scores_of_more_than_a_hundred_thousand_vertices(spark):
    g = matching(spark, 50_001)
    rows = centrality.closeness(g.arcs(), g.vertex_ids()).filter("reached = 1 and total = 1 and score = 1").count()
    assert rows == 100_002


def test_temporal_paths_from_more_than_a_hundred_thousand_sources(spark):
    g = matching(spark, 50_001)
    assert temporal.temporal_sssp(g.arcs(), g.vertex_ids()).filter("hops = 1 and sigma = 1").count() == 100_002


def chain(spark, folder, n):
    """Tables whose trade graph is one path of n arcs, all in the first week of March 1996."""
    start = datetime.datetime(1996, 3, 1)
    rows = [(i, (i + 1) // 2, i // 2, start + datetime.timedelta(days=6 if i % 2 else 5)) for i in range(n)]
    spark.createDataFrame([(i, c) for i, c, _, _ in rows], "o_orderkey bigint, o_custkey bigint").write.parquet(f"{folder}/orders.parquet")
    spark.createDataFrame([(i, 0, s, 1, 1.0, day) for i, _, s, day in rows], "l_orderkey bigint, l_partkey bigint, l_suppkey bigint, l_linenumber int, l_quantity double, "
                          "l_shipdate timestamp_ntz").write.parquet(f"{folder}/lineitem.parquet")
    return str(folder)


def same_as_sql(spark, folder, name):
    con = duckdb.connect()
    for table in ("orders", "lineitem"):
        con.execute(f"CREATE VIEW {table} AS SELECT * FROM '{folder}/{table}.parquet/*.parquet'")
    queries, sql = collect()
    found = queries[name](spark, folder)
    want = con.execute(f"SELECT {', '.join(found.columns)} FROM ({sql[name]})").fetchall()
    assert want and sorted(map(tuple, found.collect())) == sorted(want)


def test_nondecreasing_paths_are_counted_exactly(spark, tmp_path):
    """300,001 parallel arcs a step: the number of paths of three arcs is odd and above 2**53, where doubles skip odd numbers."""
    n, folder = 300_001, str(tmp_path / "t")
    spark.createDataFrame([(0, 0), (1, 1)], "o_orderkey bigint, o_custkey bigint").write.parquet(f"{folder}/orders.parquet")
    spark.range(3 * n).selectExpr("(id % 3 + 1) div 2 as l_orderkey", "0L as l_partkey", "id % 3 div 2 as l_suppkey", "cast(id as int) as l_linenumber", "1.0D as l_quantity",
                                  "timestamp_ntz'1996-03-05 00:00:00' as l_shipdate").write.parquet(f"{folder}/lineitem.parquet")
    found = collect()[0]["temporal_hops_nondecreasing"](spark, folder)
    assert sorted((r.hops, r.sigma) for r in found.collect()) == [(1, n)] * 6 + [(2, n ** 2)] * 4 + [(3, n ** 3)] * 2


def test_range_rule_goes_as_far_as_its_sql(spark, tmp_path):
    same_as_sql(spark, chain(spark, tmp_path / "t", 30), "temporal_hops_range_rule")


def test_diameter_goes_as_far_as_its_sql(spark, tmp_path):
    same_as_sql(spark, chain(spark, tmp_path / "t", 40), "diameter_estimate")


def test_latest_order_is_picked_by_its_date_and_nulls_are_a_customer(spark, tmp_path):
    day = lambda n: datetime.datetime(1996, 1, 1) + datetime.timedelta(days=n)
    rng = random.Random(2)
    rows = [(i, rng.randrange(40) or None, day(rng.randrange(30))) for i in range(600)]
    spark.createDataFrame(rows, "o_orderkey bigint, o_custkey bigint, o_orderdate timestamp_ntz").repartition(5).write.parquet(f"{tmp_path}/orders.parquet")
    found = collect()[0]["lateral_latest"](spark, str(tmp_path))
    assert "row_number" not in found._jdf.queryExecution().optimizedPlan().toString()
    want = {}
    for key, customer, at in rows:
        want[customer] = max(want.get(customer, (at, key)), (at, key))
    assert {r.o_custkey: r.o_orderkey for r in found.collect()} == {c: key for c, (_, key) in want.items()}


def test_recursive_matrix_queries_draw_an_edge_per_event(spark, tmp_path):
    spark.range(5, 305).selectExpr("id * 3 as event_id").write.parquet(f"{tmp_path}/events.parquet")
    queries, sql = collect()
    con = duckdb.connect()
    con.execute(f"CREATE VIEW events AS SELECT * FROM '{tmp_path}/events.parquet/*.parquet'")
    for name in ("gen_rmat", "gen_rmat_degrees", "gen_rmat_quadrants", "induced_rmat", "temporal_two_paths_rmat"):
        found = queries[name](spark, str(tmp_path))
        want = con.execute(f"SELECT {', '.join(found.columns)} FROM ({sql[name]})").fetchall()
        assert want and sorted(map(tuple, found.collect())) == sorted(want), name
    assert queries["gen_rmat"](spark, str(tmp_path)).count() == 300


def test_static_scores_go_as_far_as_their_sql(spark, tmp_path):
    same_as_sql(spark, chain(spark, tmp_path / "t", 30), "closeness")


def test_static_betweenness_has_no_limit_of_arcs(spark, tmp_path):
    n, folder = 30, chain(spark, tmp_path / "t", 30)
    queries, sql = collect()
    con = duckdb.connect()
    for table in ("orders", "lineitem"):
        con.execute(f"CREATE VIEW {table} AS SELECT * FROM '{folder}/{table}.parquet/*.parquet'")
    want = {p // 2 * 4 + p % 2: 2.0 * p * (n - p) for p in range(n + 1)}
    assert dict(con.execute(f"SELECT vid, score FROM ({sql['bc_static']})").fetchall()) == want
    assert {r.vid: r.score for r in queries["bc_static"](spark, folder).collect()} == want


def test_static_betweenness_of_symmetric_arcs_equals_brute_force(spark):
    g = walk(spark)
    near, vids = {}, {r.vid for r in g.vertex_ids().collect()}
    for r in g.arcs().collect():
        near.setdefault(r.src, set()).add(r.dst)
    far, ways = {}, {}
    for s in vids:
        far[s, s], ways[s, s], front, level = 0, 1, {s}, 0
        while front:
            level += 1
            new = {b for a in front for b in near[a] if (s, b) not in far}
            for b in new:
                far[s, b], ways[s, b] = level, sum(ways[s, a] for a in near[b] if a in front)
            front = new
    want = {v: sum(Fraction(ways[s, v] * ways[v, t], n) for (s, t), n in ways.items() if v not in (s, t) and (s, v) in far and (v, t) in far and far[s, v] + far[v, t] == far[s, t]) for v in vids}
    assert max(far.values()) > 4
    for how in (False, True):
        got = {r.vid: r.score for r in centrality.betweenness(g.arcs(), g.vertex_ids(), symmetric=how).collect()}
        assert got.keys() == want.keys() and all(abs(got[v] - want[v]) < 1e-9 for v in want), how


def plans_of(monkeypatch, kernel):
    """Plans of all tables that a kernel writes, where every side counts as large."""
    plans, write = [], durable.materialise

    def noted(df, *args, **how):
        plans.append(df._jdf.queryExecution().executedPlan().toString())
        return write(df, *args, **how)

    monkeypatch.setattr(traverse, "BIG", -1)
    for module in (durable, centrality):
        monkeypatch.setattr(module, "materialise", noted)
    kernel()
    return plans


def walk(spark):
    """Arcs of a random graph whose paths are some arcs long."""
    rng = random.Random(12)
    return TemporalGraph(spark.createDataFrame([(rng.randrange(30), rng.randrange(30, 60), i % 9, 1, i) for i in range(70)], "src bigint, dst bigint, lam bigint, w bigint, eid bigint"))


def test_temporal_searches_send_no_large_side_through_the_driver(spark, monkeypatch):
    g = walk(spark)
    for how in ({}, {"rule": "nondecreasing"}, {"rule": "window", "max_gap": 3}, {"method": "vertex"}):
        plans = plans_of(monkeypatch, lambda: temporal.temporal_sssp(g.arcs(), g.vertex_ids(), **how))
        assert len(plans) > 3 and not any("Broadcast" in p for p in plans), how
        monkeypatch.undo()


def test_scores_send_no_large_side_through_the_driver(spark, monkeypatch):
    g = walk(spark)
    for kernel in (centrality.temporal_betweenness, centrality.edge_betweenness):
        plans = plans_of(monkeypatch, lambda: kernel(g.arcs(), g.vertex_ids()))
        assert len(plans) > 6 and not any("Broadcast" in p for p in plans), kernel.__name__
        monkeypatch.undo()


def test_comparing_scores_sends_no_large_side_through_the_driver(spark, monkeypatch):
    exact = spark.range(500).selectExpr("id as vid", "double(id * 7 % 101) as score")
    some = spark.range(0, 500, 2).selectExpr("id as vid", "double(id * 7 % 101) as score")
    few = centrality.ranks(exact, "score", "r")._jdf.queryExecution().optimizedPlan().toString()
    assert "rightHint=(strategy=broadcast)" in few
    monkeypatch.setattr(traverse, "BIG", -1)
    many = centrality.ranks(exact, "score", "r")._jdf.queryExecution().executedPlan().toString()
    assert many.count("SortMergeJoin") == 1
    assert any("SortMergeJoin" in p for p in plans_of(monkeypatch, lambda: centrality.compare(some, exact)))
