import random

import pytest
from pyspark.sql import functions as F

from dyngraph.model import TemporalGraph, validate, violations
from dyngraph.operators import centrality, forest, spanning, subgraph, temporal, traverse
from dyngraph.operators.components import components
from tests.helpers import both, temporal_scores

EDGE = "src bigint, dst bigint, lam bigint"


def graph(spark, edges, directed=False):
    rows = [(a, b, lam, 1, i) for i, (a, b, lam) in enumerate(edges)]
    return TemporalGraph(spark.createDataFrame(rows, EDGE + ", w bigint, eid bigint"), directed=directed)


def hops(rows):
    return {(r.s, r.t): r.hops for r in rows.collect()}


def test_five_cycle_leaves_the_static_path(spark):
    edges = [(0, 1, 3), (1, 2, 2), (0, 3, 1), (3, 4, 2), (4, 2, 3)]
    g = graph(spark, edges)
    assert hops(temporal.temporal_sssp(g.arcs(), g.vertex_ids()))[0, 2] == 3
    scores = {r.vid: r.score for r in centrality.temporal_betweenness(g.arcs(), g.vertex_ids()).collect()}
    assert scores == pytest.approx({0: 1, 1: 1, 2: 1, 3: 2, 4: 2})


def test_a_prefix_need_not_be_shortest(spark):
    g = graph(spark, [(0, 1, 5), (0, 2, 1), (2, 1, 2), (1, 3, 3)], directed=True)
    assert hops(temporal.temporal_sssp(g.arcs(), g.vertex_ids()))[0, 3] == 3
    assert (0, 3) not in hops(temporal.temporal_sssp(g.arcs(), g.vertex_ids(), method="vertex"))
    scores = {r.vid: r.score for r in centrality.temporal_betweenness(g.arcs(), g.vertex_ids()).collect() if r.score}
    assert scores == pytest.approx({1: 2, 2: 1})


@pytest.mark.parametrize("seed", [1, 2, 3])
def test_temporal_search_equals_enumeration(spark, seed):
    rng = random.Random(seed)
    edges = [(rng.randrange(7), rng.randrange(7), rng.randrange(6)) for _ in range(14)]
    edges = [e for e in edges if e[0] != e[1]]
    g = graph(spark, edges)
    want, scores = temporal_scores(both(edges))
    assert hops(temporal.temporal_sssp(g.arcs(), g.vertex_ids())) == want
    got = {r.vid: r.score for r in centrality.temporal_betweenness(g.arcs(), g.vertex_ids(), source_batch=3).collect()}
    assert {v: x for v, x in got.items() if x} == pytest.approx(scores)
    assert sum(got.values()) == pytest.approx(sum(h - 1 for h in want.values()))
    sampled = {r.vid: r.score for r in centrality.temporal_betweenness(g.arcs(), g.vertex_ids(), sources=100).collect()}
    assert sampled == pytest.approx(got)


def test_labels_in_order_on_a_path_give_the_static_score(spark):
    g = graph(spark, [(i, i + 1, i) for i in range(5)], directed=True)
    t = {r.vid: r.score for r in centrality.temporal_betweenness(g.arcs(), g.vertex_ids()).collect()}
    s = {r.vid: r.score for r in centrality.betweenness(g.arcs(), g.vertex_ids()).collect()}
    assert t == pytest.approx(s) and t[2] == 6


def test_two_path_counts_without_pairs(spark):
    edges = [(0, 1, 1), (1, 2, 2), (1, 3, 2), (1, 4, 0)]
    g = graph(spark, edges)
    got = {r.vid: r.paths for r in temporal.two_paths(g.arcs()).collect()}
    arcs = both(edges)
    want = {}
    for a, b, x in arcs:
        for c, d, y in arcs:
            if b == c and x < y:
                want[b] = want.get(b, 0) + 1
    assert got == want


def test_components_of_long_chains_and_stars(spark):
    chain = [(i, i + 1) for i in range(300)] + [(1000, 1000 + i) for i in range(1, 200)] + [(5000, 5001), (7, 7)]
    random.Random(1).shuffle(chain)
    got = {r.vid: r.component for r in components(spark.createDataFrame(chain, "src bigint, dst bigint")).collect()}
    assert got == {**{i: 0 for i in range(301)}, **{1000 + i: 1000 for i in range(200)}, 5000: 5000, 5001: 5000}


def test_components_of_nothing(spark):
    empty = spark.createDataFrame([], "src bigint, dst bigint")
    assert components(empty).columns == ["vid", "component"] and components(empty).isEmpty()


def test_forest_has_a_root_per_component_and_graph_edges(spark):
    edges = [(0, 1, 0), (1, 2, 0), (2, 0, 0), (3, 4, 0), (4, 5, 0)]
    g = graph(spark, edges)
    f = {r.vid: r for r in forest.build(g.arcs()).collect()}
    arcs = {(a, b) for a, b, _ in both(edges)}
    assert sum(r.parent is None for r in f.values()) == 2
    assert all((r.vid, r.parent) in arcs for r in f.values() if r.parent is not None)
    assert all(f[r.parent].depth == r.depth - 1 for r in f.values() if r.parent is not None)


@pytest.mark.parametrize("method", ["walk", "double", "sql"])
def test_find_root(spark, method):
    f = spark.createDataFrame([(0, None), (1, 0), (2, 1), (3, 2), (9, None)], "vid bigint, parent bigint")
    got = {r.vid: (r.root, r.hops) for r in forest.find_root(f, f, method).collect()}
    assert got == {0: (0, 0), 1: (0, 1), 2: (0, 2), 3: (0, 3), 9: (9, 0)}


def test_link_cut_evert(spark):
    f = spark.createDataFrame([(0, None), (1, 0), (5, None), (6, 5)], "vid bigint, parent bigint")
    linked = forest.link(f, spark.createDataFrame([(5, 1), (6, 0), (0, 1)], "vid bigint, parent bigint"))
    got = {r.vid: r.parent for r in linked.collect()}
    assert got == {0: None, 1: 0, 5: 1, 6: 5}
    back = forest.cut(linked, spark.createDataFrame([(5,)], "vid bigint"))
    assert {r.vid: r.parent for r in back.collect()} == {0: None, 1: 0, 5: None, 6: 5}
    turned = {r.vid: r.parent for r in forest.evert(linked, spark.createDataFrame([(6,)], "vid bigint")).collect()}
    assert turned == {6: None, 5: 6, 1: 5, 0: 1}


def test_links_that_would_close_a_cycle_are_not_all_taken(spark):
    f = spark.createDataFrame([(0, None), (1, None)], "vid bigint, parent bigint")
    got = {r.vid: r.parent for r in forest.link(f, spark.createDataFrame([(0, 1), (1, 0)], "vid bigint, parent bigint")).collect()}
    assert got == {0: None, 1: 0}


def test_forest_connectivity_equals_traversal(spark):
    rng = random.Random(5)
    g = graph(spark, [(rng.randrange(30), rng.randrange(30), 0) for _ in range(22)])
    pairs = spark.createDataFrame([(i, rng.randrange(32), rng.randrange(32)) for i in range(60)], "qid bigint, s bigint, t bigint")
    f = forest.build(g.arcs()).select("vid", "parent")
    a = {r.qid: r.connected for r in forest.connected(f, pairs).collect()}
    b = {r.qid: r.connected for r in traverse.reachable_bfs(g.arcs(), pairs).collect()}
    assert a == b


def test_interval_is_open_and_branches_agree(spark):
    g = graph(spark, [(0, i, i) for i in range(1, 11)])
    build = {r.lam for r in subgraph.induced_subgraph(g.edges, 2, 7).collect()}
    assert build == {3, 4, 5, 6}
    for strategy in ("delete", "auto"):
        assert {r.lam for r in subgraph.induced_subgraph(g.edges, 2, 7, strategy=strategy).collect()} == build
    assert {r.lam for r in subgraph.induced_subgraph(g.edges, 2, 7, closed="both").collect()} == build | {2, 7}
    row = subgraph.interval_cost(g.edges, 2, 7).first()
    assert row.visits == 14 and row.visits <= 20


def test_levels_differ_by_one_and_hub_split_agrees(spark):
    rng = random.Random(8)
    edges = [(0, rng.randrange(1, 60), 0) for _ in range(80)] + [(rng.randrange(60), rng.randrange(60), 0) for _ in range(60)]
    g = graph(spark, edges)
    src = spark.createDataFrame([(0,)], "vid bigint")
    plain = {r.vid: r.level for r in traverse.bfs(g.arcs(), src, symmetric=True).collect()}
    split = {r.vid: r.level for r in traverse.bfs(g.arcs(), src, hub_threshold=8, salt=4).collect()}
    assert plain == split and all(abs(plain[a] - plain[b]) <= 1 for a, b, _ in edges if a in plain)


def test_sampled_errors_fall_with_more_sources(spark):
    rng = random.Random(3)
    g = graph(spark, [(rng.randrange(25), rng.randrange(25), rng.randrange(20)) for _ in range(60)])
    vids = g.vertex_ids()
    exact = centrality.temporal_betweenness(g.arcs(), vids)
    errors = [centrality.compare(centrality.temporal_betweenness(g.arcs(), vids, sources=k), exact, 5).first().rmse for k in (4, 25)]
    assert errors[1] == pytest.approx(0) and errors[0] > 0


def test_exact_scores_are_refused_above_the_limit(spark):
    g = graph(spark, [(0, 1, 0), (1, 2, 1)])
    with pytest.raises(ValueError):
        centrality.temporal_betweenness(g.arcs(), g.vertex_ids(), max_exact=2)


def test_spanning_forest_equals_kruskal(spark):
    rng = random.Random(9)
    edges = [(rng.randrange(30), rng.randrange(30), rng.randrange(1, 9)) for _ in range(90)]
    root = list(range(30))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i
    want = set()
    for w, a, b in sorted((w, min(a, b), max(a, b)) for a, b, w in edges if a != b):
        x, y = find(a), find(b)
        if x != y:
            root[x] = y
            want.add((a, b, w))
    got = spanning.minimum_spanning_forest(spark.createDataFrame(edges, "src bigint, dst bigint, w bigint"))
    assert {tuple(r) for r in got.collect()} == want


def test_small_world_profile_of_a_clique(spark):
    g = graph(spark, [(a, b, 0) for a in range(5) for b in range(a)])
    row = centrality.profile(g.arcs()).first()
    assert (row.vertices, row.pairs, row.max_degree, row.triangles, row.clustering) == (5, 10, 4, 10, 1.0)


def test_graph_checks(spark):
    g = graph(spark, [(0, 1, -3), (1, 2, 1)])
    assert violations(validate(g)).count() == 1
    with pytest.raises(ValueError):
        validate(TemporalGraph(spark.createDataFrame([("a", "b")], "src string, dst string")))


def test_empty_graph(spark):
    e = spark.createDataFrame([], EDGE + ", w bigint, eid bigint")
    g = TemporalGraph(e)
    assert temporal.temporal_sssp(g.arcs(), g.vertex_ids()).isEmpty()
    assert traverse.bfs(g.arcs(), g.vertex_ids()).isEmpty()
    assert centrality.triangles(g.arcs()).isEmpty()
