import random

import pytest
from pyspark.sql import functions as F

from dyngraph.operators import cost, stores, updates
from dyngraph.operators.stores import STORES
from dyngraph.plans.ordering import rank_within, running_start, successor
from tests.helpers import queue_replay

SCHEMA = "seq bigint, op tinyint, src bigint, dst bigint, lam bigint, w bigint"


def stream(spark, ops):
    return spark.createDataFrame([(s, o, a, b, s, 1) for s, o, a, b in ops], SCHEMA)


@pytest.fixture(scope="module")
def ops():
    rng = random.Random(4)
    return [(i, 1 if rng.random() < 0.7 else -1, rng.randrange(4), rng.randrange(5)) for i in range(400)]


@pytest.mark.parametrize("semantics", ["fifo", "lifo"])
def test_replay_equals_queue(spark, ops, semantics):
    found = sorted(r.seq for r in updates.replay(stream(spark, ops), semantics).collect())
    assert found == queue_replay(ops, newest=semantics == "lifo")


def test_worked_update_stream(spark):
    ops = [(i, o, 1, 2) for i, o in enumerate([1, -1, -1, 1, 1, -1])]
    assert [r.seq for r in updates.replay(stream(spark, ops), "fifo").collect()] == [4]
    assert updates.replay(stream(spark, ops), "set").count() == 0


def test_exact_tuple_deletes_only_its_label(spark):
    rows = [(0, 1, 1, 2, 5, 1), (1, 1, 1, 2, 6, 1), (2, -1, 1, 2, 6, 1)]
    assert [r.lam for r in updates.replay(spark.createDataFrame(rows, SCHEMA), match="tuple").collect()] == [5]


def test_unknown_semantics_is_refused(spark, ops):
    with pytest.raises(ValueError):
        updates.replay(stream(spark, ops), "random")


@pytest.mark.parametrize("kind", sorted(STORES))
def test_all_stores_hold_the_same_edges(spark, ops, kind):
    store = STORES[kind]().build(stream(spark, ops))
    assert sorted(r.seq for r in store.edges().collect()) == queue_replay(ops)


@pytest.mark.parametrize("kind", ["array", "tree", "hybrid"])
def test_two_batches_equal_one(spark, ops, kind):
    first, second = stream(spark, ops[:250]), stream(spark, ops[250:])
    store = STORES[kind]().build(first).apply(second)
    assert sorted(r.seq for r in store.edges().collect()) == queue_replay(ops)


def test_shuffled_and_repartitioned_stream_gives_the_same(spark, ops):
    shuffled = updates.shuffle_updates(stream(spark, ops), 7)
    assert sorted(r.seq for r in updates.replay(shuffled).collect()) == queue_replay(ops)


def test_insert_then_delete_is_empty(spark):
    ops = [(0, 1, 1, 2), (1, -1, 1, 2)]
    for kind in ("array", "tree"):
        assert STORES[kind]().build(stream(spark, ops)).edges().isEmpty()
    assert stores.ArrayStore().build(stream(spark, ops)).degree().first().slots == 1


def test_read_all_gives_the_same_slots(spark, ops):
    s = stores.VertexShardedStore(read_all=True, workers=5).build(stream(spark, ops))
    assert sorted(r.seq for r in s.edges().collect()) == queue_replay(ops)


def test_has_edge_and_neighbors(spark):
    s = stores.ArrayStore().build(stream(spark, [(0, 1, 1, 2), (1, 1, 1, 3), (2, -1, 1, 2)]))
    pairs = spark.createDataFrame([(1, 2), (1, 3), (9, 9)], "src bigint, dst bigint")
    assert {(r.src, r.dst): r.present for r in s.has_edge(pairs).collect()} == {(1, 2): False, (1, 3): True, (9, 9): False}
    assert [r.dst for r in s.neighbors(spark.createDataFrame([(1,)], "vid bigint")).collect()] == [3]


def test_capacity_doubles(spark):
    d = spark.createDataFrame([(1, 33), (2, 16), (3, 17), (4, 1)], "src bigint, deg bigint")
    found = {r.src: (r.resizes, r.copied, r.capacity) for r in cost.resizes(d, F.lit(16)).collect()}
    assert found == {1: (2, 48, 64), 2: (0, 0, 16), 3: (1, 16, 32), 4: (0, 0, 16)}


def test_tree_depths_are_those_of_a_treap(spark, sf):
    rng = random.Random(2)
    edges = spark.createDataFrame([(i, 1, rng.randrange(50), rng.randrange(9)) for i in range(60)], "seq bigint, src bigint, dst bigint, lam bigint")
    rows = cost.tree_depths(edges).collect()
    keys = sorted((r.dst, r.lam) for r in rows)
    prio = {k: (((k[0] * 4099 + k[1]) * 2654435 + 7) % 2147483647) * 48271 % 2147483647 for k in keys}
    order = [(prio[k], -i) for i, k in enumerate(keys)]
    want = sorted((k, sum(1 for j in range(len(keys)) if j != i and order[j] == max(order[min(i, j): max(i, j) + 1]))) for i, k in enumerate(keys))
    assert sorted(((r.dst, r.lam), r.depth) for r in rows) == want


def test_hybrid_routes_and_migrations(spark):
    ops = [(i, 1, 1, i) for i in range(40)] + [(40 + i, -1, 1, i) for i in range(30)]
    s = stores.HybridStore().build(stream(spark, ops[:40]))
    assert s.routes().first().form == "tree"
    moves = {r.batch: (r.from_form, r.to_form) for r in s.migrations(stream(spark, ops), 10).collect()}
    assert moves == {3: ("array", "tree"), 6: ("tree", "array")}


def test_tree_beats_array_on_deletes_of_hubs(spark):
    edges = spark.createDataFrame([(1, i) for i in range(500)] + [(2 + i, 0) for i in range(100)], "src bigint, dst bigint")
    rows = {r.threshold: r for r in cost.hybrid_cost(edges, [32, 1000]).collect()}
    assert rows[32].delete_cost * 10 < rows[1000].delete_cost and rows[32].insert_cost > rows[1000].insert_cost


def test_suggested_threshold_moves_with_the_mix():
    histogram = {4: 1000, 20: 300, 60: 100, 500: 10}
    assert stores.suggest_threshold(histogram, 1.0) >= stores.suggest_threshold(histogram, 0.5)


def test_ranks_without_a_single_window(spark):
    df = spark.range(500).select((F.col("id") % 3).alias("k"), (F.col("id") * 7 % 101).alias("x"), "id")
    got = {(r.k, r.id): r.at for r in rank_within(df, ["k"], ["id"], "at", "x").collect()}
    rows = sorted((r.k, r.x, r.id) for r in df.collect())
    want, seen = {}, {}
    for k, _, i in rows:
        want[k, i] = seen[k] = seen.get(k, -1) + 1
    assert got == want


def test_running_start_and_successor(spark):
    df = spark.createDataFrame([(5, 2), (1, 3), (9, 4), (7, 1)], "k bigint, n bigint")
    assert {r.k: r.at for r in running_start(df, "k", "n", "at").collect()} == {1: 0, 5: 3, 7: 5, 9: 6}
    assert {r.k: r.next for r in successor(df, "k").collect()} == {1: 5, 5: 7, 7: 9, 9: 1}
