"""Stores as physical forms: each by a plan of its own, all with the same live edges."""

import random
import re

import pytest
from pyspark.sql import functions as F

from dyngraph.operators import cost, stores, treap
from dyngraph.operators.stores import STORES, CapacityPolicy
from dyngraph.sources.rmat import rmat
from tests.helpers import queue_replay

SCHEMA = "seq bigint, op tinyint, src bigint, dst bigint, lam bigint, w bigint"


def stream(spark, ops):
    return spark.createDataFrame([(s, o, a, b, s % 7, 1) for s, o, a, b in ops], SCHEMA)


def random_ops(seed, n, sources=6, neighbours=40, delete=0.35):
    rng = random.Random(seed)
    return [(i, -1 if rng.random() < delete else 1, rng.randrange(sources) ** 2 % sources, rng.randrange(neighbours)) for i in range(n)]


@pytest.mark.parametrize("kind", list(STORES))
def test_four_batches_equal_the_queue(spark, kind):
    ops = random_ops(3, 900)
    store = STORES[kind](order="seq")
    for k in range(4):
        store = store.apply(stream(spark, ops[k * 225:(k + 1) * 225])).save("t")
    assert sorted(r.seq for r in store.edges().collect()) == queue_replay(ops)
    want = {}
    for seq in queue_replay(ops):
        want[ops[seq][2]] = want.get(ops[seq][2], 0) + 1
    assert {r.src: r.deg for r in store.degree().filter("deg > 0").collect()} == want


def shape(df):
    """The operators of a plan and what they exchange or group by, without expression ids."""
    text = re.sub(r"#\d+L?", "", df._jdf.queryExecution().optimizedPlan().toString())
    return re.sub(r"\s+", " ", text)


def test_seven_plans_differ(spark):
    ops = stream(spark, random_ops(1, 50))
    plans = {}
    for kind, make in STORES.items():
        built = make(order="seq").build(ops)
        plans[kind] = shape(built.low.unionByName(built.low)) + shape(built.high) if kind == "hybrid" else shape(built.table)
    assert len(set(plans.values())) == len(STORES)
    assert "InArrow" in plans["tree"] and "InArrow" in plans["hybrid"] and "InArrow" not in plans["array"]


def test_semi_sorted_build_exchanges_once(spark):
    ops = stream(spark, random_ops(1, 50))
    for store in (stores.BatchedStore(), stores.VertexShardedStore()):
        plan = store.build(ops).table._jdf.queryExecution().executedPlan().toString()
        assert plan.count("Exchange") == 1
    plan = stores.EdgeShardedStore().build(ops).table._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") <= 4  # degrees, their join, the deal


def test_array_positions_are_in_order_of_arrival(spark):
    ops = [(i, 1, 1, i % 5) for i in range(40)] + [(40 + i, -1, 1, i % 5) for i in range(7)] + [(50 + i, 1, 1, 9) for i in range(6)]
    store = stores.ArrayStore(order="seq").build(stream(spark, ops[:40])).apply(stream(spark, ops[40:47])).apply(stream(spark, ops[47:]))
    row = store.table.collect()[0]
    assert [s["at"] for s in row.slots] == list(range(46)) and [s["seq"] for s in row.slots] == [*range(40), *range(50, 56)]
    assert [s["seq"] for s in row.slots if not s["live"]] == list(range(7)) and (row.used, row.cap) == (46, 64)
    assert store.compact().table.first().used == 39


def test_capacity_policies(spark):
    ops = stream(spark, [(i, 1, 1, i) for i in range(40)] + [(50, 1, 2, 1), (51, 1, 3, 1)])
    caps = lambda p: {r.src: r.cap for r in stores.ArrayStore(order="seq", policy=p).build(ops).table.collect()}
    assert caps(CapacityPolicy()) == {1: 64, 2: 16, 3: 16}
    assert caps(CapacityPolicy("avg", k=2)) == {1: 56, 2: 28, 3: 28}
    assert caps(CapacityPolicy(size=10, growth=1.5)) == {1: 51, 2: 10, 3: 10}


def test_slab_addresses_have_no_gaps(spark):
    store = stores.PresizedStore(order="seq", chunk=16).build(stream(spark, random_ops(5, 300, delete=0.0)))
    at = sorted((r.at, r.src) for r in store.flat().collect())
    assert [a for a, _ in at] == list(range(300)) and [s for _, s in at] == sorted(s for _, s in at)
    for r in store.index.collect():
        assert [s for _, s in at[r.start:r.start + r["size"]]] == [r.src] * r["size"]
    asked = spark.createDataFrame([(1,)], "vid bigint")
    assert store.neighbors(asked).count() == store.edges().filter("src = 1").count()


def test_hubs_are_dealt_over_shards_and_merge_back(spark):
    ops = [(i, 1, 1, i % 50) for i in range(200)] + [(200 + i, 1, 2, i) for i in range(20)]
    store = stores.EdgeShardedStore(order="seq", hub_threshold=32, shards=4).build(stream(spark, ops))
    shards = {r.src: r.n for r in store.table.groupBy("src").agg(F.countDistinct("shard").alias("n")).collect()}
    assert shards == {1: 4, 2: 1}
    merged = {r.src: [s["seq"] for s in r.slots] for r in store.merge().collect()}
    assert merged == {1: list(range(200)), 2: list(range(200, 220))}


def brute_depths(keys, prios):
    order = [(p, -i) for i, p in enumerate(prios)]
    return [sum(1 for j in range(len(keys)) if j != i and order[j] == max(order[min(i, j): max(i, j) + 1])) for i in range(len(keys))]


def test_treap_shape_depends_on_keys_and_priorities_alone():
    rng = random.Random(4)
    for n in (0, 1, 2, 40, 300):
        dst = [rng.randrange(30) for _ in range(n)]
        prio = [rng.randrange(10 ** 6) for _ in range(n)]
        op = [1 if rng.random() < 0.7 else -1 for _ in range(n)]
        one, depths, visits = treap.replay(0, dst, prio, op)
        two, again, _ = treap.settle(0, dst, prio, op)
        assert (one, depths) == (two, again)
        assert depths == brute_depths(one, [prio[i] for i in one])
        held = set(queue_replay([(i, o, 0, d) for i, (o, d) in enumerate(zip(op, dst))]))
        assert set(one) == held and one == sorted(one, key=lambda i: (dst[i], i))


def test_treap_goes_on_from_held_nodes():
    rng = random.Random(9)
    dst, prio = [rng.randrange(20) for _ in range(200)], [rng.randrange(999) for _ in range(200)]
    op = [1 if rng.random() < 0.6 else -1 for _ in range(200)]
    whole, depths, _ = treap.replay(0, dst, prio, op)
    first, _, _ = treap.replay(0, dst[:120], prio[:120], op[:120])
    d2, p2 = [dst[i] for i in first] + dst[120:], [prio[i] for i in first] + prio[120:]
    rows, again, visits = treap.replay(len(first), d2, p2, [1] * len(first) + op[120:])
    back = [first[i] if i < len(first) else i - len(first) + 120 for i in rows]
    assert back == whole and again == depths and visits > 0


def test_batch_mode_and_parts_give_the_same_trees(spark):
    ops = random_ops(8, 500)
    a, b = (stores.TreeStore(order="seq", batch=m).build(stream(spark, ops)) for m in (False, True))
    rows = lambda s: sorted((r.src, r.dst, r.seq, r.depth) for r in s.nodes().collect())
    assert rows(a) == rows(b)
    split = stores.TreeStore(order="seq", segment=16).build(stream(spark, ops))
    assert split.table.groupBy("src").count().agg(F.max("count")).first()[0] > 1
    assert sorted(r.seq for r in split.edges().collect()) == queue_replay(ops)


def test_hybrid_forms_and_migrations(spark):
    up = [(i, 1, 1, i) for i in range(40)] + [(100 + i, 1, 2, i) for i in range(20)]
    store = stores.HybridStore(order="seq").build(stream(spark, up)).save("h")
    assert {r.vid: (r.deg, r.form) for r in store.routes().collect()} == {1: (40, "tree"), 2: (20, "array")}
    assert store.low.select("src").join(store.high.select("src"), "src", "left_semi").isEmpty()
    down = [(200 + i, -1, 1, i) for i in range(20)] + [(300, 1, 2, 77), (301, -1, 2, 0)]
    store = store.apply(stream(spark, down)).save("h")
    assert {r.vid: (r.deg, r.form) for r in store.routes().collect()} == {1: (20, "tree"), 2: (20, "array")}  # between the limits nothing moves
    store = store.apply(stream(spark, [(400 + i, -1, 1, 20 + i) for i in range(8)] + [(500 + i, 1, 2, 200 + i) for i in range(30)]))
    assert {r.vid: (r.deg, r.form) for r in store.routes().collect()} == {1: (12, "array"), 2: (50, "tree")}
    assert {(r.vid, r.from_form, r.to_form) for r in store.moved.collect()} == {(1, "tree", "array"), (2, "array", "tree")}
    assert store.degree().filter("slots > deg").isEmpty()  # a list that changes form carries over what is alive


def test_only_named_vertices_are_rewritten(spark):
    store = stores.ArrayStore(order="seq").build(stream(spark, random_ops(2, 200, delete=0.0))).save("a")
    after = store.apply(stream(spark, [(900, 1, 1, 5)]))
    before = {(r.src, r.seg): r.slots for r in store.table.collect()}
    for r in after.table.collect():
        assert r.slots == before[r.src, r.seg] if r.src != 1 else len(r.slots) == len(before[1, 0]) + 1


@pytest.fixture(scope="module")
def work(spark):
    """Slots and nodes touched on a recursive-matrix graph: a build, then deletes of 7.5 % of the edges."""
    e = rmat(spark, 11, 10 << 11)
    ins = stores.inserts_of(e)
    gone = e.filter(F.expr("(eid * 2654435 + 3) % 2147483647 * 48271 % 2147483647 % 1000 < 75")).select(
        (F.col("eid") + (1 << 40)).alias("seq"), F.lit(-1).cast("tinyint").alias("op"), "src", "dst", "lam", "w")
    return {(r.phase, r.store): r for r in cost.store_work(ins, gone, "seq").collect()}


def test_inserts_favour_arrays_then_hybrid_then_trees(work):
    per = {k: r.touched / r.updates for k, r in work.items()}
    assert per["insert", "presized"] == 1 <= per["insert", "array"] < per["insert", "hybrid"] < per["insert", "tree"]


def test_deletes_favour_trees_and_the_hybrid_by_far(work):
    per = {k: r.touched / r.updates for k, r in work.items()}
    assert per["delete", "array"] > 4 * per["delete", "hybrid"] and per["delete", "array"] > 3 * per["delete", "tree"]  # the gap widens with the largest degree


def test_array_scans_equal_a_plain_list(spark):
    ops = random_ops(6, 400, sources=3, neighbours=12)
    got = {r.src: (r.updates, r.written, r.scanned) for r in cost.array_work(stream(spark, ops), "seq").collect()}
    lists, scanned, missed = {}, {}, {}
    for seq, op, src, dst in ops:
        held = lists.setdefault(src, [])
        if op > 0:
            held.append([dst, True])
            continue
        at = next((i for i, (d, live) in enumerate(held) if d == dst and live), None)
        if at is None:
            missed[src] = missed.get(src, 0) + 1
        else:
            held[at][1] = False
            scanned[src] = scanned.get(src, 0) + at + 1
    for src, held in lists.items():
        mine = [o for o in ops if o[2] == src]
        assert got[src] == (len(mine), len(held), scanned.get(src, 0) + missed.get(src, 0) * len(held))
