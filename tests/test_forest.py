"""Batch links, maintenance under updates, and traversal directions against plain Python."""

import random

import pytest
from pyspark.sql import functions as F

from dyngraph.operators import forest as FO
from dyngraph.operators.components import components
from dyngraph.operators.traverse import bfs


def root_of(parent, v):
    seen = set()
    while parent.get(v) is not None:
        assert v not in seen, "cycle"
        seen.add(v)
        v = parent[v]
    return v


def linked(spark, forest, pairs):
    f = spark.createDataFrame(forest, "vid bigint, parent bigint")
    return {r.vid: r.parent for r in FO.link(f, spark.createDataFrame(pairs, "vid bigint, parent bigint")).collect()}


def test_rising_links_are_all_taken(spark):
    assert linked(spark, [(1, None), (5, None), (9, None)], [(1, 5), (5, 9)]) == {1: 5, 5: 9, 9: None}


def test_the_least_of_a_cycle_stays_and_tries_its_next_link(spark):
    got = linked(spark, [(1, None), (2, None), (3, None), (8, None)], [(1, 2), (2, 3), (3, 1), (1, 8)])
    assert got == {1: 8, 2: 3, 3: 1, 8: None}


@pytest.mark.parametrize("seed", [1, 2])
def test_links_are_legal_and_maximal(spark, seed):
    rng = random.Random(seed)
    old = {v: (rng.randrange(v) if v and rng.random() < 0.4 else None) for v in range(60)}
    pairs = [(rng.randrange(60), rng.randrange(70)) for _ in range(90)]
    got = linked(spark, list(old.items()), pairs)
    for v, p in got.items():
        root_of(got, v)
        assert p == old.get(v) or old.get(v) is None and (v, p) in pairs
    assert not [(v, p) for v, p in pairs if got[v] is None and root_of(got, p) != v]


def brute(vertices, edges):
    root = {v: v for v in vertices}

    def find(v):
        while root[v] != v:
            v = root[v]
        return v
    for a, b in edges:
        a, b = find(a), find(b)
        root[max(a, b)] = min(a, b)
    return {v: find(v) for v in vertices}


@pytest.mark.parametrize("seed", [3, 4])
def test_maintenance_keeps_a_spanning_forest(spark, seed):
    rng = random.Random(seed)
    old = {tuple(sorted(rng.sample(range(40), 2))) for _ in range(55)}
    df = lambda e: spark.createDataFrame([*e, (7, 7)], "src bigint, dst bigint")
    base = FO.build(df([*old, *((b, a) for a, b in old)]).filter("src <> dst"))
    before = {r.vid: (r.parent, r.root) for r in base.collect()}
    tree = [tuple(sorted((v, p))) for v, (p, _) in before.items() if p is not None]
    gone = set(rng.sample(tree, 8)) | set(rng.sample(sorted(old), 4))
    new = {tuple(sorted(rng.sample(range(44), 2))) for _ in range(4)}
    after, left = FO.apply_updates(base, df(old), df(gone), df(new))
    edges = {(r.src, r.dst) for r in left.collect()}
    assert edges == (old - gone) | new
    rows = {r.vid: r for r in after.collect()}
    want = brute(set(before) | {v for e in new for v in e}, edges)
    assert set(rows) == set(want)
    parent = {v: r.parent for v, r in rows.items()}
    for v, r in rows.items():
        assert r.root == root_of(parent, v)
        assert r.depth == (0 if r.parent is None else rows[r.parent].depth + 1)
        assert r.parent is None or tuple(sorted((v, r.parent))) in edges
    least = {}
    for v, r in rows.items():
        least[r.root] = min(v, least.get(r.root, v))
    assert {v: least[r.root] for v, r in rows.items()} == want
    # a tree that no update names keeps its pointers
    named = {before[v][1] for e in gone & set(tree) for v in e} | {before[v][1] for e in new for v in e if v in before}
    assert all(rows[v].parent == p for v, (p, r) in before.items() if r not in named)


def test_pulling_gives_the_same_levels(spark):
    rng = random.Random(5)
    e = [(rng.randrange(80), rng.randrange(80)) for _ in range(160)]
    arcs = spark.createDataFrame([*e, *((b, a) for a, b in e)], "src bigint, dst bigint").filter("src <> dst")
    start = spark.createDataFrame([(e[0][0],)], "vid bigint")
    rows = [sorted(map(tuple, bfs(arcs, start, symmetric=True, direction=d).select("vid", "level", F.coalesce("parent", F.lit(-1))).collect())) for d in ("push", "pull", "auto")]
    assert rows[0] == rows[1] == rows[2]


def test_a_small_remainder_is_finished_in_one_task(spark, monkeypatch):
    from dyngraph.operators import components as module
    rng = random.Random(6)
    e = [(rng.randrange(300), rng.randrange(300)) for _ in range(280)]
    df = spark.createDataFrame(e, "src bigint, dst bigint")
    rows = {}
    for small in (0, 100_000):
        monkeypatch.setattr(module, "SMALL", small)
        rows[small] = {r.vid: r.component for r in components(df).collect()}
    met = {v for a, b in e if a != b for v in (a, b)}
    assert rows[0] == rows[100_000] == brute(met, [x for x in e if x[0] != x[1]])


def test_strict_replay_skips_links_of_linked_vertices(spark):
    ops = [(1, 5, 2), (2, 5, 3), (3, 5, None), (4, 5, 4), (5, 5, 9), (6, 6, 1)]
    df = spark.createDataFrame(ops, "seq bigint, vid bigint, parent bigint")
    assert {r.vid: r.parent for r in FO.replay(df, strict=True).collect()} == {5: 4, 6: 1}
    assert {r.vid: r.parent for r in FO.replay(df).collect()} == {5: 9, 6: 1}
