"""The pipeline's near-copy stage against comparing all pairs."""

import random

import numpy as np
import pytest

from dyngraph.llm import near_copies
from dyngraph.llm.near_copies import keep_one, near_copy_classes


def sets_of(texts, width=5):
    out = []
    for t in texts:
        words = (t or "").lower().split()
        out.append({tuple(words[i:i + width]) for i in range(max(1, len(words) - width + 1))} if words else set())
    return out


def brute_groups(rows, similarity=0.8):
    """doc_id -> least doc_id reachable over pairs at or above the similarity."""
    sets = sets_of([t for _, t in rows])
    root = list(range(len(rows)))

    def find(i):
        while root[i] != i:
            root[i] = root[root[i]]
            i = root[i]
        return i
    by_size = sorted(range(len(rows)), key=lambda i: len(sets[i]))
    for k, i in enumerate(by_size):
        for j in by_size[k + 1:]:
            if len(sets[j]) * similarity > len(sets[i]) + 1e-9:
                break
            both = len(sets[i] & sets[j])
            if both >= similarity * (len(sets[i]) + len(sets[j]) - both) - 1e-9:
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    least = {}
    for i, (d, _) in enumerate(rows):
        least[find(i)] = min(d, least.get(find(i), d))
    return {d: least[find(i)] for i, (d, _) in enumerate(rows)}


def families(seed, count, size, words, edits, original=True):
    rng = random.Random(seed)
    vocabulary = ["".join(rng.choices("abcdefghijkl", k=6)) for _ in range(3000)]
    rows = []
    for _ in range(count):
        base = rng.choices(vocabulary, k=words)
        for k in range(size):
            own = list(base)
            if k or not original:
                for at in rng.sample(range(words), edits):
                    own[at] = rng.choice(vocabulary)
            rows.append((len(rows), " ".join(own)))
    rng.shuffle(rows)
    return rows


@pytest.mark.parametrize("original", [True, False])
def test_families_at_the_threshold_equal_all_pairs(spark, original):
    """Members lie at about 0.8 to their original, so many are linked by one or two pairs only."""
    rows = families(4 + original, 25, 30, 230, 5 if original else 3, original)
    want = set(brute_groups(rows).values())
    got = {r.doc_id for r in keep_one(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    assert got == want and 25 <= len(want) < len(rows)


def test_long_lists_are_dealt_into_blocks(spark, monkeypatch):
    monkeypatch.setattr(near_copies, "BLOCK", 4)
    monkeypatch.setattr(near_copies, "TOTAL_BITS", -1)  # nothing comes from the first step
    rows = families(9, 4, 25, 120, 2)
    got = {r.doc_id for r in keep_one(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    assert got == set(brute_groups(rows).values())


def test_whole_table_equals_all_pairs(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    rows = [(r.doc_id, r.text) for r in docs.select("doc_id", "text").collect()]
    want = brute_groups(rows)
    assert {r.doc_id for r in keep_one(docs).collect()} == set(want.values())


def test_shared_passages_do_not_link(spark):
    rng = random.Random(1)
    word = lambda: "".join(rng.choices("abcdefghijkl", k=7))
    passage = " ".join(word() for _ in range(60))
    rows = [(i, " ".join([*(word() for _ in range(90)), passage])) for i in range(80)]
    assert keep_one(spark.createDataFrame(rows, "doc_id bigint, text string")).count() == 80


def test_equal_numbers_of_unlike_texts_stay_apart(spark, monkeypatch):
    from pyspark.sql import functions as F
    monkeypatch.setattr(near_copies, "_number", lambda key="text_key": F.lit(5).cast("bigint"))
    rows = [(i, " ".join(f"w{i}x{k}" for k in range(30))) for i in range(12)] + [(20, " ".join(f"w3x{k}" for k in range(30)))]
    assert {r.doc_id for r in keep_one(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()} == set(range(12))


def test_one_id_with_two_texts_is_two_documents(spark):
    rows = [(1, "a b c d e f g h"), (1, "q r s t u v w x"), (1, "a b c d e f g h"), (2, "A b c  d e f g h"), (None, "q r s t u v w x"), (None, "z z y y x x w w")]
    got = sorted((str(r.doc_id), r.text) for r in keep_one(spark.createDataFrame(rows, "doc_id bigint, text string")).collect())
    assert got == [("1", "a b c d e f g h"), ("1", "q r s t u v w x"), ("None", "z z y y x x w w")]


def test_classes_hold_every_link(spark):
    rows = families(2, 6, 10, 150, 3)
    named, texts, classes = near_copy_classes(spark.createDataFrame(rows, "doc_id bigint, text string"))
    at = {r.rid: r.least for r in texts.collect()}
    group = {r.vid: r.component for r in classes.collect()}
    want = brute_groups(rows)
    for a in at:
        for b in at:
            assert (group.get(a, a) == group.get(b, b)) == (want[at[a]] == want[at[b]])


def test_frequent_shingles_are_salted(spark, monkeypatch):
    monkeypatch.setattr(near_copies, "HOT", 0)
    monkeypatch.setattr(near_copies, "TOTAL_BITS", -1)
    rows = families(6, 3, 20, 120, 2)
    got = {r.doc_id for r in keep_one(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    assert got == set(brute_groups(rows).values())


def test_prefixes_share_what_they_are_bound_to():
    rng = np.random.default_rng(3)
    for _ in range(300):
        n = int(rng.integers(1, 400))
        a = np.unique(rng.integers(0, 1 << 62, n, dtype=np.uint64))
        keep = a[rng.random(len(a)) > 0.1]
        b = np.unique(np.concatenate((keep, rng.integers(0, 1 << 62, int(rng.integers(0, len(a) // 8 + 1)), dtype=np.uint64))))
        both = len(np.intersect1d(a, b))
        if both < 0.8 * (len(a) + len(b) - both):
            continue
        cut = [x[: len(x) - near_copies._needed(len(x), 0.8) + near_copies._tally(len(x))] for x in (a, b)]
        assert len(np.intersect1d(*cut)) >= near_copies._tally(min(len(a), len(b)))


def test_sharing_across_batches():
    import pyarrow as pa
    rng = np.random.default_rng(1)
    for size in (1, 2, 3, 7, 1000):
        rows = sorted((int(s), int(s) % 5 == 0, int(r)) for s, r in zip(rng.integers(0, 60, 200), rng.integers(0, 30, 200)))
        batches = [pa.RecordBatch.from_arrays([pa.array([x[0] for x in p], pa.int64()), pa.array([x[2] for x in p], pa.int64()), pa.array([int(x[1]) for x in p], pa.int32())],
                                              names=["shingle", "rid", "salt"]) for p in (rows[i:i + size] for i in range(0, 200, size))]
        got = {(s, r) for b in near_copies._shared_batches(batches) for s, r in zip(b.column(0).to_pylist(), b.column(1).to_pylist())}
        rids = {}
        for s, _, r in rows:
            rids.setdefault(s, set()).add(r)
        assert got == {(s, r) for s, hot, r in rows if hot or len(rids[s]) > 1}


def test_parity_never_exceeds_the_difference():
    rng = np.random.default_rng(0)
    for _ in range(200):
        a = np.unique(rng.integers(0, 1 << 63, 300, dtype=np.uint64))
        b = np.unique(np.concatenate((a[: rng.integers(1, 300)], rng.integers(0, 1 << 63, 20, dtype=np.uint64))))
        apart = int(np.bitwise_count((near_copies._parity(a) ^ near_copies._parity(b)).view(np.uint64)).sum())
        assert apart <= len(np.setxor1d(a, b))
