import hashlib
import itertools
import os
import random
import zlib

import duckdb
import numpy as np
import pandas as pd
import _tokenizer_assets
import pyarrow as pa
import pytest
import xxhash
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from dyngraph.llm import gif, line_dedup, minhash, mixing, near_copies, packing, queries, rans, secrets, simhash, tokens, toxicity, warc

SPECIAL = ["<|endoftext|>", "a<|endoftext|>b", "x <|endoftext|> y", " <|startoftext|>z ", "<|ENDOFTEXT|> q", "<|endoftext|><|endoftext|> w", "<|endoftext", "l\n<|endoftext|>\nm"]
SCHEMA = "doc_id bigint, text string, lang string, source string, n_chars bigint, fp bigint, template string, size bigint"
LONG = "word " * 4000 + "end"
TEXTS = [None, "", " ", "one", "one", "a b c d e f g", "a b c d e f g", LONG, LONG + " more", "tab\tand\x0bvt\x0cff\r\nline", "é" * 70, "x\n\n\ny", "日本 語 🙂", "A a b"]


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls, empty and long texts, repeated rows, and extra columns with clashing names."""
    rows = [(i if i != 3 else None, t, None, None if i % 4 == 0 else f"s{i % 3}", 5, 1, "x", 9) for i, t in enumerate(TEXTS)]
    return spark.createDataFrame(rows + [rows[5]], SCHEMA)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


@pytest.fixture(scope="module")
def docs(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet")


def reach(n, pairs):
    root = list(range(n))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i
    for a, b in pairs:
        a, b = find(a), find(b)
        root[max(a, b)] = min(a, b)
    return [find(i) for i in range(n)]


# 1 SimHash

def slow_print(text):
    words = [w for w in (text or "").translate({i: i + 32 for i in range(65, 91)}).replace("\x0b", " ").replace("\x0c", " ").replace("\r", " ").replace("\n", " ").replace("\t", " ").split(" ") if w]
    if not words:
        return 0
    shingles = [" ".join(words[i:i + 3]) for i in range(max(1, len(words) - 2))]
    hashes = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << b for b in range(64) if sum(h >> b & 1 for h in hashes) * 2 > len(hashes))


def test_quadruples_cover_every_five_positions_once():
    assert len(simhash.QUADS) == 14
    for five in itertools.combinations(range(8), 5):
        assert sum(set(q) <= set(five) for q in simhash.QUADS) == 1


def test_fingerprint_follows_its_definition():
    for t in TEXTS:
        assert simhash.fingerprint(t) == slow_print(t)


def test_simhash_components_equal_brute_force(docs):
    rows = docs.select("doc_id", "text").collect()
    prints = [simhash.fingerprint(r.text) for r in rows]
    pairs = [(i, j) for i in range(len(rows)) for j in range(i) if bin(prints[i] ^ prints[j]).count("1") <= 3]
    root = reach(len(rows), pairs)
    least = {}
    for r, c in zip(rows, root):
        least[c] = min(r.doc_id, least.get(c, r.doc_id))
    got = {r.doc_id: (r.component_id, r.fingerprint) for r in simhash.near_duplicates(docs).collect()}
    assert got == {r.doc_id: (least[c], f"{p:016x}") for r, c, p in zip(rows, root, prints)}


def test_long_posting_lists_keep_every_link(monkeypatch):
    rng = np.random.default_rng(1)
    base = rng.integers(0, 1 << 62, dtype=np.uint64)
    values = np.unique(np.array([base ^ np.uint64(sum(1 << int(b) for b in rng.choice(24, 3))) for _ in range(300)] + [base], dtype=np.uint64))
    quad = next(i for i, q in enumerate(simhash.QUADS) if q == (4, 5, 6, 7)) if (4, 5, 6, 7) in simhash.QUADS else 0

    def classes(pairs):
        at = {int(v): i for i, v in enumerate(values)}
        return reach(len(values), [(at[a], at[b]) for a, b in pairs])
    want = classes([(int(a), int(b)) for a, b in itertools.combinations(values, 2) if int(a ^ b).bit_count() <= 3])
    monkeypatch.setattr(simhash, "DENSE", 16)
    assert classes(simhash._forest_by_flips(values, 3)) == want
    same = [p for p in simhash._list_links(quad, values, 3)]
    assert all(int(a ^ b).bit_count() <= 3 for a, b in same)


def test_simhash_edges(odd, none):
    rows = simhash.near_duplicates(odd).collect()
    assert len(rows) == len(TEXTS) + 1 and simhash.near_duplicates(none).isEmpty()
    blank = {r.component_id for r in rows if r.fingerprint == "0" * 16}
    assert blank == {0}


def test_copy_stage_finds_near_copies_and_leaves_the_rest(spark):
    rng = random.Random(3)
    vocabulary = ["".join(rng.choices("abcdefgh", k=6)) for _ in range(400)]
    rows, want = [], set()
    for i in range(40):
        words = rng.choices(vocabulary, k=200)
        want.add(10 * i)
        rows.append((10 * i, " ".join(words)))
        if i % 2:
            near = list(words)
            near[50], near[120] = "changed", "also"
            rows += [(10 * i + 1, " ".join(near)), (10 * i + 2, " ".join(words))]
    got = near_copies.keep_one(spark.createDataFrame(rows, "doc_id bigint, text string"))
    assert {r.doc_id for r in got.collect()} == want


def test_copy_stage_edges(odd, none):
    kept = near_copies.keep_one(odd)
    assert kept.columns == odd.columns and near_copies.keep_one(none).isEmpty()
    texts = [r.text for r in kept.collect()]
    assert sum(not (t or "").strip() for t in texts) == 1 and texts.count("a b c d e f g") == 1


# 2 line templates

def test_templates_generalise_variables_and_only_they_go(spark):
    rng = random.Random(2)
    prose = lambda n: " ".join("".join(rng.choices("abcdefghijklm", k=7)) for _ in range(n))
    rows = [(i, f"{prose(12)}\nPosted by user{i} on 2024-01-{i:02d} at noon\n{prose(15)}") for i in range(12)]
    rows += [(50, "a clean line that nobody else has written\nand one more of them")]
    out = {r.doc_id: r for r in line_dedup.drop_recurring_lines(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    assert out[50].n_dropped == 0 and out[50].text == rows[-1][1]
    assert all("Posted by" not in out[i].text for i in range(12))


def test_exact_copies_are_no_boilerplate(spark):
    text = "first line of a copied text\nsecond line of a copied text\nthird line of a copied text"
    out = line_dedup.drop_recurring_lines(spark.createDataFrame([(i, text) for i in range(30)], "doc_id bigint, text string"))
    assert {r.text for r in out.collect()} == {text}


def test_line_edges(odd, none):
    out = line_dedup.drop_recurring_lines(odd)
    got = sorted(str(r.text) for r in out.collect())
    assert got == sorted(str(t) for t in [*TEXTS, TEXTS[5]]) and line_dedup.drop_recurring_lines(none).isEmpty()
    assert {r.n_lines for r in out.filter("text is null").collect()} == {0}


# 3 toxicity

def test_ordinal_model_learns_ordered_grades():
    rng = np.random.default_rng(0)
    rows, grades = [], []
    for _ in range(900):
        g = int(rng.integers(0, 3))
        rows.append(np.unique(np.concatenate((rng.integers(100, 200, 10), np.arange(g) + 1))))
        grades.append(g)
    m = toxicity.fit(rows[:600], np.array(grades[:600]), bits=8, levels=3)
    up = m.exceed(np.array([m.score(r) for r in rows[600:]]))
    assert np.all(np.diff(m.cuts) > 0) and np.all(up[:, 0] >= up[:, 1])
    assert np.mean((up > 0.5).sum(axis=1) == np.array(grades[600:])) > 0.95


def test_fit_equals_a_brute_force_cumulative_link_fit():
    """Plain gradient descent by finite differences on the written-out likelihood reaches the same probabilities."""
    rng = np.random.default_rng(5)
    x = (rng.random((160, 4)) < 0.4).astype(float)
    score = x @ np.array([1.5, -1.0, 0.7, 0.0])
    grades = (score + rng.logistic(size=160) > 0.3).astype(int) + (score + rng.logistic(size=160) > 1.8).astype(int)
    model = toxicity.fit([np.flatnonzero(r) for r in x], grades, bits=4, levels=3, least_gain=-1.0, min_rows=0, rounds=4000, rate=0.02)

    def loss(theta):
        cuts = [theta[4], theta[4] + np.exp(theta[5])]
        up = [np.ones(160), *(1 / (1 + np.exp(-(x @ theta[:4] - c))) for c in cuts), np.zeros(160)]
        mass = np.choose(grades, [up[0] - up[1], up[1] - up[2], up[2] - up[3]])
        return -np.log(mass).mean() + 0.001 / 20 * (theta[:4] ** 2).sum()

    theta = np.zeros(6)
    for _ in range(4000):
        grad = np.array([(loss(theta + d) - loss(theta - d)) / 2e-5 for d in np.eye(6) * 1e-5])
        theta -= 0.5 * grad
    want = 1 / (1 + np.exp(-(x @ theta[:4])[:, None] + np.array([theta[4], theta[4] + np.exp(theta[5])])[None, :]))
    got = model.exceed(np.array([model.score(np.flatnonzero(r)) for r in x]))
    assert np.abs(got - want).max() < 0.01


def test_held_out_labels(spark):
    sf = "/root/testdata/sf0.1"
    d, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    model = toxicity.train(d, labels.filter("doc_id % 3 <> 0"))
    x = toxicity.score_ids(d, model).join(labels.filter("doc_id % 3 = 0"), "doc_id").toPandas()
    assert x[x.toxic == 0].rejected.mean() < 0.01 and x[x.toxic == 1].rejected.mean() > 0.75


def test_toxicity_edges(odd, none, spark):
    labels = spark.createDataFrame([(5, 1, 1), (6, 0, None), (None, 1, 1), (7, None, 0)], "doc_id bigint, quality int, toxic int")
    model = toxicity.train(odd, labels)
    assert toxicity.grade_documents(odd, model).count() == len(TEXTS) + 1 and toxicity.reject_toxic(none, model).isEmpty()
    assert toxicity.train(none, labels.limit(0)).weights.sum() == 0


# 4 packing

@pytest.mark.parametrize("rule", ["residual", "dot"])
def test_plan_respects_every_capacity(rule):
    rng = random.Random(5)
    histogram = {n: rng.randrange(1, 30) for n in rng.sample(range(1, 101), 60)}
    plan, bins = packing.plan_bins(histogram, 100, max_docs=4, max_attention=6000, rule=rule)
    held = {}
    for length, _, count, first, at in plan:
        for b in range(first, first + count):
            held.setdefault(b, []).append((at, length))
    for items in held.values():
        items.sort()
        assert all(a + n == b for (a, n), (b, _) in zip(items, items[1:])) and items[0][0] == 0
        assert len(items) <= 4 and sum(n for _, n in items) <= 100 and (len(items) == 1 or sum(n * n for _, n in items) <= 6000)
    ranks = {}
    for length, rank, count, _, _ in plan:
        ranks.setdefault(length, []).extend(range(rank, rank + count))
    assert {n: sorted(r) for n, r in ranks.items()} == {n: list(range(c)) for n, c in histogram.items()} and len(held) == bins


def test_packing_is_near_the_lower_bound():
    rng = random.Random(6)
    histogram = {}
    for _ in range(5000):
        n = min(2048, int(rng.lognormvariate(5, 1)) + 1)
        histogram[n] = histogram.get(n, 0) + 1
    _, bins = packing.plan_bins(histogram)
    assert bins <= -(-sum(n * c for n, c in histogram.items()) // 2048) * 1.01 + 1


def test_pieces_hold_all_ids(odd, none):
    path = _tokenizer_assets.path("word_bpe_49k.json")
    rows = packing.pack(odd, path).collect()
    library = Tokenizer.from_file(path)
    for i, t in enumerate(TEXTS):
        if i in (3, 5):
            continue
        ids = np.array([*library.encode(t or "", add_special_tokens=False).ids, 0], dtype="<u4")
        own = sorted((r.start, r.length, r.ids_crc32, r.piece) for r in rows if r.doc_id == i)
        assert own == [(s, len(ids[s:s + 2048]), zlib.crc32(ids[s:s + 2048].tobytes()), k) for k, s in enumerate(range(0, len(ids), 2048))]
    by = pd.DataFrame([r.asDict() for r in rows]).sort_values(["sequence_id", "offset"])
    assert ((by.groupby("sequence_id").length.cumsum() - by.length) == by.offset).all() and by.groupby("sequence_id").length.sum().max() <= 2048
    assert packing.pack(none, path).isEmpty()


# 5 MinHash

def test_likeness_estimates_jaccard():
    rng, w = random.Random(1), minhash._Words()
    errors = []
    for _ in range(150):
        words = [f"w{rng.randrange(10 ** 6)}" for _ in range(rng.randrange(20, 600))]
        other = list(words)
        for i in rng.sample(range(len(words)), rng.randrange(0, len(words) // 8 + 1)):
            other[i] = "z"
        a, b = ({tuple(x[i:i + 5]) for i in range(len(x) - 4)} for x in (words, other))
        errors.append(minhash.likeness(*(minhash.fingerprint(" ".join(x), w) for x in (words, other))) - len(a & b) / len(a | b))
    assert abs(np.mean(errors)) < 0.01 and np.std(errors) < 0.05


def test_unlike_texts_have_no_bias():
    w = minhash._Words()
    got = [minhash.likeness(minhash.fingerprint(f"{i} " + "a b c d e " * 3 + str(i), w), minhash.fingerprint(f"x{i} y{i} z{i} u{i} v{i} q{i}", w)) for i in range(60)]
    assert np.mean(got) < 0.02


def test_edited_texts_wrap_round(odd, none):
    got = {r.doc_id: r for r in minhash.edited_fingerprints(odd).collect()}
    texts = {i: t or "" for i, t in enumerate(TEXTS) if i != 3}
    order = sorted(texts)
    for i, k in enumerate(order):
        t, n = texts[k], texts[order[(i + 1) % len(order)]]
        e = t[: len(t) - len(t) // 4] + n[: len(t) // 4]
        r = got[k]
        assert (r.n_chars, r.edited_sha256, r.fingerprint, r.edited_fingerprint) == (len(t), hashlib.sha256(e.encode()).hexdigest(), minhash.fingerprint(t), minhash.fingerprint(e))
        assert r.near_next == minhash.likeness(minhash.fingerprint(t), minhash.fingerprint(n))
    assert len(got) == len(order) and minhash.edited_fingerprints(none).isEmpty()
    assert minhash.likeness("", "") == 1 and minhash.likeness("", got[5].fingerprint) == 0 and minhash.likeness(None, "") is None


# 6 mixing

def water(sizes, weights, most=3.0):
    """Targets by resharing the excess until no source is above its limit."""
    target, left, open_ = dict.fromkeys(sizes, 0.0), float(sum(sizes.values())), set(sizes)
    while open_ and left > 1e-9:
        total = sum(weights[s] for s in open_)
        for s in open_:
            target[s] += left * weights[s] / total
        left = sum(max(0, target[s] - most * sizes[s]) for s in open_)
        for s in list(open_):
            if target[s] >= most * sizes[s]:
                target[s] = most * sizes[s]
                open_.remove(s)
    return target


def test_targets_equal_resharing(spark):
    sizes = {"a": 10, "b": 500, "c": 40, "d": 0, None: 90, "Z": 7}
    order = sorted((s for s in sizes if s is not None)) + [None]
    want = water(sizes, {s: (1, 2, 3)[i % 3] for i, s in enumerate(order)})
    got = {r.source: r.target for r in mixing.targets(spark.createDataFrame(list(sizes.items()), "source string, source_size bigint")).collect()}
    assert got == pytest.approx(want)


def test_rounding_keeps_mass_and_expectation():
    rng = np.random.default_rng(2)
    sizes, frac = rng.integers(1, 200, 400), rng.random(400)
    taken = np.zeros(400)
    for seed in range(200):
        x, _ = mixing.settle(np.arange(400), sizes, frac, seed, False)
        assert abs((x * sizes).sum() - (frac * sizes).sum()) < 1e-6 and np.sum((x > 0) & (x < 1)) <= 1
        taken += x
    assert np.abs(taken / 200 - frac).mean() < 0.04


def test_mix_meets_targets_through_the_tree(docs, monkeypatch):
    monkeypatch.setattr(mixing, "CHUNK", 3)
    monkeypatch.setattr(mixing, "FAN_IN", 2)
    a = mixing.mix(docs).toPandas()
    b = mixing.mix(docs.repartition(3)).toPandas()
    assert (a.sort_values("doc_id").taken.values == b.sort_values("doc_id").taken.values).all() and (a.taken <= 3 * a["size"]).all()
    by = a.groupby("source").agg(t=("target", "first"), k=("taken", "sum"), most=("size", "max"))
    assert ((by.t - by.k).abs() <= by.most + 1).all() and len(a) == docs.count()


def test_mix_edges(odd, none):
    rows = mixing.mix(odd).collect()
    assert len(rows) == len(TEXTS) + 1 and all(r.taken == r.copies * r["size"] for r in rows) and mixing.mix(none).isEmpty()
    assert mixing.mixed_documents(odd).columns == odd.columns
    taken = mixing.mixed_documents(odd).groupBy("source").agg(F.sum(mixing.word_count()).alias("k")).collect()
    goal = {r.source: r.target for r in rows}
    assert all(r.k <= 3 * sum(x["size"] for x in rows if x.source == r.source) for r in taken) and set(goal) == {r.source for r in rows}


# 7 rANS

def test_blocks_round_trip_and_checksums_hold():
    rng = np.random.default_rng(0)
    ids = (rng.pareto(1.2, 40000) * 3).astype(np.uint32) % 5000
    table = rans.Table.from_counts(np.bincount(ids, minlength=5000))
    for n in (0, 1, 7, 64, 65, 4097, 40000):
        data = rans.encode_block(ids[:n], table, lanes=64, every=16)
        assert (rans.decode_block(data, table) == ids[:n]).all()
    assert (rans.decode_part(data, table, 3) == ids[3 * 16 * 64: 4 * 16 * 64]).all()
    assert len(data) < 40000 * 2
    with pytest.raises(ValueError):
        rans.decode_block(data[:100] + b"\x01" + data[101:], table)


def test_ids_from_files(odd, none):
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    library, start = Tokenizer.from_file(path), 0
    order = sorted([(-1 if i == 3 else i, t) for i, t in enumerate(TEXTS)] + [(5, TEXTS[5])], key=lambda r: r[0])
    got = sorted((r.start, -1 if r.doc_id is None else r.doc_id, r.n_tokens, r.ids_crc32) for r in rans.round_trip(odd, path).collect())
    for (i, t), row in zip(order, got):
        ids = np.array([*library.encode(t or "", add_special_tokens=False).ids, 2], dtype="<u4")
        assert row == (start, i, len(ids), zlib.crc32(ids.tobytes()))
        start += len(ids)
    assert rans.round_trip(none, path).isEmpty()


def test_files_are_enough_to_decode(odd, tmp_path):
    """Another Python process with a session of its own reads the folder and nothing else."""
    import subprocess
    import sys
    target = f"file://{tmp_path}/ids"
    rans.write_ids(odd, _tokenizer_assets.path("byte_bpe_50k.json"), target)
    want = sorted(map(tuple, rans.read_ids(odd.sparkSession, target).collect()), key=str)
    code = f"""
from pyspark.sql import SparkSession
from dyngraph.llm import rans
s = SparkSession.builder.master('local[1]').config('spark.ui.enabled', 'false').getOrCreate()
print('ROWS', sorted(map(tuple, rans.read_ids(s, {target!r}).collect()), key=str))
"""
    root = os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
    said = subprocess.run([sys.executable, "-c", code], cwd=root, capture_output=True, text=True, timeout=300)
    assert f"ROWS {want}" in said.stdout
    with pytest.raises(ValueError, match="damaged"):
        rans.Table.from_bytes(b"\0" * 8, 20, 1)


@pytest.mark.parametrize("limits,binds", [(dict(max_docs=2), "docs"), (dict(max_attention=40_000), "attention"), (dict(max_docs=3, max_attention=300_000), "both")])
def test_each_capacity_binds(spark, limits, binds):
    """With limits the sequences keep all of them, and need more room than tokens alone would."""
    rng = random.Random(8)
    rows = [(i, " ".join(f"w{rng.randrange(99)}" for _ in range(rng.randrange(1, 200)))) for i in range(120)]
    docs, path = spark.createDataFrame(rows, "doc_id bigint, text string"), _tokenizer_assets.path("word_bpe_49k.json")
    free = packing.pack(docs, path, max_tokens=1024).toPandas()
    held = packing.pack(docs, path, max_tokens=1024, **limits).toPandas()
    by = held.groupby("sequence_id").agg(docs=("length", "size"), tokens=("length", "sum"), cost=("length", lambda n: (n * n).sum()))
    assert len(held) == len(free) and (by.tokens <= 1024).all() and by.docs.max() <= limits.get("max_docs", 10 ** 9)
    assert (by.cost[by.docs > 1] <= limits.get("max_attention", 10 ** 12)).all()
    assert held.sequence_id.nunique() > free.sequence_id.nunique()
    if binds != "attention":
        assert by.docs.max() == limits["max_docs"]


@pytest.mark.parametrize("name", ["word_bpe_49k.json", "byte_bpe_50k.json"])
def test_encoder_equals_the_library(name, docs):
    e, library = tokens.Encoder(_tokenizer_assets.path(name), room=500), Tokenizer.from_file(_tokenizer_assets.path(name))
    texts = TEXTS + SPECIAL + ["a  b", " lead", "tail ", "don't I'LL", "İΣΑΣ", "<|endoftext|> x", "!\x1c!", "a\x00b", "q\nw", "a ́b", "ab　c"] + [r.text for r in docs.select("text").collect()]
    for t, ids in zip(texts, e.encode_batch(pa.array(texts, pa.string()))):
        assert list(ids) == library.encode(t or "", add_special_tokens=False).ids
    plain = tokens.Encoder(_tokenizer_assets.path(name), special=False)
    library.encode_special_tokens = True
    for t, ids in zip(SPECIAL, plain.encode_batch(pa.array(SPECIAL, pa.string()))):
        assert list(ids) == library.encode(t, add_special_tokens=False).ids


def test_encoder_hands_arrow_no_large_pool_at_once(monkeypatch):
    path, given, find = _tokenizer_assets.path("word_bpe_49k.json"), [], tokens.pc.index_in
    monkeypatch.setattr(tokens.pc, "index_in", lambda values, value_set: given.append(len(value_set)) or find(values, value_set=value_set))
    texts = [" ".join(f"w{(i * 7 + k) % 3000}x" for k in range(40)) for i in range(400)]
    e, library = tokens.Encoder(path, room=2500, part=300), Tokenizer.from_file(path)
    for at in range(0, 400, 5):
        for t, ids in zip(texts[at:at + 5], e.encode_batch(pa.array(texts[at:at + 5]))):
            assert list(ids) == library.encode(t, add_special_tokens=False).ids
    assert len(e.sizes) == sum(map(len, e.pool)) > 300 and max(given) < 300 + 5 * 40


def test_packing_sends_workers_batches_of_few_bytes(spark, monkeypatch):
    key, seen, write = "spark.sql.execution.arrow.maxBytesPerBatch", {}, packing.materialise
    before = spark.conf.get(key)
    monkeypatch.setattr(packing, "materialise", lambda df, name: seen.update({name: spark.conf.get(key)}) or write(df, name))
    docs = spark.createDataFrame([(i, "ab cd " * 150_000) for i in range(9)], "doc_id bigint, text string").coalesce(1)
    rows = packing.pack(docs, _tokenizer_assets.path("word_bpe_49k.json"))
    assert seen["pack-pieces"] == str(packing.BATCH) and spark.conf.get(key) == before
    ids = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json")).encode("ab cd " * 150_000, add_special_tokens=False).ids
    assert rows.agg(F.sum("length")).first()[0] == 9 * (len(ids) + 1)


def test_rans_sends_workers_batches_of_few_bytes(spark, monkeypatch, tmp_path):
    """Every step that writes the files gets texts and ids in batches of few bytes, and tokenises in slices of few bytes."""
    def bounded(step, limit):
        def run(batches, *args):
            def seen():
                for b in batches:
                    assert b.num_rows == 1 or b.nbytes <= limit, (b.num_rows, b.nbytes)
                    yield b
            return step(seen(), *args)
        return run

    key, path, text = "spark.sql.execution.arrow.maxBytesPerBatch", _tokenizer_assets.path("byte_bpe_50k.json"), "ab cd " * 150_000
    before, one = spark.conf.get(key), len(text)
    for name in ("_token_batches", "_count_batches", "_block_batches"):
        monkeypatch.setattr(rans, name, bounded(getattr(rans, name), 4_000_000 + 2 * one))
    docs = spark.createDataFrame([(i, text) for i in range(12)], "doc_id bigint, text string").coalesce(1)
    rans.write_ids(docs, path, f"file://{tmp_path}/ids")
    assert spark.conf.get(key) == before
    ids = np.array([*Tokenizer.from_file(path).encode(text, add_special_tokens=False).ids, 2], dtype="<u4")
    got = sorted(tuple(r) for r in rans.read_ids(spark, f"file://{tmp_path}/ids").collect())
    assert got == [(i, i * len(ids), len(ids), zlib.crc32(ids.tobytes())) for i in range(12)]
    monkeypatch.undo()
    sizes, encode = [], tokens.Encoder.encode_arrow
    monkeypatch.setattr(tokens.Encoder, "encode_arrow", lambda self, texts: sizes.append(texts.nbytes) or encode(self, texts))
    batch = pa.RecordBatch.from_arrays([pa.array(range(12), pa.int64()), pa.array([text] * 12)], names=["doc_id", "text"])
    out, = rans._token_batches([batch], path, 2, True)
    assert max(sizes) <= 5_000_000 + one and out.column(3).to_pylist() == [ids.astype("<u2").tobytes()] * 12


# 8 secrets

def test_forest_on_unseen_findings():
    forest, right, n = secrets.train(), 0, 0
    for text, path, label in secrets.labelled_findings(seed=99, each=200):
        found = secrets.scan_text(text, path, forest)
        if found:
            right += (max(found, key=lambda f: f[1])[3] >= 0.5) == bool(label)
            n += 1
    assert n > 300 and right / n > 0.97


def test_planted_tokens_are_found(spark, odd, none):
    """Precision and recall against what is planted in the documents, which the forest never saw."""
    import re
    docs = spark.read.parquet("/root/testdata/sf0.1/documents.parquet").select("doc_id", "text", "source")
    truth = set()
    for r in docs.filter(F.col("text").rlike('(?i)(token|secret|password|key) = "')).collect():
        truth |= {(r.doc_id, m.start(1), len(m[1])) for m in re.finditer(r'(?:token|secret|password|key) = "([0-9A-Za-z]{16,})"', r.text, re.I)}
    found = {(r.doc_id, r.start, r.length) for r in secrets.scan(docs, show=False).collect()}
    assert len(truth) > 50
    assert len(found & truth) / len(truth) > 0.99 and len(found & truth) / len(found) > 0.95
    assert secrets.scan(odd).filter("secret").count() == 0 and secrets.scan(none).isEmpty()
    assert secrets.scan(odd, path="source").count() == secrets.scan(odd).count()


def test_candidates_of_any_length_and_symbols():
    m = lambda text: [secrets.found_in(x)[0] for x in secrets.CANDIDATE.finditer(text)]
    long = "aB3" * 5000
    assert m(f"key={long}") == [long] and m("n" * 900 + " = abcdefgh1") == ["n" * 900, "abcdefgh1"][-1:]
    assert m('password: "p@ss!w0rd#%"') == ["p@ss!w0rd#%"] and m("pwd='a&b*c(d)e'") == ["a&b*c(d)e"]
    assert secrets.path_before("see app/conf.yaml and src/a.py: key=1", 33) == "src/a.py" and secrets.path_before("none here", 5) == ""


# 9 GIF

@pytest.mark.parametrize("kind", ["random", "zero", "text"])
def test_gif_round_trip(kind):
    for n in (64, 640, 64 * 1100, 64 * 3000):
        data = {"random": os.urandom(n), "zero": bytes(n), "text": (b"the quick brown fox " * n)[:n]}[kind]
        assert b"".join(f.indices.tobytes() for f in gif.read_gif(gif.encode_gif(data))[3]) == data


def test_truncated_gif_is_seen():
    import struct
    stream = gif.lzw_encode(bytes(10), 2)
    data = b"GIF89a" + struct.pack("<HHBBB", 4, 4, 0x81, 0, 0) + bytes(12) + b"," + struct.pack("<HHHHB", 0, 0, 4, 4, 0) + b"\x02" + bytes((len(stream),)) + stream + b"\x00;"
    with pytest.raises(ValueError, match="ends early"):
        list(gif.read_gif(data)[3])


def test_deferred_clear_and_small_code_sizes():
    rng = random.Random(1)
    for size in (2, 3, 4, 8):
        pixels = bytes(rng.randrange(1 << size) for _ in range(9000))
        assert gif.lzw_decode(gif.lzw_encode(pixels, size), size, len(pixels)) == pixels


def test_disposal_transparency_palettes_and_timing():
    import struct
    palette = bytes([0, 0, 0, 255, 0, 0, 0, 255, 0, 0, 0, 255])

    def frame(pixels, w, h, left=0, top=0, disposal=0, clear=None, delay=5, flags=0, local=b""):
        stream = gif.lzw_encode(bytes(pixels), 2)
        return (b"!\xf9\x04" + struct.pack("<BHBB", disposal << 2 | (clear is not None), delay, clear or 0, 0) + b"," + struct.pack("<HHHHB", left, top, w, h, flags) + local
                + b"\x02" + bytes((len(stream),)) + stream + b"\x00")
    data = b"GIF89a" + struct.pack("<HHBBB", 2, 2, 0x81, 0, 0) + palette + frame([1] * 4, 2, 2) + frame([2, 0, 0, 2], 2, 2, clear=0, disposal=3, delay=7) \
        + frame([3], 1, 1, 1, 1, disposal=2) + frame([1], 1, 1, flags=0x80, local=bytes([9, 9, 9, 7, 7, 7])) + b";"
    shown = [(start, delay, c.tolist()) for start, delay, c in gif.frames(data)]
    red, green, blue, black = [255, 0, 0], [0, 255, 0], [0, 0, 255], [0, 0, 0]
    assert shown[0] == (0, 50, [[red, red], [red, red]]) and shown[1] == (50, 70, [[green, red], [red, green]])
    assert shown[2] == (120, 50, [[red, red], [red, blue]]) and shown[3] == (170, 50, [[[7, 7, 7], red], [red, black]])


def test_interlaced_rows():
    import struct
    rows = [0, 1, 2, 3, 0, 1, 2, 3, 1, 1]
    order = [*range(0, 10, 8), *range(4, 10, 8), *range(2, 10, 4), *range(1, 10, 2)]
    stream = gif.lzw_encode(bytes(rows[i] for i in order), 2)
    data = b"GIF89a" + struct.pack("<HHBBB", 1, 10, 0x81, 0, 0) + bytes(12) + b"," + struct.pack("<HHHHB", 0, 0, 1, 10, 0x40) + b"\x02" + bytes((len(stream),)) + stream + b"\x00;"
    assert next(gif.read_gif(data)[3]).indices.ravel().tolist() == rows


def test_media_columns(odd, none):
    for r in gif.media_columns(odd).collect():
        if r.doc_id is not None:
            raw = (TEXTS[r.doc_id] or "").encode()
            payload = raw + bytes(-len(raw) % 64 if raw else 64)
            assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == (len(raw), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-64:]))
    assert gif.media_columns(none).isEmpty() and gif.timed_frames(gif.store(odd)).count() >= len(TEXTS)


# 10 WARC

def test_warc_records(spark):
    big = "<p>" + "ab" * 200_000
    rows = [(1, "u", big), (2, "u\r\nx", big), (9, None, big), (3, "u", None), (4, "u", "é" * 499), (5, "u", "é" * 499), (6, "u", "y" * 1000), (6, "u", "y" * 1000), (None, "u", big)]
    pages = spark.createDataFrame([(*r, 1) for r in rows], "page_id bigint, url string, html string, sha1 int")
    chunks = warc.write_records(pages)
    got = sorted(warc.read_records(chunks).collect(), key=lambda r: (r.page_id or 0))
    for r, (page, url, html) in zip(got, sorted(rows, key=lambda r: r[0] or 0)):
        data = (html or "").encode()
        assert (r.page_id, r.payload_bytes, r.payload_digest) == (page, len(data), hashlib.sha1(data).hexdigest())
    kinds = {r.page_id: (r.record_type, r.refers_to) for r in got}
    assert kinds == {None: ("revisit", 9), 1: ("revisit", 9), 2: ("revisit", 9), 9: ("response", None), 3: ("response", None), 4: ("response", None), 5: ("response", None), 6: ("response", None)}
    assert chunks.agg(F.max(F.length("data"))).first()[0] <= warc.CHUNK
    assert warc.round_trip(pages.limit(0)).isEmpty()


def test_archives_are_valid_records(spark):
    """A plain reader of the concatenated bytes finds every record by its Content-Length, and revisits name their response."""
    rows = [(1, "u", "x" * 150_000), (2, "v", "x" * 150_000), (3, "w", "short"), (4, "z", None)]
    chunks = warc.write_records(spark.createDataFrame(rows, "page_id bigint, url string, html string")).toPandas().sort_values(["record_id", "chunk_no"])
    data, records = b"".join(bytes(d) for d in chunks.data), []
    while data:
        head, rest = data.split(b"\r\n\r\n", 1)
        fields = dict(line.split(": ", 1) for line in head.decode().split("\r\n")[1:])
        size = int(fields["Content-Length"])
        assert rest[size:size + 4] == b"\r\n\r\n"
        records.append((fields, rest[:size]))
        data = rest[size + 4:]
    by = {f["X-Page-ID"]: (f, body) for f, body in records}
    assert len(records) == 4 and by["1"][0]["WARC-Refers-To"] == by["2"][0]["WARC-Record-ID"] and by["1"][1] == b""
    assert by["2"][1].startswith(b"HTTP/1.1 200 OK\r\n") and by["2"][1].endswith(b"\r\n\r\n" + b"x" * 150_000) and by["4"][1].endswith(b"\r\n\r\n")
    assert len({f["WARC-Record-ID"] for f, _ in records}) == 4


def test_damaged_chunk_is_seen(spark):
    pages = spark.createDataFrame([(1, "u", "z" * 200_000)], "page_id bigint, url string, html string")
    chunks = warc.write_records(pages).withColumn("data", F.when(F.col("chunk_no") == 2, F.encode(F.lit("wrong"), "UTF-8")).otherwise(F.col("data")))
    with pytest.raises(Exception, match="damaged"):
        warc.read_records(chunks).collect()


# all

def test_oracles(spark, sf):
    con = duckdb.connect()
    for t in ("documents", "pages"):
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    for name, sql in queries.oracle_sql().items():
        a = queries.queries()[name](spark, sf).toPandas()
        b = con.sql(sql).df()[list(a.columns)]
        key = a.columns[0]
        pd.testing.assert_frame_equal(a.sort_values(key).reset_index(drop=True), b.sort_values(key).reset_index(drop=True), check_dtype=False)


def test_pipeline_stages_equal_their_twins(spark, sf, docs):
    """Every stage against a plain twin on its own input: scored rows, SQL, all pairs, and the mix's and packing's rules."""
    import corpus_pipeline

    from tests.llm.test_near_copies import brute_groups
    held, after = docs, {}
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, held, sf).toPandas()
        own = held.toPandas()
        if name == "toxicity":
            model = toxicity.train(held, spark.read.parquet(f"{sf}/labels.parquet"))
            slots = toxicity._Slots(model.bits)
            p = model.exceed(np.array([model.score(toxicity.features(t, slots)) for t in own.text]))[:, 0]
            assert sorted(out.doc_id) == sorted(own.doc_id[p < toxicity.REJECT])
        elif name == "line_dedup":
            con = duckdb.connect()
            con.register("documents", own)
            want = con.sql(line_dedup.ORACLE + line_dedup.ORACLE_ROWS).df()
            assert {r.doc_id: hashlib.md5(r.text.encode()).hexdigest() for r in out.itertuples() if r.text is not None} == {r.doc_id: r.text_md5 for r in want.itertuples() if r.text_md5 is not None and not pd.isna(r.text_md5)}
        elif name == "near_dedup":
            assert set(out.doc_id) == set(brute_groups([(r.doc_id, r.text) for r in own.itertuples()]).values())
        elif name == "mixing":
            words = lambda f: f.assign(n=[len((t or "").split()) for t in f.text]).groupby("source", dropna=False).n
            had, took = words(own).sum(), words(out).sum()
            order = sorted(s for s in had.index if s is not None)
            goal = water({s: int(had[s]) for s in order}, {s: (1, 2, 3)[i % 3] for i, s in enumerate(order)})
            assert all(abs(goal[s] - took.get(s, 0)) <= words(own).max()[s] + 1 for s in order) and out.doc_id.value_counts().max() <= 3
        else:
            library = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
            assert out.length.sum() == sum(len(e.ids) + 1 for e in library.encode_batch([t or "" for t in own.text], add_special_tokens=False))
            by = out.sort_values(["sequence_id", "offset"])
            assert ((by.groupby("sequence_id").length.cumsum() - by.length) == by.offset).all() and by.groupby("sequence_id").length.sum().max() <= 2048
            break
        held = spark.createDataFrame(out, held.schema)


def test_pipeline(spark, sf, docs):
    import corpus_pipeline

    held = docs
    for name, stage in corpus_pipeline.STAGES[:-1]:
        held = stage(spark, held, sf)
        assert held.columns == docs.columns, name
    assert corpus_pipeline.ORACLE_SQL is None and len(corpus_pipeline.STAGES) == 5
    out = corpus_pipeline.run(spark, sf)
    assert out.groupBy("sequence_id").agg(F.sum("length").alias("n")).filter("n > 2048").isEmpty()


def test_media_features_are_those_of_the_composed_frames():
    import struct

    import pyarrow as pa
    stream = [gif.lzw_encode(bytes(p), 2) for p in ([1] * 4, [2, 0, 0, 2], [3])]
    data = b"GIF89a" + struct.pack("<HHBBB", 2, 2, 0x81, 0, 0) + bytes([0, 0, 0, 255, 0, 0, 0, 255, 0, 0, 0, 255])
    for part, (w, disposal, clear) in zip(stream, ((2, 0, None), (2, 3, 0), (1, 2, None))):
        data += b"!\xf9\x04" + struct.pack("<BHB", disposal << 2 | (clear is not None), 5, clear or 0) + b"\0," + struct.pack("<HHHHB", 0, 0, w, w, 0) + b"\x02" + bytes((len(part),)) + part + b"\x00"
    row = pa.RecordBatch.from_arrays([pa.array([1]), pa.array([4]), pa.array([data + b";"])], names=["doc_id", "n_bytes", "media"])
    feature = next(gif._feature_batches(iter([row]))).column(7)[0].as_py()
    want = sum(gif.histogram(canvas) for _, _, canvas in gif.frames(data + b";"))
    assert feature == "3:150:" + ",".join(map(str, want.ravel().tolist()))
