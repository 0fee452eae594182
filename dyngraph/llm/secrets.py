"""Secret scan with a random forest that removes false positives.

Candidates are long unbroken tokens and quoted or assigned values, of any length.  Each gets
features from its length, its character transitions (a fixed bigram table learnt with the
forest), the share of it that a word list covers, the path it stands in (a column of the table, or
the nearest path written before it) and the words beside it.  The
forest is trained here on labelled findings: ``labelled_findings`` writes reproducible
examples of credentials and of look-alikes (digests in paths, identifiers, long words,
placeholders, links); real ones can be added in the same form.
"""

from __future__ import annotations

import math
import random
import re
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dyngraph.plans.durable import ship_code

CANDIDATE = re.compile(
    r"(?<![A-Za-z0-9_.-])(?P<key>[A-Za-z0-9_.-]{2,}+)\s{0,3}(?:=>|:=|=|:)\s{0,3}(?:\"(?P<double>[^\"\s]{8,}+)\"|'(?P<single>[^'\s]{8,}+)'|[\"']?(?P<value>[A-Za-z0-9+/_=.~-]{8,}+))"
    r"|(?P<bare>[A-Za-z0-9+/_=-]{20,}+)")
GROUPS = ("double", "single", "value", "bare")
PATH = re.compile(r"(?<![\w./~-])(?:[\w.~-]{1,64}/){1,8}[\w.-]{1,64}|(?<![\w./~-])\.?[\w-]{1,64}\.(?:py|js|ts|go|rb|java|ya?ml|json|toml|ini|env|cfg|conf|lock|sum|md|txt)\b|(?<![\w./~-])\.env\b")
BEFORE = 200  # characters before a value in which a path is looked for
# fixed values: names that announce a credential, and words of neighbouring prose
KEYS = ("token", "secret", "password", "passwd", "pwd", "apikey", "api_key", "access_key", "auth", "bearer", "credential", "private_key", "client_secret")
CALM = ("sha256", "sha1", "md5", "checksum", "digest", "commit", "uuid", "id", "etag", "revision", "version", "path", "url", "href", "example")
PLACEHOLDER = re.compile(r"(?i)(.)\1{5,}|example|changeme|placeholder|your[_-]?|dummy|sample|x{4,}|123456|todo")
LETTERS = "abcdefghijklmnopqrstuvwxyz0123456789+/_=-."
_AT = {c: i for i, c in enumerate(LETTERS)}


def transitions(words: list[str]) -> np.ndarray:
    """Log probabilities of neighbouring characters in ordinary words."""
    counts = np.full((len(LETTERS), len(LETTERS)), 0.5)
    for w in words:
        for a, b in zip(w, w[1:]):
            if a in _AT and b in _AT:
                counts[_AT[a], _AT[b]] += 1
    return np.log(counts / counts.sum(axis=1, keepdims=True))


def entropy(value: str) -> float:
    counts = [value.count(c) for c in set(value)]
    return -sum(n / len(value) * math.log2(n / len(value)) for n in counts) if value else 0.0


def coverage(value: str, words: frozenset) -> float:
    """Share of the characters inside letter runs' longest known words (greedy)."""
    low, covered, at = value.lower(), 0, 0
    while at < len(low):
        for size in range(min(12, len(low) - at), 2, -1):
            if low[at: at + size] in words:
                covered, at = covered + size, at + size
                break
        else:
            at += 1
    return covered / len(value) if value else 0.0


def found_in(match: re.Match) -> tuple[str, int]:
    """(value, where it starts) of a candidate."""
    group = next(g for g in GROUPS if match[g])
    return match[group], match.start(group)


def path_before(text: str, start: int) -> str:
    """The nearest path or file name written before a value; empty if there is none."""
    last = ""
    for m in PATH.finditer(text, max(0, start - BEFORE), start):
        last = m[0]
    return last


def features(text: str, match: re.Match, path: str, table: np.ndarray, words: frozenset) -> list[float]:
    value, at = found_in(match)
    path = path or path_before(text, match.start())
    key = (match["key"] or "").lower()
    start, end = match.span()
    before = text[max(0, start - 40): start].lower()
    after = text[end: end + 20].lower()
    steps = [(_AT[a], _AT[b]) for a, b in zip(value.lower(), value.lower()[1:]) if a in _AT and b in _AT]
    around = before.split()[-4:] + after.split()[:2]
    kinds = [bool(re.search(p, value)) for p in ("[a-z]", "[A-Z]", "[0-9]", "[+/=_-]")]
    return [
        min(len(value), 200), sum(table[s] for s in steps) / max(1, len(steps)), coverage(value, words), entropy(value),
        sum(c.isdigit() for c in value) / len(value), float(sum(kinds)), float(bool(re.fullmatch("[0-9a-fA-F]+", value))),
        float(bool(re.fullmatch(r"[0-9a-fA-F]{8}(-[0-9a-fA-F]{4}){3}-[0-9a-fA-F]{12}", value))),
        float(any(k in key for k in KEYS)), float(any(k == key or k in around for k in CALM)),
        float(any(k in w for w in around for k in KEYS)), float(bool(PLACEHOLDER.search(value))),
        float(value.count("/") + before[-3:].count("/")), float(text[start - 1: start] in "/\\." if start else 0.0),
        float(bool(re.search(r"(test|spec|example|doc|lock|sum)", path.lower()))), float(bool(re.search(r"(env|conf|secret|key|\.ya?ml|\.ini)", path.lower())))]


def labelled_findings(seed: int = 5, each: int = 900) -> list[tuple[str, str, int]]:
    """(text, path, label) examples: 1 for a credential, 0 for a look-alike."""
    rng = random.Random(seed)
    hexes, mixed = "0123456789abcdef", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789"
    syllables = ["an", "ther", "ing", "tion", "ver", "schaft", "ment", "los", "eau", "heit", "keit", "ado", "ble", "un", "re", "st", "ou", "ent"]
    word = lambda n=None: "".join(rng.choice(syllables) for _ in range(n or rng.randint(1, 3)))
    draw = lambda letters, n: "".join(rng.choice(letters) for _ in range(n))
    prose = lambda: " ".join(word() for _ in range(rng.randint(1, 5)))
    out = []
    for _ in range(each):
        value = draw(hexes, rng.choice([32, 40, 48, 64])) if rng.random() < 0.5 else draw(mixed, rng.randint(20, 64))
        value = value.upper() if rng.random() < 0.15 else value
        key = rng.choice(KEYS) if rng.random() < 0.9 else rng.choice(["k", "value", "cred"])
        key = key.upper() if rng.random() < 0.2 else key
        quote = rng.choice(['"', "'", ""])
        if rng.random() < 0.1:
            value, quote = draw(mixed + "!#$%&*?@^", rng.randint(10, 24)), rng.choice(['"', "'"])
        place = rng.choice(["", "app/.env", "conf/app.yaml", "src/main.py"])
        lead = f"in {place}: " if place and rng.random() < 0.5 else ""
        out.append((f"{prose()} {lead}{key}{rng.choice([' = ', '=', ': '])}{quote}{value}{quote} {prose()}", "" if lead else place, 1))
        fake = rng.randrange(7)
        text = [lambda: f"{prose()} {word(rng.randint(7, 12))} {prose()}",
                lambda: f"{prose()} sha256 {draw(hexes, 64)} {prose()}",
                lambda: f"{rng.choice(['commit', 'digest', 'md5', 'checksum'])}: {draw(hexes, rng.choice([32, 40]))} {prose()}",
                lambda: f"uuid = {'-'.join(draw(hexes, n) for n in (8, 4, 4, 4, 12))}",
                lambda: f"{rng.choice(KEYS)} = \"{rng.choice(['x' * 24, 'your_token_goes_here', 'changeme-changeme', 'EXAMPLEKEYEXAMPLE', '0' * 32])}\"",
                lambda: f"url: /{word(2)}/{word(3)}/{word(2)}/{draw(hexes, 16)}.png",
                lambda: f"{word()}{rng.choice(['%%%', '***', ': '])}{word(rng.randint(3, 9))} {prose()}"][fake]()
        out.append((text, rng.choice(["", "docs/readme", "go.sum", "test/fixture", "package.lock"]), 0))
    return out


@dataclass
class Forest:
    trees: list
    table: np.ndarray
    words: frozenset

    def probability(self, rows: np.ndarray) -> np.ndarray:
        total = np.zeros(len(rows))
        for feature, cut, left, right, value in self.trees:
            at = np.zeros(len(rows), dtype=np.int64)
            while (inner := feature[at] >= 0).any():
                f = np.maximum(feature[at], 0)
                down = np.where(rows[np.arange(len(rows)), f] <= cut[at], left[at], right[at])
                at = np.where(inner, down, at)
            total += value[at]
        return total / len(self.trees)


def _grow(x: np.ndarray, y: np.ndarray, rng: np.random.Generator, depth: int, least: int):
    nodes = []

    def split(rows, level):
        nodes.append([-1, 0.0, 0, 0, float(y[rows].mean())])
        me = len(nodes) - 1
        if level == depth or len(rows) < 2 * least or y[rows].min() == y[rows].max():
            return me
        best = (np.inf,)
        for f in rng.choice(x.shape[1], max(1, int(math.sqrt(x.shape[1]))), replace=False):
            order = np.argsort(x[rows, f], kind="stable")
            v, label = x[rows, f][order], y[rows][order]
            n = np.arange(1, len(rows))
            ones = np.cumsum(label)[:-1]
            gini = ones * (1 - ones / n) + (label.sum() - ones) * (1 - (label.sum() - ones) / (len(rows) - n))
            gini = np.where((v[1:] > v[:-1]) & (n >= least) & (len(rows) - n >= least), gini, np.inf)
            k = int(np.argmin(gini))
            if gini[k] < best[0]:
                best = (gini[k], f, (v[k] + v[k + 1]) / 2)
        if best[0] < np.inf:
            low = x[rows, best[1]] <= best[2]
            nodes[me][0], nodes[me][1] = int(best[1]), float(best[2])
            nodes[me][2], nodes[me][3] = split(rows[low], level + 1), split(rows[~low], level + 1)
        return me

    split(rng.integers(0, len(x), len(x)), 0)
    return tuple(np.array(c) for c in zip(*nodes))


def train(findings: list[tuple[str, str, int]] | None = None, trees: int = 40, depth: int = 9, least: int = 3, seed: int = 3) -> Forest:
    """Random forest over the candidates of labelled findings (the last candidate carries the label)."""
    findings = findings or labelled_findings()
    ordinary = [w for text, _, label in findings for w in re.findall(r"[a-z]{3,}", text.lower()) if len(w) < 16]
    words, table = frozenset(w for w in ordinary if len(w) <= 12), transitions(ordinary)
    rows, labels = [], []
    for text, path, label in findings:
        found = list(CANDIDATE.finditer(text))
        if found:
            m = max(found, key=lambda m: len(found_in(m)[0]))
            rows.append(features(text, m, path, table, words))
            labels.append(label)
    x, y = np.array(rows), np.array(labels, dtype=float)
    rng = np.random.default_rng(seed)
    return Forest([_grow(x, y, rng, depth, least) for _ in range(trees)], table, words)


def scan_text(text: str | None, path: str | None, forest: Forest) -> list[tuple[int, int, str, float]]:
    """(start, length, name before it, probability) of every candidate of a whole text."""
    text, path = text or "", path or ""
    found = list(CANDIDATE.finditer(text))
    if not found:
        return []
    p = forest.probability(np.array([features(text, m, path, forest.table, forest.words) for m in found]))
    spots = [found_in(m) for m in found]
    return [(at, len(value), (m["key"] or "").lower(), float(q)) for m, (value, at), q in zip(found, spots, p)]


def _scan_batches(batches, sent, threshold, show):
    for b in batches:
        rows = []
        for i, (path, text) in enumerate(zip(b.column(1).to_pylist(), b.column(2).to_pylist())):
            for start, size, key, p in scan_text(text, path, sent.value):
                if p >= threshold or show:
                    rows.append((i, start, size, key, round(p, 6), p >= threshold))
        cols = list(zip(*rows)) if rows else [[]] * 6
        kinds = (pa.int64(), pa.int64(), pa.string(), pa.float64(), pa.bool_())
        yield pa.RecordBatch.from_arrays([b.column(0).take(pa.array(cols[0], pa.int32())), *(pa.array(c, k) for c, k in zip(cols[1:], kinds))],
                                         names=["doc_id", "start", "length", "name", "probability", "secret"])


def scan(docs: DataFrame, forest: Forest | None = None, path: str | None = None, threshold: float = 0.5, show: bool = True) -> DataFrame:
    """documents -> one row per candidate: doc_id, start, length (code points), name, probability, secret.

    Whole texts are scanned; null and empty ones have no candidates.  With ``show=False`` only
    findings kept by the forest are returned.  ``path`` names a column with the path of a text, where
    there is one; otherwise, and for a null, the nearest path written before a value is taken.
    Repeated rows repeat their findings.
    """
    ship_code(docs.sparkSession)
    sent = docs.sparkSession.sparkContext.broadcast(forest or train())
    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", (F.col(path) if path else F.lit(None).cast("string")).alias("__path"), "text").mapInArrow(
        lambda it: _scan_batches(it, sent, threshold, show),
        f"doc_id {kind}, start bigint, length bigint, name string, probability double, secret boolean")
