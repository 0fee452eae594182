"""Plain-Python twins of the engine's methods, for brute-force comparison."""

from collections import defaultdict
from fractions import Fraction


def queue_replay(ops, newest=False):
    """Surviving seqs of (seq, op, src, dst) by replaying every pair's queue."""
    held = defaultdict(list)
    for seq, op, src, dst in sorted(ops):
        q = held[src, dst]
        if op > 0:
            q.append(seq)
        elif q:
            q.pop(-1 if newest else 0)
    return sorted(s for q in held.values() for s in q)


def temporal_paths(arcs):
    """All simple paths of increasing labels: (first, last, number of arcs, inner vertices)."""
    out = []

    def walk(path, lam):
        for a, b, label in arcs:
            if a == path[-1] and label > lam and b not in path:
                out.append((path[0], b, len(path), tuple(path[1:])))
                walk([*path, b], label)

    for s in {a for a, _, _ in arcs}:
        walk([s], -1)
    return out


def temporal_scores(arcs):
    """(hops, betweenness) by enumeration, in exact fractions."""
    paths = temporal_paths(arcs)
    hops = {}
    for s, t, n, _ in paths:
        hops[s, t] = min(n, hops.get((s, t), n))
    best = defaultdict(list)
    for s, t, n, inner in paths:
        if n == hops[s, t]:
            best[s, t].append(inner)
    score = defaultdict(Fraction)
    for found in best.values():
        for inner in found:
            for v in inner:
                score[v] += Fraction(1, len(found))
    return hops, {v: float(x) for v, x in score.items()}


def both(edges):
    return [*edges, *((b, a, lam) for a, b, lam in edges)]
