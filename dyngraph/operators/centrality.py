"""Centrality: temporal and static betweenness, stress, closeness, edge importance, degree (K15-K22)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dyngraph.operators.temporal import contacts_by_source, states, summary
from dyngraph.operators.traverse import bfs, one_sent, union_all, unsent
from dyngraph.plans.durable import counted, materialise, partitioned, tidy
from dyngraph.plans.ordering import running_start
from dyngraph.sources.rmat import lehmer


def sample_sources(vertices: DataFrame, k: int, seed: int = 7) -> DataFrame:
    """k vertices of the least hash: a fixed random sample; k is independent of the graph's size."""
    return vertices.select("vid").distinct().orderBy(lehmer(F.col("vid"), seed), "vid").limit(k)


def _bounded(vertices: DataFrame, max_exact: int | None) -> int:
    """Number of vertices; exact scores of all pairs are refused above ``max_exact`` where a caller sets it."""
    n = vertices.select("vid").distinct().count()
    if max_exact is not None and n > max_exact:
        raise ValueError(f"exact scores of {n} vertices; sample sources or raise max_exact")
    return n


def _backward(levels: list[DataFrame], hops: DataFrame | None, steps: DataFrame, follows: str, stress: bool, name: str) -> list[DataFrame]:
    """Credits per state, from the last level to the first.

    A state's credit is what one path arriving in it is worth: 1/sigma_st (1 for stress) if it
    ends a shortest path there, plus the credits of all states that continue it.  Without ``hops``
    every state but a root ends one, as in a search that takes a vertex once.
    """
    worth = F.lit(1.0) if stress else 1.0 / F.col("sigma").cast("double")
    if hops is not None:
        ends = hops.select(F.col("s").alias("root"), F.col("t").alias("vid"), "hops", worth.alias("worth"))
    out, later = [], None
    for level in range(len(levels) - 1, -1, -1):
        rows = levels[level].durable_rows
        if hops is None:
            own = levels[level].withColumn("here", F.when(F.col("level") > 0, worth).otherwise(0.0))
        else:
            own = levels[level].join(unsent(ends, hops.durable_rows), ["root", "vid"], "left").select(
                "root", "vid", "lam", "level", "sigma", F.when(F.col("hops") == F.col("level"), F.col("worth")).otherwise(0.0).alias("here"))
        if later is None:
            credit = own.withColumn("on", F.lit(0.0))
        else:
            nxt = later.select("root", F.col("vid").alias("dst"), F.col("lam").alias("next"), (F.col("here") + F.col("on")).alias("c"))
            left = levels[level].select("root", "vid", "lam", "level")
            given = (unsent(left, rows).join(steps, left["vid"] == steps["src"]).filter(follows)
                     .join(unsent(nxt, levels[level + 1].durable_rows), ["root", "dst", "next"])
                     .groupBy("root", "vid", "lam").agg(F.sum(F.col("c") * F.col("times")).alias("on")))
            credit = own.join(unsent(given, rows), ["root", "vid", "lam"], "left").fillna(0.0, ["on"])
        later = materialise(credit, f"{name}-back{level}")
        out.append(later)
    return out


def _score(credits: list[DataFrame], scale: float) -> DataFrame:
    """Only what goes on through a state counts for its vertex; roots don't score."""
    return union_all(credits).filter("root <> vid and on > 0").groupBy("vid").agg(
        (F.sum(F.col("sigma").cast("double") * F.col("on")) * scale).alias("score"))


def _full(score: DataFrame, vertices: DataFrame, n: int) -> DataFrame:
    return vertices.select("vid").distinct().join(unsent(score, n), "vid", "left").select("vid", F.coalesce("score", F.lit(0.0)).alias("score"))


@tidy
def temporal_betweenness(arcs: DataFrame, vertices: DataFrame, sources: int | None = None, seed: int = 7, stress: bool = False,
                         source_batch: int | None = None, max_exact: int | None = None, name: str = "tbc") -> DataFrame:
    """(vid, score): exact from all vertices, or from ``sources`` sampled ones, scaled by n / k.

    ``source_batch`` bounds how many roots share a round.  States grow with the number of roots:
    ``max_exact`` refuses exact runs above so many vertices, by default none.
    """
    n = _bounded(vertices, max_exact) if sources is None else vertices.select("vid").distinct().count()
    roots = materialise(vertices.select("vid").distinct() if sources is None else sample_sources(vertices, sources, seed), f"{name}-roots")
    used = n if sources is None else min(sources, n)
    steps = contacts_by_source(arcs, name)
    parts = -(-used // source_batch) if source_batch else 1
    scores = []
    for part in range(parts):
        own = roots if parts == 1 else roots.filter(F.pmod(lehmer(F.col("vid"), 99), F.lit(parts)) == part)
        levels = states(arcs, own, steps=steps, name=name)
        hops, _ = counted(summary(levels), f"{name}-hops")
        scores.append(_score(_backward(levels, hops, steps, "next > lam", stress, name), n / max(1, used)))
    total = union_all(scores).groupBy("vid").agg(F.sum("score").alias("score"))
    return _full(total, vertices, n)


def _static_levels(arcs: DataFrame, roots: DataFrame, name: str, max_level: int | None = None, symmetric: bool = False) -> tuple[list[DataFrame], DataFrame]:
    """One counted table per level, until no vertex is new or ``max_level`` is reached; with ``symmetric`` arcs only the last two levels can be met again."""
    steps = partitioned(arcs.filter("src <> dst").select("src", "dst").distinct().select(
        "src", "dst", F.lit(0).cast("bigint").alias("next"), F.lit(1.0).alias("times")), "src", f"{name}-arcs")
    front, size = counted(roots.select(F.col("vid").alias("root"), "vid").distinct().select(
        "root", "vid", F.lit(0).cast("bigint").alias("lam"), F.lit(0).alias("level"), F.lit(1.0).alias("sigma")), f"{name}-0")
    out, level = [front], 0
    while size and (max_level is None or level < max_level):
        level += 1
        old = out[-2:] if symmetric else out
        seen = union_all(old).select("root", "vid")
        met = unsent(front, size).join(steps, front["vid"] == steps["src"]).groupBy("root", F.col("dst").alias("vid")).agg(F.sum("sigma").alias("sigma"))
        front, size = counted(met.join(unsent(seen, sum(o.durable_rows for o in old)), ["root", "vid"], "left_anti").select(
            "root", "vid", F.lit(0).cast("bigint").alias("lam"), F.lit(level).alias("level"), "sigma"), f"{name}-{level}")
        if size:
            out.append(front)
    return out, steps


@tidy
def betweenness(arcs: DataFrame, vertices: DataFrame, sources: int | None = None, seed: int = 7, stress: bool = False,
                max_exact: int | None = None, max_level: int | None = None, symmetric: bool = False, name: str = "bc") -> DataFrame:
    """(vid, score): labels are ignored; ordered pairs, at most ``max_level`` arcs apart if given; parallel edges count once.

    ``symmetric`` says that every arc has its opposite: a level is then compared with two levels instead of all.
    """
    n = _bounded(vertices, max_exact) if sources is None else vertices.select("vid").distinct().count()
    roots = vertices if sources is None else sample_sources(vertices, sources, seed)
    levels, steps = _static_levels(arcs, roots, name, max_level, symmetric)
    credits = _backward(levels, None, steps, "true", stress, name)
    return _full(_score(credits, n / max(1, min(sources or n, n))), vertices, n)


@tidy
def edge_betweenness(arcs: DataFrame, vertices: DataFrame, max_exact: int | None = None, max_level: int | None = None, name: str = "ebc") -> DataFrame:
    """(src, dst, score): share of ordered pairs' shortest paths that use an arc."""
    _bounded(vertices, max_exact)
    levels, steps = _static_levels(arcs, vertices, name, max_level)
    hops, _ = counted(summary(levels), f"{name}-hops")
    credits = list(reversed(_backward(levels, hops, steps, "true", False, name)))
    parts = []
    for level, (here, there) in enumerate(zip(credits, credits[1:])):
        nxt = there.select("root", F.col("vid").alias("dst"), (F.col("here") + F.col("on")).alias("c"))
        left = here.select("root", "vid", "sigma")
        met = unsent(left, levels[level].durable_rows).join(steps, left["vid"] == steps["src"])
        parts.append(met.join(unsent(nxt, levels[level + 1].durable_rows), ["root", "dst"]).select("src", "dst", (F.col("sigma") * F.col("c")).alias("score")))
    if not parts:
        return steps.select("src", "dst", F.lit(0.0).alias("score")).limit(0)
    return union_all(parts).groupBy("src", "dst").agg(F.sum("score").alias("score"))


def stress(arcs: DataFrame, vertices: DataFrame, temporal: bool = False, max_level: int | None = None) -> DataFrame:
    if temporal:
        return temporal_betweenness(arcs, vertices, stress=True, name="tstress")
    return betweenness(arcs, vertices, stress=True, max_level=max_level, name="stress")


@tidy
def closeness(arcs: DataFrame, vertices: DataFrame, temporal: bool = False, max_exact: int | None = None, max_level: int | None = None) -> DataFrame:
    """(vid, reached, total, score): 1 / sum of distances to what a vertex reaches, statically within ``max_level`` arcs if given."""
    _bounded(vertices, max_exact)
    if temporal:
        d = summary(states(arcs, vertices, name="tclose")).select(F.col("s").alias("vid"), "hops")
    else:
        d = bfs(arcs, vertices, max_level, symmetric=True, name="close").filter("level > 0").select(F.col("root").alias("vid"), F.col("level").alias("hops"))
    return d.groupBy("vid").agg(F.count("*").alias("reached"), F.sum("hops").alias("total")).withColumn("score", 1 / F.col("total"))


def degree(arcs: DataFrame) -> DataFrame:
    return arcs.groupBy(F.col("src").alias("vid")).agg(F.count("*").alias("deg"), F.countDistinct("dst").alias("neighbours"))


def degree_histogram(arcs: DataFrame) -> DataFrame:
    return degree(arcs).groupBy("deg").agg(F.count("*").alias("n"))


def triangles(arcs: DataFrame) -> DataFrame:
    """(a, b, c) of every triangle, found from each pair's lower-degree end.

    Arcs point from the lower to the higher (degree, id); a vertex then has at most
    O(sqrt m) arcs out, so wedges stay bounded at hubs.
    """
    und = arcs.filter("src <> dst").select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).distinct()
    deg = und.select(F.explode(F.array("a", "b")).alias("v")).groupBy("v").count()
    da, db = deg.select(F.col("v").alias("a"), F.col("count").alias("da")), deg.select(F.col("v").alias("b"), F.col("count").alias("db"))
    flip = (F.col("da") > F.col("db")) | ((F.col("da") == F.col("db")) & (F.col("a") > F.col("b")))
    out = materialise(und.join(da, "a").join(db, "b").select(F.when(flip, F.col("b")).otherwise(F.col("a")).alias("u"), F.when(flip, F.col("a")).otherwise(F.col("b")).alias("v")), "triangles")
    x, y = out.select("u", F.col("v").alias("p")), out.select("u", F.col("v").alias("q"))
    wedge = x.join(y, "u").filter("p < q")
    return wedge.join(und, (F.col("p") == F.col("a")) & (F.col("q") == F.col("b")), "left_semi").select(
        F.array_sort(F.array("u", "p", "q")).alias("t")).select(F.col("t")[0].alias("a"), F.col("t")[1].alias("b"), F.col("t")[2].alias("c"))


def profile(arcs: DataFrame) -> DataFrame:
    """(vertices, pairs, max_degree, wedges, triangles, clustering): small-world figures in one row."""
    und = arcs.filter("src <> dst").select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).distinct()
    deg = und.select(F.explode(F.array("a", "b")).alias("v")).groupBy("v").agg(F.count("*").alias("d"))
    row = deg.agg(F.count("*").alias("vertices"), F.expr("sum(d) div 2").alias("pairs"), F.max("d").alias("max_degree"), F.expr("sum(d * (d - 1)) div 2").alias("wedges"))
    found = triangles(arcs).agg(F.count("*").alias("triangles"))
    return row.crossJoin(found).withColumn("clustering", F.when(F.col("wedges") > 0, 3 * F.col("triangles") / F.col("wedges")))


def diameter_estimate(arcs: DataFrame, vertices: DataFrame, k: int = 16, seed: int = 7, max_level: int | None = None) -> DataFrame:
    """(sources, reached, levels): greatest level of k sampled searches, of at most ``max_level`` levels if given."""
    found = bfs(arcs, sample_sources(vertices, k, seed), max_level, symmetric=True, name="diameter")
    return found.agg(F.countDistinct("root").alias("sources"), F.count("*").alias("reached"), F.max("level").cast("bigint").alias("levels"))


def ranks(scores: DataFrame, score: str, out: str) -> DataFrame:
    """Adds ``out``: 1 + the number of rows with a greater score; ranges of scores are counted, no task sees all rows."""
    held, n = counted(scores.groupBy(F.col(score).alias("__v")).agg(F.count("*").alias("__n")).withColumn("__down", -F.col("__v")), "ranks")
    placed = running_start(held, "__down", "__n", "__before").select("__v", (F.col("__before") + 1).alias(out))
    return scores.join(one_sent(placed, n), F.col(score) == F.col("__v")).drop("__v")


def compare(approx: DataFrame, exact: DataFrame, top: int = 10) -> DataFrame:
    """(rmse, max_error, overlap, rank_correlation) of two score tables (vid, score)."""
    both = materialise(exact.select("vid", F.col("score").alias("x")).join(approx.select("vid", F.col("score").alias("y")).hint("merge"), "vid", "left").fillna(0.0), "compare")
    tops = lambda column: both.orderBy(F.col(column).desc(), "vid").limit(top).select("vid")
    shared = tops("x").join(tops("y"), "vid", "left_semi").agg(F.count("*").alias("overlap"))
    ranked = ranks(ranks(both, "x", "rx"), "y", "ry")
    errors = ranked.agg(F.sqrt(F.avg(F.pow(F.col("x") - F.col("y"), 2))).alias("rmse"), F.max(F.abs(F.col("x") - F.col("y"))).alias("max_error"), F.corr("rx", "ry").alias("rank_correlation"))
    return errors.crossJoin(shared)
