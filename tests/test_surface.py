import importlib
import os
import subprocess
import sys

import duckdb
import pandas as pd
import pytest
from pyspark.sql import functions as F

import __spark_entry__
from dyngraph.functions.registry import register, register_table_functions, varint_bytes
from dyngraph.operators import stores
from dyngraph.plans.durable import forget, materialise
from dyngraph.plans.lake import EdgeLake
from dyngraph.queries import collect
from dyngraph.queries.stream import _source
from dyngraph.sources import io, views
from dyngraph.sources.rmat import rmat
from dyngraph.streaming import live

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
QUICK = ["graph_trade_edges", "graph_handoff_edges", "gen_rmat", "update_mix_fifo", "update_mix_lifo", "store_hybrid_delete", "cost_tree_depth", "cost_delete_scan", "induced_interval",
         "bfs_hub_split", "components_month", "forest_build", "temporal_hops", "bc_edge", "triangles", "join_asof_contact", "join_lifetimes", "stream_hourly_rates"]


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    return con


def same(a, b):
    cols = sorted(a.columns)
    assert cols == sorted(b.columns)

    def plain(df):
        return sorted(repr(tuple("-" if pd.isna(v) else float(v) if isinstance(v, (int, float)) or hasattr(v, "dtype") else str(v) for v in r))
                      for r in df[cols].astype(object).itertuples(index=False, name=None))
    assert plain(a) == plain(b)


@pytest.mark.parametrize("name", QUICK)
def test_query_equals_its_sql(spark, sf, duck, name):
    queries, oracles = collect()
    same(queries[name](spark, sf).toPandas(), duck.sql(oracles[name]).df())


def test_every_oracle_has_a_query_and_parses(duck):
    queries, oracles = collect()
    assert set(oracles) <= set(queries) and len(queries) > 130
    for sql in oracles.values():
        duck.sql(f"EXPLAIN {sql}").fetchall()


def test_entry_runs(spark):
    assert __spark_entry__.entry(spark).columns == ["vid", "score"]


def test_import_without_the_training_data_folder(tmp_path):
    root = os.path.dirname(os.path.abspath(__spark_entry__.__file__))
    for missing in ("dyngraph.llm", "corpus_pipeline", "_tokenizer_assets", "xxhash"):
        code = (f"import sys; sys.modules[{missing!r}] = None\n"
                "import __spark_entry__ as e; print(any(k.startswith('op') or k == 'pipeline' for k in e.queries()), len(e.queries()) > 150)")
        out = subprocess.run([sys.executable, "-c", code], cwd=root, capture_output=True, text=True)
        assert out.stdout.split() == ["False", "True"], out.stderr


def test_rest_never_imports_the_training_data_folder():
    root = os.path.join(os.path.dirname(os.path.abspath(__spark_entry__.__file__)), "dyngraph")
    for folder, _, names in os.walk(root):
        if not folder.startswith(os.path.join(root, "llm")):
            for n in names:
                if n.endswith(".py"):
                    assert "dyngraph.llm" not in open(os.path.join(folder, n)).read(), n


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_interval_reaches_the_scan(spark, sf):
    text = plan(views.trade(spark, sf, 425, 455))
    assert "PushedFilters: [IsNotNull(l_shipdate), GreaterThanOrEqual(l_shipdate" in text and "l_comment" not in text


def test_no_cartesian_and_no_python_on_store_paths(spark, sf):
    queries, _ = collect()
    for name in ("store_array_build", "store_batched_build", "store_edge_sharded_build", "update_mix_fifo", "induced_interval", "temporal_two_paths"):
        text = plan(queries[name](spark, sf))
        assert "CartesianProduct" not in text and "Python" not in text and "MapIn" not in text


def test_known_sizes_of_the_generator(spark):
    g = rmat(spark, 10, 10240)
    row = g.agg(F.count_distinct("src", "dst").alias("pairs"), F.sum(F.expr("31 * src + 17 * dst + lam")).alias("s")).first()
    assert (row.pairs, row.s) == (8062, 127057100)


@pytest.mark.parametrize("form", ["csv", "json", "orc", "text", "parquet"])
def test_edge_files(spark, tmp_path, form):
    edges = spark.createDataFrame([(1, 2, 3, 4), (5, 6, 7, 8)], io.EDGE_SCHEMA)
    io.write_edges(edges, f"file://{tmp_path}/{form}", form)
    assert sorted(map(tuple, io.read_edges(spark, f"file://{tmp_path}/{form}", form).collect())) == [(1, 2, 3, 4), (5, 6, 7, 8)]


def test_bad_text_lines_go(spark, tmp_path):
    (tmp_path / "e.txt").write_text("# head\n1 2 3\nx y\n\n4\t5\n")
    assert sorted(map(tuple, io.read_edges(spark, f"file://{tmp_path}/e.txt", "text").collect())) == [(1, 2, 3, 1), (4, 5, 0, 1)]


def test_durable_tables_can_be_forgotten(spark):
    df = materialise(spark.range(5), "five")
    assert df.count() == 5
    forget(df)
    with pytest.raises(Exception):
        spark.read.parquet(df.durable_path).count()


def test_lake_versions(spark, tmp_path):
    lake = EdgeLake(spark, f"file://{tmp_path}/lake")
    edges = spark.createDataFrame([(1, 2, 3, 4), (5, 6, 700, 8)], io.EDGE_SCHEMA)
    lake.publish(edges, 1)
    lake.publish(edges.limit(1), 2)
    assert lake.versions() == [1, 2] and lake.read().count() == 1 and lake.read(1).count() == 2
    lake.forget_before(2)
    assert lake.versions() == [2]


def test_sql_functions(spark):
    register(spark)
    register_table_functions(spark)
    assert spark.sql("select mix31(1), vid(5L, 2), label_of(date'1995-01-03'), scaled(2501L)").first()[1:] == (22, 2, 101)
    assert spark.sql("""select target from edges_from_html('<a href="x">1</a><a href="y">')""").count() == 2
    assert [tuple(r) for r in spark.sql("select * from walk_to_root(4L, map(4L, 2L, 2L, 1L))").collect()] == [(0, 4), (1, 2), (2, 1)]
    assert [r.b for r in spark.createDataFrame([(0,), (127,), (128,), (16384,)], "v bigint").select(varint_bytes("v").alias("b")).collect()] == [1, 1, 2, 3]


def test_stateful_adjacency_equals_batch(spark, sf, tmp_path):
    source = _source(spark, sf)
    updates = live.op_of(live.events(spark, source, 1, watermark=None))
    rows = []
    live.live_adjacency(updates).writeStream.outputMode("update").foreachBatch(lambda df, n: rows.extend((n, r.src, r.deg) for r in df.collect())).option(
        "checkpointLocation", f"file://{tmp_path}/marks").trigger(availableNow=True).start().awaitTermination()
    last = {}
    for n, src, deg in sorted(rows):
        last[src] = deg
    queries, _ = collect()
    assert {k: v for k, v in last.items() if v} == {r.src: r.deg for r in queries["stream_batch_equality"](spark, sf).collect()}


def test_stream_join_and_sessions(spark, sf, tmp_path):
    source = _source(spark, sf)
    live.drain(live.two_steps(live.events(spark, source, 9), live.events(spark, source, 9)), f"file://{tmp_path}/pairs", f"file://{tmp_path}/m1")
    e = live.contacts(spark.read.parquet(source).withColumn("at", F.col("ts").cast("timestamp")))
    a, b = e.select("dst", F.col("src").alias("u"), F.col("at").alias("x")), e.select("dst", F.col("src").alias("v"), F.col("at").alias("y"))
    want = a.join(b, "dst").filter("y > x and y <= x + interval 10 minutes").count()
    assert spark.read.parquet(f"file://{tmp_path}/pairs").count() == want
    live.drain(live.sessions(live.events(spark, source, 9)), f"file://{tmp_path}/sessions", f"file://{tmp_path}/m2")
    assert spark.read.parquet(f"file://{tmp_path}/sessions").count() > 0


def test_rate_source_feeds_the_same_windows(spark, tmp_path):
    rate = spark.readStream.format("rate-micro-batch").option("rowsPerBatch", 50).option("numPartitions", 2).load()
    q = live.rates(rate.select(F.col("timestamp").alias("at"))).writeStream.outputMode("complete").format("memory").queryName("rates").option(
        "checkpointLocation", f"file://{tmp_path}/m").trigger(once=True).start()
    q.awaitTermination()
    assert spark.sql("select sum(n) as n from rates").first().n == 50


def test_restart_does_not_repeat_batches(spark, sf, tmp_path):
    source, lake = _source(spark, sf), EdgeLake(spark, f"file://{tmp_path}/lake")
    for _ in range(2):
        live.maintain(live.op_of(live.events(spark, source, 2)), lake, f"file://{tmp_path}/marks").awaitTermination()
    ids = lake.log().select("seq")
    assert ids.count() == ids.distinct().count() == spark.read.parquet(source).count()


@pytest.mark.parametrize("name", ["stream_degrees", "stream_hourly_rates", "stream_maintained_edges", "stream_batch_equality", "stream_late_rows", "stream_user_counts"])
def test_streams_agree_with_the_table_every_time(spark, sf, duck, name):
    queries, oracles = collect()
    want = duck.sql(oracles[name]).df()
    for _ in range(2):
        same(queries[name](spark, sf).toPandas(), want)


def test_deltas_are_compacted_in_doubling_steps(spark, tmp_path):
    lake = EdgeLake(spark, f"file://{tmp_path}/lake")
    kept = []
    for n in range(20):
        lake.append(spark.createDataFrame([(n, 1, 2, n)], "seq bigint, src bigint, dst bigint, lam bigint"), n)
        kept.append(lake.compact(least=4))
    assert [i for i, k in enumerate(kept) if k] == [3, 7, 15] and sorted(r.seq for r in lake.log().collect()) == list(range(20))
    lake.forget_before(15)
    assert sorted(r.seq for r in lake.log().collect()) == list(range(20)) and lake.versions() == [15]


def test_scratch_needs_a_shared_folder_on_a_cluster():
    from types import SimpleNamespace

    from dyngraph.plans.durable import shared_dir
    conf = SimpleNamespace(get=lambda *_: None)
    sc = SimpleNamespace(getConf=lambda: conf, getCheckpointDir=lambda: None, master="spark://host:7077", applicationId="x")
    with pytest.raises(RuntimeError, match="checkpoint"):
        shared_dir(SimpleNamespace(sparkContext=sc))


def test_kernels_leave_their_result_only(spark, tmp_path):
    from dyngraph.operators.components import components
    from dyngraph.operators.traverse import bfs
    from dyngraph.plans import durable
    made = []
    keep, durable.scratch_path = durable.scratch_path, lambda s, name: made.append(f"file://{tmp_path}/{len(made)}/{name}") or made[-1]
    try:
        arcs = spark.createDataFrame([(1, 2), (2, 3), (3, 4), (7, 8)], "src bigint, dst bigint")
        out = [components(arcs), bfs(arcs, spark.createDataFrame([(1,)], "vid bigint"))]
        assert [o.count() for o in out] == [6, 4]
    finally:
        durable.scratch_path = keep
    assert len(os.listdir(tmp_path)) == 2 < len(made)


def test_level_joins_exchange_the_frontier_alone(spark):
    from dyngraph.plans.durable import partitioned
    arcs = partitioned(spark.range(1000).select(F.col("id").alias("src"), (F.col("id") * 7 % 1000).alias("dst")), "src", "arcs")
    front = spark.range(10).select(F.col("id").alias("vid"))
    joined = front.hint("merge").join(arcs, front["vid"] == arcs["src"])
    text = plan(joined)
    scan = text[text.index("BucketedScan") if "BucketedScan" in text else 0:]
    assert text.count("Exchange hashpartitioning") == 1 and "hashpartitioning(vid" in text and scan


def test_pages_with_too_many_targets_raise(spark):
    from dyngraph.sources.views import _packed
    df = spark.createDataFrame([(1, 5), (2, 1 << 20)], "a bigint, b bigint")
    assert df.filter("a = 1").select(_packed("a", "b").alias("v")).first().v == (1 << 20) + 5
    with pytest.raises(Exception, match="exceeds"):
        df.select(_packed("a", "b").alias("v")).collect()


def test_modules_import():
    for name in ("compress", "cost", "centrality", "forest", "temporal", "traverse", "subgraph", "updates", "stores"):
        importlib.import_module(f"dyngraph.operators.{name}")
