"""A selection of the registered queries against DuckDB at the smallest scale, and streaming against batch."""

import duckdb
import pytest

import __spark_entry__ as entry
from tributary.streaming.jobs import IncrementalComponents

DIR = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SOME = [
    "cc_geo_tree", "cc_page_host", "cc_doc_bench", "cc_conv_chain", "stats_event_gap", "first_spread_geo_tree", "component_sizes", "component_revenue", "quotient_edges",
    "requests_aggregated", "join_as_of", "join_range", "join_salted", "agg_rollup", "window_frames", "session_groups", "stream_session_components", "stream_sliding_edges",
    "udtf_tree_path", "io_formats", "spread_hop_rounds_paper9", "lp_rounds_paper6", "path_doubling_line8", "parent_graph_halving",
    "stats_doc_dup", "trace_order_part_bulk", "trace_replies_heavy", "trace_replies_aggregate", "offers_degree", "parent_trees", "bucket_sweep_rmat9", "rmat_components", "heavy_summary_recall",
    "attempts_stopped", "run_facts", "io_tables", "stream_late", "stream_pairs", "stream_running_counts", "stream_follow", "sql_named_arguments", "agg_count_min", "cc_bucket_quantile", "fn_strings",
]


@pytest.fixture(scope="module")
def duck():
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"create view {t} as select * from '{DIR}/{t}.parquet'")
    return c


def rows(frame, names):
    clean = frame[names].astype(object).where(frame[names].notna(), None)
    return sorted(tuple(str(float(v)) if isinstance(v, (int, float)) and not isinstance(v, bool) else str(v) for v in r) for r in clean.values.tolist())


@pytest.mark.parametrize("name", SOME)
def test_query_equals_sql(spark, duck, name):
    got, want = entry.queries()[name](spark, DIR).toPandas(), duck.execute(entry.oracle_sql()[name]).df()
    names = sorted(got.columns)
    assert names == sorted(want.columns)
    assert rows(got, names) == rows(want, names)


def test_entry(spark):
    assert entry.entry(spark).count() > 0


def test_incremental_replay_is_harmless(spark):
    inc = IncrementalComponents(spark)
    batches = [[(1, 2), (5, 6)], [(2, 3)], [(3, 5), (9, 9)]]
    for k, b in enumerate(batches):
        inc.process_batch(spark.createDataFrame(b, "src bigint, dst bigint"), k)
    inc.process_batch(spark.createDataFrame([(1, 100)], "src bigint, dst bigint"), 2)
    assert {r["node"]: r["component"] for r in inc.labels().collect()} == {1: 1, 2: 1, 3: 1, 5: 1, 6: 1, 9: 9}


def test_heavy_summary_covers_all_suppliers(spark, tmp_path, monkeypatch):
    from pyspark.sql import functions as F

    from tributary import queries

    heavy = F.when(F.col("id") % 3 == 0, F.lit(777)).otherwise(F.col("id") % 700 + 1).cast("bigint")
    spark.range(6000).select(F.lit("N").alias("l_returnflag"), heavy.alias("l_suppkey")).write.parquet(str(tmp_path / "lineitem.parquet"))
    assert queries.udaf_heavy_summary(spark, str(tmp_path)).first()["lost"] == 0
    # a summary that keeps nothing loses the one heavy supplier
    monkeypatch.setattr(queries.surface, "heavy_summary", lambda spark, k: lambda column: F.array().cast("array<bigint>"))
    assert queries.udaf_heavy_summary(spark, str(tmp_path)).first()["lost"] == 1


def test_every_core_query_has_sql():
    """The counters too: SQL plays the rounds."""
    from tributary import queries

    assert set(queries.QUERIES) == set(queries.SQL)


def test_similar_embeddings_meet_in_blocks(spark, tmp_path, monkeypatch):
    """Odd vectors too, against rows compared one by one; no plan compares pairs of rows."""
    import numpy as np
    from pyspark.sql import functions as F

    from tributary.functions.columns import cosine
    from tributary.plans.inspect import physical
    from tributary.sources import workloads

    x = np.random.default_rng(4).normal(size=(150, 6)).astype(np.float32).tolist()
    x += [[0.4, 0.84**0.5, 0.0, 0.0, 0.0, 0.0], [1.0] + [0.0] * 5, None, [], [0.0] * 6, [float("nan")] * 6, [1.0, None, 0.0, 0.0, 0.0, 0.0], [1.0, 2.0], [2.0, 4.0]]
    at = [(i, v) for i, v in enumerate(x)] + [(3, x[9]), (3, x[3]), (None, x[4])]
    spark.createDataFrame(at, "vec_id bigint, embedding array<float>").write.parquet(str(tmp_path / "embeddings.parquet"))
    monkeypatch.setattr(workloads, "EMBED_BLOCK", 40)
    edges = workloads.WORKLOADS["embed_sim"].edges(spark, str(tmp_path))
    assert "lambdafunction(lambda x_" not in (plan := physical(edges)) and "zip_with" not in plan and "MapInArrow" in plan
    v = spark.read.parquet(str(tmp_path / "embeddings.parquet")).select("vec_id", F.col("embedding").cast("array<double>").alias("x"))
    a, b = v.toDF("a", "xa"), v.toDF("b", "xb")
    want = {tuple(r) for r in a.join(b, F.col("a") < F.col("b")).where(cosine("xa", "xb") >= 0.4).select("a", "b").collect()}
    assert {tuple(r) for r in edges.collect()} == want and len(want) > 1000 and (157, 158) in want


def test_sweeps_lay_their_graph_once(spark, monkeypatch):
    from tributary import queries

    laid, real = [], queries.workload
    monkeypatch.setattr(queries, "workload", lambda *a, **k: laid.append(a[2]) or real(*a, **k))
    assert queries._sweep("part_supp_rare")(spark, DIR).count() == 5 and laid == ["part_supp_rare"]


def test_first_rounds_of_the_worked_example(spark):
    from tributary import EdgeGraph, queries
    from tributary.sources import generate

    g = EdgeGraph.from_edges(generate.fixture(spark, "paper6"), partitions=2)
    want = [(1, 2, 3, 4, 5, 6), (1, 1, 2, 3, 5, 5), (1, 1, 1, 2, 5, 5), (1, 1, 1, 1, 5, 5)]
    assert sorted(tuple(r) for r in queries._first_rounds(g, 3).collect()) == [(i, n + 1, v) for i, r in enumerate(want) for n, v in enumerate(r)]


def test_recursive_line_equals_sql(spark, duck):
    test_query_equals_sql(spark, duck, "recursive_line")


@pytest.mark.parametrize("name, needs", [("lp_rounds_paper6", {"lineitem"}), ("recursive_line", {"events"}), ("udtf_tree_path", {"customer", "nation"})])
def test_reads_its_tables(spark, monkeypatch, name, needs):
    from tributary import queries
    from tributary.sources import workloads

    read = set()
    for module in (queries, workloads):
        monkeypatch.setattr(module, "table", lambda s, d, t, real=module.table: read.add(t) or real(s, d, t))
    assert queries.QUERIES[name](spark, DIR).count() > 1 and read == needs
