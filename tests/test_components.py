"""The main method, its options and the baselines, against worked examples and a sequential search."""

import pytest
from pyspark.sql import functions as F

from tributary import EdgeGraph, connected_components
from tributary.operators import checks, steps
from tributary.operators.baselines import METHODS, bfs, traverse
from tributary.operators.components import RoundLimit, _Rounds, attempt, cut_value
from tributary.operators.requests import exact_heavy, local_heavy, summarise
from tributary.plans.inspect import physical
from tributary.plans.snapshot import Workspace
from tributary.sources import generate


def labels_of(result):
    return {r["node"]: r["component"] for r in result.labels.collect()}


def graph(spark, pairs, schema="src bigint, dst bigint", **kw):
    return EdgeGraph.from_edges(spark.createDataFrame(pairs, schema), partitions=2, **kw)


PAIRS = [(1, 2), (2, 3), (7, 3), (10, 11), (12, 11), (20, 21), (21, 22), (22, 23), (23, 24), (24, 20), (30, 31)]


@pytest.mark.parametrize("options", [
    {}, {"jump_via": "current"}, {"jump_scope": "changed"}, {"suppress": False}, {"bucket": 2}, {"bucket": 0.2, "bucket_max_rounds": 1},
    {"order_by": "degree"}, {"order_by": "degree", "bucket": 3}, {"request_mode": "aggregate"}, {"request_mode": "heavy", "heavy_k": 2},
    {"order_by": "degree", "request_mode": "heavy", "heavy_k": 2}, {"method": "alternating_star", "materialize": "storage"},
])
def test_options_agree(spark, options):
    assert labels_of(connected_components(graph(spark, PAIRS), **options)) == traverse(PAIRS)


@pytest.mark.parametrize("method", METHODS)
def test_baselines_agree(spark, method):
    g = graph(spark, PAIRS)
    r = connected_components(g, method)
    assert labels_of(r) == traverse(PAIRS)
    assert checks.check_against_edges(g, r.labels) and checks.is_star(r.labels)


def test_empty_loops_nulls_and_isolated(spark):
    assert labels_of(connected_components(graph(spark, []))) == {}
    assert labels_of(connected_components(graph(spark, [(1, 1), (None, 2), (3, None)]))) == {}
    nodes = spark.createDataFrame([(9,), (1,), (None,)], "node bigint")
    g = graph(spark, [(1, 2), (2, 1), (1, 2)], nodes=nodes)
    assert labels_of(connected_components(g)) == {1: 1, 2: 1, 9: 9}
    assert g.edges.count() == 2


def test_keys_of_other_types(spark):
    text = graph(spark, [("b", "a"), ("c", "b"), ("y", "x")], "src string, dst string")
    assert labels_of(connected_components(text)) == {"a": "a", "b": "a", "c": "a", "x": "x", "y": "x"}
    assert labels_of(connected_components(graph(spark, [(-5, 3), (3, 4)]))) == {-5: -5, 3: -5, 4: -5}
    encoded, ids = text.encode_ids()
    assert [r["node"] for r in ids.orderBy("rank").collect()] == ["a", "b", "c", "x", "y"]
    assert labels_of(connected_components(encoded)) == {0: 0, 1: 0, 2: 0, 3: 3, 4: 3}
    with pytest.raises(TypeError):
        EdgeGraph.from_edges(spark.createDataFrame([(1, "a")], "src bigint, dst string"))


def test_structs_as_keys(spark):
    rows = spark.createDataFrame([(1, 1), (1, 2), (2, 1)], "c bigint, t bigint")
    e = rows.select(F.struct("c", "t").alias("src"), F.struct("c", (F.col("t") + 1).alias("t")).alias("dst"))
    assert len(set(map(tuple, (r["component"] for r in connected_components(EdgeGraph.from_edges(e)).labels.collect())))) == 2


def test_line_updates(spark):
    for n in (6, 8):
        g = EdgeGraph.from_edges(generate.line(spark, n), partitions=2)
        plain = connected_components(g, "min_label_lp")
        assert sum(r["updates"] for r in plain.rounds) == n * (n - 1) // 2 and plain.rounds_effective == n - 1
        few = connected_components(g, "min_label_lp", bucket=2, bucket_max_rounds=None)
        assert sum(r["updates"] for r in few.rounds) == 2 * n - 3


def test_doubling_on_eight(spark):
    r = connected_components(graph(spark, generate.FIXTURES["line8"]), "path_doubling")
    assert [x["edges_after"] for x in r.rounds if x["updates"]] == [13, 22, 28]


def test_nine_nodes(spark):
    g = graph(spark, generate.FIXTURES["paper9"])
    mid = steps.spread(g, steps.initial_state(g))
    trees = checks.parent_graph_stats(mid.withColumn("label", F.col("mid")))
    assert trees["trees"] == 2 and trees["forest"]
    assert steps.hop(mid).where("label <> mid").count() == 0
    r = connected_components(g)
    assert set(labels_of(r).values()) == {3} and r.rounds_executed == 5


def test_suppression_changes_only_offers(spark):
    g = EdgeGraph.from_edges(generate.line_permuted(spark, 60, 2), partitions=2)
    a, b = connected_components(g), connected_components(g, suppress=False)
    assert [r["updates"] for r in a.rounds] == [r["updates"] for r in b.rounds]
    assert sum(r["offers"] for r in a.rounds) < sum(r["offers"] for r in b.rounds)
    assert a.info["within_log_envelope"]


def test_limits_and_resume(spark):
    g = EdgeGraph.from_edges(generate.line(spark, 40), partitions=2)
    place = Workspace(spark, "resume-test").root
    with pytest.raises(RoundLimit) as stop:
        connected_components(g, max_rounds=2, checkpoint_dir=place)
    assert len(stop.value.trace) == 2
    assert set(labels_of(connected_components(g, checkpoint_dir=place, resume=True)).values()) == {0}
    with pytest.raises(RoundLimit):
        connected_components(g, "path_doubling", max_edges=50)


def test_heavy_parents(spark):
    items = [1] * 50 + list(range(2, 40)) + [2] * 30
    kept = summarise(items, 3)
    assert len(kept) <= 3 and 1 in kept
    mid = spark.createDataFrame([(i, t) for i, t in enumerate(items)], "node bigint, mid bigint").withColumn("old", F.col("node"))
    true = {(r["part"], r["parent"]) for r in exact_heavy(mid, 4, 2).collect()}
    found = local_heavy(mid, 4, 2).collect()
    assert true and true <= {(r["part"], r["parent"]) for r in found}
    assert max(sum(1 for r in found if r["part"] == p) for p in (0, 1)) <= 4


@pytest.mark.parametrize("hubs", [None, (5, 3)])
@pytest.mark.parametrize("layout", ["cached", "disk", "adjacency", "bucketed"])
def test_edges_are_not_shuffled_again(spark, layout, hubs):
    """No exchange stands between the edge scan and the fold of offers, whatever the layout; without hubs the state lies still too."""
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        g = EdgeGraph.from_edges(generate.uniform(spark, 50, 200), partitions=4, layout=layout, hubs=hubs)
        state, _ = _Rounds(g, "plan-test", "id", None, None).save(steps.initial_state(g), "state-0", {"n": F.count(F.lit(1))})
        plan = physical(steps.offers_of(g, state))
        lines = plan.split("InMemoryRelation")[0].splitlines()
        depth = lambda line: len(line) - len(line.lstrip(" :+-*()0123456789"))
        scan = next(i for i, x in enumerate(lines) if "InMemoryTableScan" in x or "FileScan" in x and ("dst" in x or "near" in x))
        above, least = [], depth(lines[scan])
        for x in reversed(lines[:scan]):
            if depth(x) < least:
                above, least = [*above, x], depth(x)
        assert [x for x in above if "Exchange" in x] == [x for x in above if "Exchange hashpartitioning(target" in x]
        folds = [i for i, x in enumerate(above) if "partial_min" in x]
        assert folds and not any("Exchange" in x for x in above[: folds[0]])
        everywhere = sum("Exchange" in x for x in lines)
        assert everywhere <= (1 if hubs is None else 2)
        assert "SortMergeJoin" not in plan
        g.release()
    finally:
        spark.conf.unset("spark.sql.adaptive.enabled")
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")


def test_options_that_a_method_lacks_are_errors(spark):
    g = graph(spark, PAIRS)
    for method, options in (("spread_hop", {"jump_vai": "current"}), ("pair_relay", {"bucket": 2}), ("bfs_sequential", {"order_by": "degree"}), ("min_label_lp", {"request_mode": "heavy"})):
        with pytest.raises(TypeError):
            connected_components(g, method, **options)


def test_status_of_an_attempt(spark):
    g = graph(spark, PAIRS)
    assert attempt(g)["status"] == "ok"
    assert attempt(g, "min_label_lp", timeout_sec=0)["status"] == "timeout"
    assert attempt(g, "path_doubling", max_edges=3)["status"] == "guard"
    assert attempt(g, "pair_relay", max_rounds=1)["status"] == "rounds"


@pytest.mark.parametrize("options", [{"exact": False}, {"most": 5}, {}])
def test_cuts_beyond_one_sort(spark, options):
    g = EdgeGraph.from_edges(generate.line(spark, 400), partitions=2)
    state = steps.initial_state(g)
    cut = state.select(cut_value(state, 40, 400, **options).alias("c")).first()["c"]
    assert cut == 39 or options == {"exact": False} and 35 <= cut <= 43
    for how in (True, False):
        assert set(labels_of(connected_components(g, bucket=40, bucket_exact=how)).values()) == {0}


def test_replies_fold(spark):
    g = EdgeGraph.from_edges(generate.star(spark, 60), partitions=2)
    last = lambda **kw: connected_components(g, request_parts=4, request_deal="mod", **kw).rounds[-1]
    assert last(request_mode="plain")["replies"] == 60
    assert last(request_mode="aggregate")["replies"] == last(request_mode="heavy", heavy_k=3)["replies"] == 4
    assert labels_of(connected_components(g, auto_from=10)) == {i: 0 for i in range(60)}


def test_measured_hubs(spark):
    pairs = [(0, i) for i in range(1, 900)] + [(i, i + 1) for i in range(1000, 1400)]
    g = graph(spark, pairs, hubs="auto")
    assert g.hubs is not None and g.hubs[0] >= 64
    assert labels_of(connected_components(g)) == traverse(pairs)
    assert graph(spark, PAIRS, hubs="auto").hubs is None


@pytest.mark.parametrize("codec", ["zstd", "uncompressed"])
def test_codecs(spark, codec):
    g = graph(spark, PAIRS, layout="disk", codec=codec)
    assert labels_of(connected_components(g, codec=codec)) == traverse(PAIRS)
    with pytest.raises(ValueError):
        connected_components(g, codec="none such")


@pytest.mark.parametrize("layout", ["cached", "disk", "adjacency", "bucketed"])
def test_layouts(spark, layout):
    g = graph(spark, PAIRS, layout=layout)
    assert labels_of(connected_components(g)) == traverse(PAIRS)


def test_read(spark, tmp_path):
    (tmp_path / "edges.txt").write_text("# two fields\n1 2\n2\t3\nx 4\n7 8 0.5\n\n")
    g = EdgeGraph.read(spark, str(tmp_path / "edges.txt"), "text", layout="disk")
    assert labels_of(connected_components(g)) == {1: 1, 2: 1, 3: 1, 7: 7, 8: 7}


def test_bfs_levels(spark):
    r = bfs(graph(spark, PAIRS), 20)
    assert {x["node"]: x["component"] for x in r.labels.collect()} == {20: 0, 21: 1, 24: 1, 22: 2, 23: 2}


def test_same_partition(spark):
    a = spark.createDataFrame([(1, 1), (2, 1), (3, 3)], "node bigint, component bigint")
    b = spark.createDataFrame([(1, 9), (2, 9), (3, 4)], "node bigint, component bigint")
    c = spark.createDataFrame([(1, 9), (2, 4), (3, 4)], "node bigint, component bigint")
    assert checks.same_partition(a, b) and not checks.same_partition(a, c)


@pytest.mark.parametrize("layout", ["cached", "adjacency"])
def test_salted_hubs(spark, layout):
    star = [(0, i) for i in range(1, 30)] + [(40, 41)]
    g = graph(spark, star, layout=layout, hubs=(5, 3))
    assert g.edges.where("salt > 0").count() > 0
    assert labels_of(connected_components(g)) == traverse(star)
    assert labels_of(connected_components(g, "alternating_star")) == traverse(star)


def test_scratch_and_keep(spark):
    from tributary.plans.snapshot import exists, scratch

    outer = Workspace(spark, "outer")
    with scratch():
        inner = Workspace(spark, "inner")
        a, b = inner.put(spark.range(3), "a"), inner.put(spark.range(4), "b", buckets=2, keys=["id"])
        kept = outer.put(a.union(b), "kept")
        inner.keep(b)
        assert len(inner.paths()) == 1 and b.count() == 4
        gone = inner.paths()[0]
    assert kept.count() == 7 and not exists(spark, gone) and exists(spark, outer.paths()[0])


def test_parts_fit_the_shuffle():
    from tributary.sources.model import PART_EDGES, fitting_parts

    assert [fitting_parts(200, n) for n in (None, 0, 1, 7 * PART_EDGES, 60 * PART_EDGES, 10**12)] == [200, 1, 1, 5, 50, 200]
    assert [fitting_parts(211, n * PART_EDGES) for n in (1, 4, 10)] == [1, 1, 211]


def test_few_files_a_snapshot(spark):
    """A graph with fewer parts than the session shuffles into still writes one file a part and shuffled partition at most."""
    spark.conf.set("spark.sql.shuffle.partitions", "12")
    try:
        g = EdgeGraph.from_edges(generate.uniform(spark, 300, 900), partitions=3)
        r = connected_components(g)
        assert len(r.labels.inputFiles()) <= 12
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", "4")


def test_small_graphs_deal_messages_over_their_own_partitions(spark):
    """With fewer partitions than the session's, no superstep shuffles into the session's number or moves the state; labels stay the same."""
    conf = {"spark.sql.adaptive.enabled": "false", "spark.sql.autoBroadcastJoinThreshold": "-1", "spark.sql.shuffle.partitions": "8"}
    before = {k: spark.conf.get(k) for k in conf}
    for k, v in conf.items():
        spark.conf.set(k, v)
    try:
        graphs = [EdgeGraph.from_edges(generate.uniform(spark, 50, 40), partitions=p) for p in (2, 8)]
        assert [g.message_parts for g in graphs] == [2, None]
        state, _ = _Rounds(graphs[0], "plan-test", "id", None, None).save(steps.initial_state(graphs[0]), "state-0", {"n": F.count(F.lit(1))})
        mid = steps.spread(graphs[0], state)
        plan = physical(mid).split("InMemoryRelation")[0]
        assert "hashpartitioning(target" in plan and ", 8)" not in plan and plan.count("Exchange") == 1
        plan = physical(steps.hop(mid.persist(), parts=2))
        assert "hashpartitioning(parent" in plan and ", 8)" not in plan
        for method in ("spread_hop", "min_label_lp"):
            few, many = (sorted(map(tuple, connected_components(g, method).labels.collect())) for g in graphs)
            assert few == many and len(few) > 20
        mid.unpersist()
        graphs[0].info["edges"] = 10**9
        assert graphs[0].message_parts is None
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)
