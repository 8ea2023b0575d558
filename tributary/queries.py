"""Every query of the engine by name, with SQL where SQL can express it."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Sequence
from concurrent.futures import ThreadPoolExecutor

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tributary.functions.columns import cosine
from tributary.operators import analytics, checks, relational, steps, surface
from tributary.operators import requests as asks
from tributary.operators.baselines import bfs
from tributary.operators.components import attempt, connected_components
from tributary.plans.snapshot import Workspace, listing
from tributary.session import table
from tributary.sources import generate
from tributary.sources.model import EdgeGraph
from tributary.sources.rounds import rmat_sql, rounds_cte, trace_sql
from tributary.sources.workloads import WORKLOADS, cc_ctes, cc_sql, workload
from tributary.streaming import jobs

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}

#: The graph that most options and baselines run on: many components and several rounds.
BULK = "order_part_bulk"


def add(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql is not None:
        SQL[name] = sql


def _rows(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


#: Runs at a time: five took a driver with 750 MB of heap above 1500 MB in all.
SIDE_BY_SIDE = 2


def _together(one: Callable, given: Sequence) -> list:
    """``one`` of each, side by side: a round of a small graph waits for its jobs far longer than it works."""
    with ThreadPoolExecutor(SIDE_BY_SIDE) as pool:
        return list(pool.map(one, given))


# -- the main method on every graph, its options, and the baselines ------------------------------


def _cc(name: str, **options) -> Query:
    layout = options.pop("layout", "cached")

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        g = workload(spark, sf_dir, name, layout)
        out = connected_components(g, **options).labels
        g.release()
        return out

    return run


for _name in WORKLOADS:
    add(f"cc_{_name}", _cc(_name), cc_sql(_name))
    add(f"stats_{_name}", lambda s, d, n=_name: checks.graph_stats(workload(s, d, n, "disk")), f"""
        with raw(u, v) as ({WORKLOADS[_name].sql}),
          ee as (select u, v from raw where u <> v union select v, u from raw where u <> v),
          d as (select u as node, count(*) as deg from ee group by u{f" union all select node, 0 from (select distinct * from ({WORKLOADS[_name].nodes_sql}) t(node)) where node not in (select u from ee)" if WORKLOADS[_name].nodes_sql else ""})
        select count(*) as nodes, coalesce(sum(deg), 0)::bigint as edges, coalesce(max(deg), 0) as max_degree, round(avg(deg), 6) as avg_degree, count(*) filter (where deg = 0) as isolated from d""")

for _name in ("order_part", "part_supp", "event_chain", "doc_line", "page_link", "geo_tree"):
    add(f"cc_bucket_{_name}", _cc(_name, bucket=0.01), cc_sql(_name))
for _name in WORKLOADS:
    add(f"cc_bucket_small_{_name}", _cc(_name, bucket=0.0001), cc_sql(_name))
for _name in ("part_supp", "geo_tree", "page_host"):
    add(f"cc_degree_{_name}", _cc(_name, order_by="degree"), cc_sql(_name))
for _name, _options in {
    "cc_via_current": {"jump_via": "current"},
    "cc_scope_changed": {"jump_scope": "changed"},
    "cc_no_suppression": {"suppress": False},
    "cc_bucket": {"bucket": 0.01, "bucket_max_rounds": None},
    "cc_bucket_capped": {"bucket": 0.01, "bucket_max_rounds": 3},
    "cc_bucket_count": {"bucket": 25},
    "cc_degree": {"order_by": "degree"},
    "cc_degree_bucket": {"order_by": "degree", "bucket": 0.01},
    "cc_requests_plain": {"request_mode": "plain"},
    "cc_requests_aggregate": {"request_mode": "aggregate"},
    "cc_requests_heavy": {"request_mode": "heavy"},
    "cc_disk": {"layout": "disk"},
    "cc_adjacency": {"layout": "adjacency"},
    "cc_bucketed": {"layout": "bucketed"},
    "cc_auto_heavy": {"auto_from": 100, "heavy_k": 8},
    "cc_bucket_quantile": {"bucket": 0.01, "bucket_exact": False},
    "cc_codec_zstd": {"codec": "zstd"},
    "cc_codec_none": {"codec": "uncompressed"},
    "cc_lp": {"method": "min_label_lp"},
    "cc_lp_bucket": {"method": "min_label_lp", "bucket": 0.01, "bucket_max_rounds": 3},
    "cc_bfs": {"method": "bfs_sequential"},
    "cc_alternating_star": {"method": "alternating_star"},
    "cc_alternating_star_storage": {"method": "alternating_star", "materialize": "storage"},
    "cc_pair_relay": {"method": "pair_relay"},
    "cc_seed_prune": {"method": "seed_prune"},
    "cc_cluster_to_min": {"method": "cluster_to_min"},
    "cc_matrix_min": {"method": "matrix_min"},
}.items():
    add(_name, _cc(BULK, **_options), cc_sql(BULK))
for _method in ("alternating_star", "pair_relay", "seed_prune", "cluster_to_min"):
    for _name in ("doc_line", "page_link"):
        add(f"cc_{_method}_{_name}", _cc(_name, method=_method), cc_sql(_name))
add("cc_lp_event_chain", _cc("event_chain", method="min_label_lp"), cc_sql("event_chain"))
add("cc_doubling", _cc("part_supp_rare", method="path_doubling"), cc_sql("part_supp_rare"))


def cc_resume(spark, sf_dir):
    """Stops after two rounds, then goes on from the snapshots."""
    from tributary.operators.components import RoundLimit

    g = workload(spark, sf_dir, BULK)
    place = Workspace(spark, "resume").root
    try:
        connected_components(g, max_rounds=2, checkpoint_dir=place)
    except RoundLimit:
        pass
    return connected_components(g, checkpoint_dir=place, resume=True).labels


add("cc_resume", cc_resume, cc_sql(BULK))


def cc_salted_hubs(spark, sf_dir):
    """Edges of nodes with many neighbours dealt over several partitions."""
    w = WORKLOADS["part_supp"]
    g = EdgeGraph.from_edges(w.edges(spark, sf_dir), hubs=(50, 4))
    out = connected_components(g).labels
    g.release()
    return out


add("cc_salted_hubs", cc_salted_hubs, cc_sql("part_supp"))


def cc_string_keys(spark, sf_dir):
    """Keys that are strings, through the dense encoding and back."""
    raw = WORKLOADS[BULK].edges(spark, sf_dir)
    text = raw.select(F.lpad(F.col("src").cast("string"), 12, "0").alias("src"), F.lpad(F.col("dst").cast("string"), 12, "0").alias("dst"))
    g, ids = EdgeGraph.from_edges(text, layout="disk").encode_ids()
    out = connected_components(g).labels
    back = out.join(ids.withColumnRenamed("rank", "n"), out["node"] == F.col("n")).select(ids["node"].alias("key"), out["component"])
    top = ids.select(F.col("node").alias("root"), F.col("rank").alias("component"))
    return back.join(top, "component").select(F.col("key").cast("bigint").alias("node"), F.col("root").cast("bigint").alias("component"))


add("cc_string_keys", cc_string_keys, cc_sql(BULK))


def bfs_distances(spark, sf_dir):
    """Levels from one customer's node in the geography."""
    return bfs(workload(spark, sf_dir, "geo_tree"), 0).labels.select("node", F.col("component").alias("distance"))


add("bfs_distances", bfs_distances, f"""
    with recursive raw(u, v) as ({WORKLOADS["geo_tree"].sql}), ee as (select u, v from raw union select v, u from raw),
      d(node, distance) using key (node) as (select 0::bigint, 0::bigint union select ee.v, min(d.distance + 1) from d join ee on ee.u = d.node
        where not exists (select 1 from recurring.d r where r.node = ee.v) group by ee.v)
    select node, distance from d""")  # fmt: skip

# -- measures ---------------------------------------------------------------------------------------


def _trace(spark, result, columns="iteration bigint, updates bigint"):
    names = [c.split()[0] for c in columns.split(", ")]
    return _rows(spark, [tuple(r.get(n) for n in names) for r in result.rounds], columns)


def _line_updates(bucket):
    def run(spark, sf_dir):
        out = []
        for n in (6, 8, 10, 24):
            g = EdgeGraph.from_edges(generate.line(spark, n), partitions=2)
            r = connected_components(g, "min_label_lp", bucket=bucket, bucket_max_rounds=None)
            g.release()
            out.append((n, sum(x["updates"] for x in r.rounds)))
        return _rows(spark, out, "n bigint, updates bigint")

    return run


add("lp_updates_line", _line_updates(None), "select n::bigint as n, (n*(n-1)//2)::bigint as updates from (values (6), (8), (10), (24)) t(n)")
add("lp_bucket_updates_line", _line_updates(2), "select n::bigint as n, (2*n-3)::bigint as updates from (values (6), (8), (10), (24)) t(n)")


def _first_rounds(g, rounds):
    """Labels at the start and after each of the first ``rounds`` of plain propagation."""
    state, out = steps.initial_state(g), None
    ws = Workspace(g.spark, "rounds")
    for i in range(rounds + 1):
        rows = state.select(F.lit(i).cast("bigint").alias("iteration"), "node", "label")
        out = rows if out is None else out.unionByName(rows)
        if i < rounds:
            state = ws.put(steps.spread(g, state).select("node", F.col("mid").alias("label"), "announced", "deg"))
    return out


def lp_rounds_paper6(spark, sf_dir):
    """The walk through the rounds of plain propagation, over the bulk orders and their parts: labels at the start and after three of them."""
    return _first_rounds(workload(spark, sf_dir, BULK, "disk"), 3)


def _first_rounds_sql(name: str, rounds: int) -> str:
    """The same rounds, each a query over the one before."""
    ctes = [f"raw(u, v) as ({WORKLOADS[name].sql})", "ee as materialized (select u, v from raw where u <> v union select v, u from raw where u <> v)", "l0 as materialized (select distinct u as node, u as label from ee)"]
    for i in range(rounds):
        ctes.append(f"l{i + 1} as materialized (select x.node, least(any_value(x.label), min(y.label)) as label from l{i} x join ee on ee.u = x.node join l{i} y on y.node = ee.v group by x.node)")
    return f"with {', '.join(ctes)} " + " union all ".join(f"select {i}::bigint as iteration, node, label from l{i}" for i in range(rounds + 1))


add("lp_rounds_paper6", lp_rounds_paper6, _first_rounds_sql(BULK, 3))


def path_doubling_line8(spark, sf_dir):
    """Edges after each round of doubling on eight nodes in a line, with the start as round 0."""
    g = EdgeGraph.from_edges(generate.fixture(spark, "line8"), partitions=2)
    r = connected_components(g, "path_doubling")
    rows = [(0, 7)] + [(i + 1, x["edges_after"]) for i, x in enumerate(r.rounds) if x["updates"]]
    return _rows(spark, rows, "iteration bigint, edges bigint")


add("path_doubling_line8", path_doubling_line8, "select i::bigint as iteration, e::bigint as edges from (values (0, 7), (1, 13), (2, 22), (3, 28)) t(i, e)")


def spread_hop_rounds_paper9(spark, sf_dir):
    """Labels of the nine-node example after both supersteps of each round."""
    g = EdgeGraph.from_edges(generate.fixture(spark, "paper9"), partitions=2)
    ws, state, out = Workspace(spark, "paper9"), steps.initial_state(g), None
    for i in range(1, 6):
        mid = ws.put(steps.spread(g, state))
        closed = ws.put(steps.hop(mid))
        rows = closed.select(F.lit(i).cast("bigint").alias("iteration"), "node", F.col("mid").alias("after_spread"), F.col("label").alias("after_hop"))
        out = rows if out is None else out.unionByName(rows)
        state = closed.select("node", "label", "announced", "deg")
    return out


_NODES9 = (3, 4, 5, 6, 7, 8, 10, 15, 20)
_PAPER9 = [
    ((3, 3, 4, 5, 6, 8, 8, 8, 7), (3, 3, 4, 5, 6, 8, 8, 8, 7)), ((3, 3, 3, 4, 5, 8, 8, 7, 6), (3, 3, 3, 3, 4, 7, 8, 6, 5)),
    ((3, 3, 3, 3, 3, 6, 7, 5, 4), (3, 3, 3, 3, 3, 3, 4, 3, 3)), ((3,) * 9, (3,) * 9), ((3,) * 9, (3,) * 9),
]
add("spread_hop_rounds_paper9", spread_hop_rounds_paper9, "select i::bigint as iteration, n::bigint as node, s::bigint as after_spread, h::bigint as after_hop from (values " + ", ".join(f"({i + 1}, {n}, {s[k]}, {h[k]})" for i, (s, h) in enumerate(_PAPER9) for k, n in enumerate(_NODES9)) + ") t(i, n, s, h)")


def _first_spread(name):
    def run(spark, sf_dir):
        g = workload(spark, sf_dir, name, "disk")
        return steps.spread(g, steps.initial_state(g)).select("node", F.col("mid").alias("label"))

    return run


for _name in (BULK, "geo_tree", "event_chain"):
    add(f"first_spread_{_name}", _first_spread(_name), f"""
        with raw(u, v) as ({WORKLOADS[_name].sql}), ee as (select u, v from raw where u <> v union select v, u from raw where u <> v)
        select u as node, least(u, min(v)) as label from ee group by u""" + (f" union all select node, node from (select distinct * from ({WORKLOADS[_name].nodes_sql}) t(node)) where node not in (select u from ee)" if WORKLOADS[_name].nodes_sql else ""))

#: Logical partitions of the request measures, so that SQL can recount them.
PARTS = 8


def _converged(spark, sf_dir, name):
    g = workload(spark, sf_dir, name)
    out = connected_components(g).labels
    g.release()
    return out.select("node", F.col("component").alias("mid"), F.col("component").alias("old"))


def _requests(name, mode):
    def run(spark, sf_dir):
        got = asks.requests(_converged(spark, sf_dir, name), mode, PARTS, "mod")
        return got.agg(F.count(F.lit(1)).alias("targets"), F.max("requests").alias("busiest"), F.sum("requests").alias("total"))

    return run


for _name, _suffix in ((BULK, ""), ("order_part", "_order_part"), ("page_host", "_page_host"), ("cust_star", "_cust_star")):
    _w = WORKLOADS[_name]
    for _mode, _key in (("plain", "requests_plain"), ("aggregate", "requests_aggregated")):
        _one = "count(*)" if _mode == "plain" else f"count(distinct node % {PARTS})"
        add(f"{_key}{_suffix}", _requests(_name, _mode), f"with recursive {cc_ctes(_w.sql, _w.nodes_sql)}, r as (select label, {_one} as n from cc group by label) select count(*) as targets, max(n) as busiest, sum(n)::bigint as total from r")

HEAVY_K = 16


def heavy_parents(spark, sf_dir):
    """Parents with more than n_p/k of the requests of a logical partition, at convergence: one-pass candidates, counted again."""
    return asks.heavy_targets(_converged(spark, sf_dir, "page_host"), HEAVY_K, PARTS, deal="mod")


add("heavy_parents", heavy_parents, f"""
    with recursive {cc_ctes(WORKLOADS["page_host"].sql)}, r as (select node % {PARTS} as part, label as parent, count(*) as freq from cc group by all),
      s as (select part, sum(freq) as n_p from r group by part)
    select part::bigint as part, parent, freq from r join s using (part) where freq * {HEAVY_K} > n_p""")


def heavy_summary_recall(spark, sf_dir):
    """The one-pass summary against counts of all targets: how many of the truly heavy it found, and whether it kept within k a partition."""
    mid = _converged(spark, sf_dir, "page_host")
    ws = Workspace(spark, "heavy")
    found = ws.put(asks.local_heavy(mid, HEAVY_K, PARTS, deal="mod"))
    true = asks.exact_heavy(mid, HEAVY_K, PARTS, deal="mod")
    hit = true.join(found.select("part", "parent", F.lit(1).alias("hit")), ["part", "parent"], "left")
    size = found.groupBy("part").count().agg(F.max("count").alias("size"))
    return hit.agg(F.count(F.lit(1)).alias("heavy_true"), F.count("hit").alias("heavy_found")).join(F.broadcast(size)).select("heavy_true", "heavy_found", (F.col("size") <= HEAVY_K).alias("within"))


add("heavy_summary_recall", heavy_summary_recall, f"select count(*) as heavy_true, count(*) as heavy_found, true as within from ({SQL['heavy_parents']})")


def _graph_rows(spark, sf_dir, graphs, tag=None, **options):
    out = []
    for name in graphs:
        g = EdgeGraph.from_edges(generate.rmat(spark, name, draws="modular")) if isinstance(name, int) else workload(spark, sf_dir, name)
        r = connected_components(g, **options)
        g.release()
        row = (name if isinstance(name, str) else f"rmat{name}", r.rounds_executed, sum(x["offers"] for x in r.rounds), sum(x["updates"] for x in r.rounds))
        out.append(row if tag is None else (row[0], tag, *row[1:]))
    return out


def _graph_sql(runs: list[tuple]) -> str:
    """Totals of several runs, (graph, tag or None, options) each, as one query."""
    ctes, rows = [], []
    for k, (name, tag, options) in enumerate(runs):
        edges, nodes = (rmat_sql(name), None) if isinstance(name, int) else (WORKLOADS[name].sql, WORKLOADS[name].nodes_sql)
        ctes.append(rounds_cte(f"t{k}", edges, nodes, **options))
        label = name if isinstance(name, str) else f"rmat{name}"
        rows.append(f"select '{label}' as graph, {'' if tag is None else tag + ', '}max(i) as rounds, sum(sent)::bigint as offers, count(*) filter (where label < old) as updates from t{k}")
    return "with recursive " + ", ".join(ctes) + " " + " union all ".join(rows)


_OFFERS, _TOTALS = (BULK, "part_supp", "page_link"), "graph string, rounds bigint, offers bigint, updates bigint"
for _key, _graphs, _engine, _oracle in (
    ("offers_suppressed", _OFFERS, {}, {}),
    ("offers_plain", _OFFERS, {"suppress": False}, {"suppress": False}),
    ("offers_degree", ("part_supp", "geo_tree", "page_host"), {"order_by": "degree"}, {"order": "degree"}),
    ("offers_id", ("part_supp", "geo_tree", "page_host"), {}, {}),
    ("offers_bucket", _OFFERS, {"bucket": 0.001, "bucket_max_rounds": None}, {"bucket": 0.001}),
    ("offers_lp", _OFFERS, {"method": "min_label_lp"}, {"jump": False}),
):
    add(_key, lambda s, d, g=_graphs, o=_engine: _rows(s, _graph_rows(s, d, g, **o), _TOTALS), _graph_sql([(n, None, _oracle) for n in _graphs]))


_COUNTERS = "iteration bigint, offers bigint, notices bigint, requests bigint, updates bigint, spread_updates bigint"


def _traced(name, columns=_COUNTERS, **options):
    def run(spark, sf_dir):
        g = workload(spark, sf_dir, name)
        r = connected_components(g, **options)
        g.release()
        return _trace(spark, r, columns)

    return run


def _replies(mode: str) -> str:
    """Replies of a round when requests fold in ``PARTS`` partitions: all parents, or those with more than n_p/k of a partition's."""
    t = f"with recursive {rounds_cte('t', WORKLOADS[BULK].sql)}, r as (select i, node % {PARTS} as part, mid as parent, count(*) as freq from t where i > 0 group by all)"
    if mode == "aggregate":
        return f"{t} select i as iteration, sum(freq)::bigint as requests, count(*) as replies from r group by i"
    return f"""{t}, s as (select i, part, sum(freq) as n_p from r group by all), h as (select distinct i, parent from r join s using (i, part) where freq * {HEAVY_K} > n_p)
      select r.i as iteration, sum(freq)::bigint as requests, sum(case when h.parent is null then freq else 1 end)::bigint as replies from r left join h on h.i = r.i and h.parent = r.parent group by r.i"""


_BULK_TRACE = "with recursive " + rounds_cte("t", WORKLOADS[BULK].sql)
add("trace_order_part_bulk", _traced(BULK), f"{_BULK_TRACE} select iteration, offers, notices, requests, updates, spread_updates from ({trace_sql('t')})")
add("trace_lp_order_part_bulk", _traced(BULK, "iteration bigint, offers bigint, updates bigint", method="min_label_lp"), f"with recursive {rounds_cte('t', WORKLOADS[BULK].sql, jump=False)} select iteration, offers, updates from ({trace_sql('t')})")
for _mode in ("aggregate", "heavy"):
    add(f"trace_replies_{_mode}", _traced(BULK, "iteration bigint, requests bigint, replies bigint", request_mode=_mode, request_parts=PARTS, request_deal="mod", heavy_k=HEAVY_K), _replies(_mode))


def trace_order_part(spark, sf_dir):
    """Rounds and offers with and without a bucket on the graph with one giant component."""
    out = []
    for label, bucket in (("full", None), ("bucket", 0.001)):
        g = workload(spark, sf_dir, "order_part")
        r = connected_components(g, bucket=bucket, bucket_max_rounds=None)
        g.release()
        out += [(label, x["phase"], x["iteration"], x["offers"], x["updates"]) for x in r.rounds]
    return _rows(spark, out, "run string, phase bigint, iteration bigint, offers bigint, updates bigint")


_OP = WORKLOADS["order_part"].sql
add("trace_order_part", trace_order_part, f"with recursive {rounds_cte('t', _OP)}, {rounds_cte('b', _OP, bucket=0.001)} select 'full' as run, phase, iteration, offers, updates from ({trace_sql('t')}) union all select 'bucket', phase, iteration, offers, updates from ({trace_sql('b')})")

SWEEP = (0.0001, 0.001, 0.01, 0.1, None)


def _sweep(graph):
    def run(spark, sf_dir):
        g = EdgeGraph.from_edges(generate.rmat(spark, graph, draws="modular")) if isinstance(graph, int) else workload(spark, sf_dir, graph)
        name = graph if isinstance(graph, str) else f"rmat{graph}"

        def one(share):
            r = connected_components(g, bucket=share, bucket_max_rounds=None)
            r.close()
            return name, 1.0 if share is None else share, r.rounds_executed, sum(x["offers"] for x in r.rounds), sum(x["updates"] for x in r.rounds)

        out = _together(one, SWEEP)
        g.release()
        return _rows(spark, out, "graph string, bucket double, rounds bigint, offers bigint, updates bigint")

    return run


for _graph in ("order_part", "doc_line", 9):
    add(f"bucket_sweep_{_graph if isinstance(_graph, str) else f'rmat{_graph}'}", _sweep(_graph), _graph_sql([(_graph, f"{1.0 if x is None else x!r}::double as bucket", {} if x is None else {"bucket": x}) for x in SWEEP]))


def parent_trees(spark, sf_dir):
    """Trees, height and whether the parent graph is a star, after every round."""
    place, out = Workspace(spark, "trees").root, []
    g = workload(spark, sf_dir, BULK)
    connected_components(g, checkpoint_dir=place)
    g.release()
    for i, name in enumerate(x for x in listing(spark, place) if "-state-" in x):
        s = checks.parent_graph_stats(spark.read.parquet(f"{place}/{name}"))
        out.append((i, s["trees"], s["height"], s["forest"], s["star"]))
    return _rows(spark, out, "iteration bigint, trees bigint, height bigint, forest boolean, star boolean")


add("parent_trees", parent_trees, f"""{_BULK_TRACE},
    up(i, node, top, depth) as (select i, node, label, (label <> node)::bigint from t union all select up.i, up.node, t.label, depth + 1 from up join t on t.i = up.i and t.node = up.top where t.label <> up.top)
    select i as iteration, count(distinct case when top = node then node end) as trees, max(depth) as height, bool_and(top <= node) as forest, max(depth) <= 1 as star from up group by i""")

#: Methods under limits, on the graph of long chains that parts them.
LIMITED = ("spread_hop", "min_label_lp", "matrix_min", "alternating_star", "pair_relay", "seed_prune", "cluster_to_min")


def attempts_event_chain(spark, sf_dir):
    """Every method on long chains within a time limit: how it ended, and whether labels agree."""
    g = workload(spark, sf_dir, "event_chain")
    tried = dict(zip(LIMITED, _together(lambda m: attempt(g, m, timeout_sec=600), LIMITED), strict=True))
    main = next(a["result"].labels for a in tried.values() if a["result"])
    out = [(m, a["status"], a["result"] is not None and checks.same_partition(main, a["result"].labels)) for m, a in tried.items()]
    g.release()
    return _rows(spark, out, "method string, status string, same boolean")


add("attempts_event_chain", attempts_event_chain, "select unnest([" + ", ".join(f"'{m}'" for m in LIMITED) + "]) as method, 'ok' as status, true as same")


def attempts_stopped(spark, sf_dir):
    """How runs end that meet a limit: of time, of rounds, or of what a method may hold."""
    g, out = workload(spark, sf_dir, "event_chain"), []
    for m, options in (("spread_hop", {"timeout_sec": 0}), ("pair_relay", {"max_rounds": 1}), ("bfs_sequential", {"max_edges": 10}), ("path_doubling", {"max_edges": 10}), ("min_label_lp", {"timeout_sec": 0})):
        a = attempt(g, m, **options)
        out.append((m, a["status"], a["rounds"]))
    g.release()
    return _rows(spark, out, "method string, status string, rounds bigint")


add("attempts_stopped", attempts_stopped, "select m as method, s as status, r::bigint as rounds from (values ('spread_hop', 'timeout', 0), ('pair_relay', 'rounds', 1), ('bfs_sequential', 'guard', 0), ('path_doubling', 'guard', 1), ('min_label_lp', 'timeout', 0)) t(m, s, r)")


def run_facts(spark, sf_dir):
    """What a run says about its resources: partitions, layout, codec and the session's buffers and compression of messages."""
    g = workload(spark, sf_dir, "geo_tree", "disk")
    info = connected_components(g, codec="zstd").info
    g.release()
    return _rows(spark, [(info["layout"], info["codec"], info["partitions"] > 0, info["nodes"], set(info["messages"]) == {"compress", "codec", "buffer", "in_flight"})], "layout string, codec string, placed boolean, nodes bigint, messages boolean")


add("run_facts", run_facts, f"with recursive {cc_ctes(WORKLOADS['geo_tree'].sql)} select 'disk' as layout, 'zstd' as codec, true as placed, count(*) as nodes, true as messages from cc")


def parent_graph_halving(spark, sf_dir):
    """Height of a chain of parents before and after one jump."""
    out = []
    for h in (1, 2, 3, 5, 8, 13):
        chain = spark.range(h + 1).select(F.col("id").alias("node"), F.greatest(F.col("id") - 1, F.lit(0)).alias("label"))
        mid = chain.select("node", F.col("label").alias("old"), F.col("label").alias("mid"))
        jumped = chain.join(steps.hop_jump(mid), "node", "left").select("node", F.coalesce("reply", "label").alias("label"))
        out.append((h, checks.parent_graph_stats(jumped)["height"]))
    return _rows(spark, out, "height bigint, after bigint")


add("parent_graph_halving", parent_graph_halving, "select h::bigint as height, ((h + 1) // 2)::bigint as after from (values (1), (2), (3), (5), (8), (13)) t(h)")


def methods_agree(spark, sf_dir):
    """For each baseline: the same partition as the main method, and labels that fit the edges."""
    g = workload(spark, sf_dir, "part_supp_rare")
    main = connected_components(g).labels
    out = []
    for m in ("min_label_lp", "matrix_min", "bfs_sequential", "path_doubling", "alternating_star", "pair_relay", "seed_prune", "cluster_to_min"):
        labels = connected_components(g, m).labels
        out.append((m, checks.same_partition(main, labels), checks.check_against_edges(g, labels)))
    return _rows(spark, out, "method string, same boolean, valid boolean")


add("methods_agree", methods_agree, "select unnest(['min_label_lp','matrix_min','bfs_sequential','path_doubling','alternating_star','pair_relay','seed_prune','cluster_to_min']) as method, true as same, true as valid")

# -- analytics over components --------------------------------------------------------------------

_CC = f"with recursive {cc_ctes(WORKLOADS[BULK].sql)}, s as (select label as component, count(*) as size from cc group by label)"


def _labels(spark, sf_dir, name=BULK):
    g = workload(spark, sf_dir, name)
    return g, connected_components(g).labels


add("component_sizes", lambda s, d: analytics.component_sizes(_labels(s, d)[1]), f"{_CC} select component, size from s")
add("size_histogram", lambda s, d: analytics.size_histogram(_labels(s, d)[1]), f"{_CC} select size, count(*) as components from s group by size")
add("top_components", lambda s, d: analytics.top_components(_labels(s, d)[1]), f"{_CC} select component, size from s order by size desc, component limit 10")
add("giant_share", lambda s, d: analytics.giant_share(_labels(s, d)[1]), f"{_CC} select max(size) as largest, sum(size)::bigint as nodes, round(max(size) / sum(size), 6) as share from s")
add("singletons", lambda s, d: analytics.singletons(_labels(s, d, "event_gap")[1]), f"select component as node from ({cc_sql('event_gap')}) group by component having count(*) = 1")


def same_component(spark, sf_dir):
    pairs = table(spark, sf_dir, "lineitem").select((F.col("l_orderkey") * 2).alias("a"), (F.col("l_suppkey") * 2).alias("b")).distinct()
    return analytics.same_component(_labels(spark, sf_dir)[1], pairs)


add("same_component", same_component, f"""{_CC}, p as (select distinct 2*l_orderkey as a, 2*l_suppkey as b from lineitem)
    select a, b, coalesce(x.label = y.label, false) as same from p left join cc x on x.node = a left join cc y on y.node = b""")


def nodes_of_giant(spark, sf_dir):
    _, labels = _labels(spark, sf_dir)
    top = analytics.top_components(labels, 1).select("component")
    return labels.join(F.broadcast(top), "component").select("node")


add("nodes_of_giant", nodes_of_giant, f"{_CC} select node from cc where label = (select component from s order by size desc, component limit 1)")


def component_revenue(spark, sf_dir):
    _, labels = _labels(spark, sf_dir)
    li = table(spark, sf_dir, "lineitem").where("l_quantity >= 48")
    cents = F.round(F.col("l_extendedprice") * (1 - F.col("l_discount")) * 100).cast("bigint")
    return analytics.aggregate_by_component(labels, li, F.col("l_orderkey") * 2, F.sum(cents).alias("revenue_cents"), F.count(F.lit(1)).alias("items"))


add("component_revenue", component_revenue, f"""{_CC} select label as component, sum(round(l_extendedprice * (1 - l_discount) * 100)::bigint)::bigint as revenue_cents, count(*) as items
    from lineitem join cc on node = 2*l_orderkey where l_quantity >= 48 group by label""")


def dup_group_quality(spark, sf_dir):
    _, labels = _labels(spark, sf_dir, "doc_dup")
    return analytics.aggregate_by_component(labels, table(spark, sf_dir, "labels"), F.col("doc_id"), F.count(F.lit(1)).alias("labelled"), F.sum("quality").alias("good"), F.sum("toxic").alias("toxic"))


_DUP = cc_sql("doc_dup")
add("dup_group_quality", dup_group_quality, f"select component, count(*) as labelled, sum(quality)::bigint as good, sum(toxic)::bigint as toxic from labels join ({_DUP}) on node = doc_id group by component")


def dup_representatives(spark, sf_dir):
    """One document of each group of equal texts: the longest, then the first."""
    _, labels = _labels(spark, sf_dir, "doc_dup")
    docs = table(spark, sf_dir, "documents").select("doc_id", "n_chars", "lang", "source")
    return analytics.representatives(labels, docs, "doc_id", F.desc("n_chars")).select("component", "doc_id", "n_chars")


add("dup_representatives", dup_representatives, f"""select component, doc_id, n_chars from (select component, doc_id, n_chars, row_number() over (partition by component order by n_chars desc, doc_id) as r
    from documents join ({_DUP}) on node = doc_id) where r = 1""")


def language_mix(spark, sf_dir):
    """Languages of each component of documents that share lines."""
    _, labels = _labels(spark, sf_dir, "doc_line")
    docs = table(spark, sf_dir, "documents").select("doc_id", "lang")
    return analytics.aggregate_by_component(labels, docs, F.col("doc_id") * 2, F.count_distinct("lang").alias("languages"), F.count(F.lit(1)).alias("documents"))


add("language_mix", language_mix, f"with recursive {cc_ctes(WORKLOADS['doc_line'].sql, WORKLOADS['doc_line'].nodes_sql)} select label as component, count(distinct lang) as languages, count(*) as documents from documents join cc on node = 2*doc_id group by label")

_BULK_EE = f"ee1 as (select distinct least(u, v) as a, greatest(u, v) as b from ({WORKLOADS[BULK].sql}) where u <> v)"


def _spread_labels(spark, sf_dir):
    g = workload(spark, sf_dir, BULK)
    return g, Workspace(spark, "spread").put(steps.spread(g, steps.initial_state(g)).select("node", F.col("mid").alias("component")))


def quotient_edges(spark, sf_dir):
    """The graph after one spread, contracted by its labels."""
    g, labels = _spread_labels(spark, sf_dir)
    return analytics.quotient(g, labels).edges.where("src < dst")


_SPREAD = f"with {_BULK_EE}, e2 as (select a as u, b as v from ee1 union all select b, a from ee1), l as (select u as node, least(u, min(v)) as component from e2 group by u)"
add("quotient_edges", quotient_edges, f"{_SPREAD} select distinct least(x.component, y.component) as src, greatest(x.component, y.component) as dst from ee1 join l x on x.node = a join l y on y.node = b where x.component <> y.component")


def cross_label_edges(spark, sf_dir):
    return analytics.cross_edges(*_spread_labels(spark, sf_dir))


add("cross_label_edges", cross_label_edges, f"{_SPREAD} select count(*) filter (where x.component = y.component) as inside, count(*) filter (where x.component <> y.component) as across from ee1 join l x on x.node = a join l y on y.node = b")


def labeling_diff(spark, sf_dir):
    """Nodes that one spread leaves unfinished."""
    g, labels = _spread_labels(spark, sf_dir)
    return analytics.diff_labelings(labels, connected_components(g).labels)


add("labeling_diff", labeling_diff, f"""with recursive {cc_ctes(WORKLOADS[BULK].sql)}, {_BULK_EE}, e2 as (select a as u, b as v from ee1 union all select b, a from ee1),
    l as (select u as node, least(u, min(v)) as component from e2 group by u)
    select node, component as left_label, label as right_label from l join cc using (node) where component <> label""")
add("edges_by_component", lambda s, d: analytics.edges_by_component(*_labels(s, d)), f"with recursive {cc_ctes(WORKLOADS[BULK].sql)}, {_BULK_EE} select label as component, count(*) as edges from ee1 join cc on node = a group by label")

# -- surrounding operators -------------------------------------------------------------------------


def as_of_events(spark, sf_dir):
    """Each order with the last event of the user with the customer's number, before it."""
    o = table(spark, sf_dir, "orders").select("o_orderkey", F.col("o_custkey").alias("user_id"), "o_orderdate")
    e = table(spark, sf_dir, "events").select("user_id", "ts", "event_id")
    return relational.as_of(o, e, "user_id", "o_orderdate", "ts", "event_id", "last_event").select("o_orderkey", F.coalesce("last_event", F.lit(-1)).alias("last_event"))


add("join_as_of", as_of_events, """select o_orderkey, coalesce(event_id, -1) as last_event from (
    select o_orderkey, event_id, row_number() over (partition by o_orderkey order by ts desc nulls last, event_id desc) as r
    from orders left join events on user_id = o_custkey and ts <= o_orderdate) where r = 1""")


def range_events(spark, sf_dir):
    """Pairs of error and other events of a user within ten minutes."""
    e = table(spark, sf_dir, "events").select("user_id", "event_id", F.unix_micros("ts").alias("t"), "event_type")
    a = e.where("event_type = 'error'").select("user_id", F.col("event_id").alias("a"), F.col("t").alias("ta"))
    b = e.where("event_type <> 'error'").select("user_id", F.col("event_id").alias("b"), F.col("t").alias("tb"))
    return relational.within_range(a, b, "ta", "tb", 600_000_000, ["user_id"]).select("user_id", "a", "b")


add("join_range", range_events, "select x.user_id, x.event_id as a, y.event_id as b from events x join events y on x.user_id = y.user_id and x.event_type = 'error' and y.event_type <> 'error' and abs(epoch_us(x.ts) - epoch_us(y.ts)) <= 600000000")


def salted_parts(spark, sf_dir):
    li = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey", "l_quantity")
    s = table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), "s_nationkey")
    return relational.salted_join(li, s, "l_suppkey", 8, "l_orderkey").groupBy("s_nationkey").agg(F.count(F.lit(1)).alias("items"), F.sum("l_quantity").alias("quantity"))


add("join_salted", salted_parts, "select s_nationkey, count(*) as items, sum(l_quantity) as quantity from lineitem join supplier on l_suppkey = s_suppkey group by s_nationkey")


def _sql(name: str, text: str, tables: tuple[str, ...], duck: str | None = None) -> None:
    """The same text on both engines, or Spark's and DuckDB's own."""

    def run(spark, sf_dir):
        return spark.sql(text, **{t: table(spark, sf_dir, t) for t in tables})

    plain = text
    for t in tables:
        plain = plain.replace("{" + t + "}", t)
    add(name, run, duck or plain)


_sql("join_semi", "select o_orderkey from {orders} where exists (select 1 from {lineitem} where l_orderkey = o_orderkey and l_quantity >= 50)", ("orders", "lineitem"))
_sql("join_anti", "select p_partkey from {part} where p_partkey not in (select l_partkey from {lineitem} where l_quantity >= 40)", ("part", "lineitem"))
_sql("join_full", "select coalesce(c_custkey, s_suppkey) as k, coalesce(c_nationkey, -1) as c_nationkey, coalesce(s_nationkey, -1) as s_nationkey from {customer} full outer join {supplier} on c_custkey = s_suppkey", ("customer", "supplier"))
_sql("join_scalar_subquery", "select o_orderkey, o_totalprice from {orders} where o_totalprice > (select max(o_totalprice) * 0.95 from {orders})", ("orders",))
_sql("agg_rollup", "select lang, source, count(*) as n, grouping(lang) as g1, grouping(source) as g2 from {documents} group by rollup(lang, source)", ("documents",), "select lang, source, count(*) as n, grouping(lang)::tinyint as g1, grouping(source)::tinyint as g2 from documents group by rollup(lang, source)")
_sql("agg_cube", "select o_orderstatus, o_orderpriority, count(*) as n from {orders} group by cube(o_orderstatus, o_orderpriority)", ("orders",))
_sql("agg_grouping_sets", "select r_name, n_name, count(*) as n from {customer} join {nation} on c_nationkey = n_nationkey join {region} on n_regionkey = r_regionkey group by grouping sets ((r_name), (r_name, n_name), ())", ("customer", "nation", "region"))
_sql("agg_filtered", "select user_id, count(*) filter (where event_type = 'error') as errors, count(*) as n from {events} group by user_id having count(*) > 50", ("events",))
_sql("agg_min_max_by", "select l_suppkey, min_by(l_orderkey, l_orderkey * 10 + l_linenumber) as first_order, max(l_quantity) as most, round(avg(l_quantity), 6) as mean, round(stddev_samp(l_quantity), 6) as deviation from {lineitem} group by l_suppkey", ("lineitem",))
_sql("agg_distinct", "select l_returnflag, count(distinct l_suppkey) as suppliers, bool_and(l_quantity >= 1) as positive from {lineitem} group by l_returnflag", ("lineitem",))
_sql("window_ranks", "select o_orderkey, cast(row_number() over w as bigint) as rn, cast(rank() over w as bigint) as rk, cast(dense_rank() over w as bigint) as dr, cast(ntile(4) over w as bigint) as quarter from {orders} window w as (partition by o_orderstatus order by o_orderkey)", ("orders",))
_sql("window_shares", "select o_orderkey, round(percent_rank() over w, 9) as pr, round(cume_dist() over w, 9) as cd from {orders} window w as (partition by o_orderstatus order by o_orderkey)", ("orders",))
_sql("window_frames", "select event_id, cast(sum(1) over (partition by user_id order by ts, event_id rows between 2 preceding and current row) as bigint) as last3, first_value(event_id) over (partition by user_id order by ts, event_id) as opener from {events}", ("events",))
_sql("set_union", "select l_suppkey as k from {lineitem} union select s_suppkey from {supplier}", ("lineitem", "supplier"))
_sql("set_intersect", "select o_custkey as k from {orders} intersect select c_custkey from {customer}", ("orders", "customer"))
_sql("set_except_all", "select c_nationkey as k from {customer} except all select s_nationkey from {supplier}", ("customer", "supplier"))
_sql("sort_offset", "select o_orderkey, o_totalprice from {orders} order by o_totalprice desc, o_orderkey limit 20 offset 5", ("orders",))
_sql("recursive_line", """with recursive own as (select transform(sort_array(collect_list(struct(ts, event_id))), x -> x.event_id) as line from {events} where user_id = (select min(user_id) from {events})),
      reach(n, line) as (select cast(0 as bigint), line from own where size(line) > 0 union all select n + 1, line from reach where n < 49 and n + 1 < size(line))
    select n, element_at(line, cast(n + 1 as int)) as event_id, count(*) over () as total from reach""", ("events",), """
    with recursive own as (select list(event_id order by ts, event_id) as line from events where user_id = (select min(user_id) from events)),
      reach(n, line) as (select cast(0 as bigint), line from own where len(line) > 0 union all select n + 1, line from reach where n < 49 and n + 1 < len(line))
    select n, line[n + 1] as event_id, count(*) over () as total from reach""")
_sql("fn_strings", "select doc_id, cast(length(trim(text)) as bigint) as n, cast(instr(text, 'the') as bigint) as first_the, cast(levenshtein(md5(text), sha2(text, 256)) as bigint) as d, md5(regexp_replace(text, '[^a-z]', '')) as letters, cast(size(split(text, ' ')) as bigint) as parts from {documents}", ("documents",),
     "select doc_id, length(trim(text)) as n, instr(text, 'the') as first_the, levenshtein(md5(text), sha256(text)) as d, md5(regexp_replace(text, '[^a-z]', '', 'g')) as letters, len(string_split(text, ' ')) as parts from documents")
_sql("fn_hashes", "select doc_id, sha2(text, 256) as sha, md5(text) as md from {documents}", ("documents",), "select doc_id, sha256(text) as sha, md5(text) as md from documents")
_sql("fn_math", "select o_orderkey, round(log2(o_orderkey + 1), 9) as l, ceil(o_totalprice) as c, pmod(o_orderkey - 7, 5) as m, greatest(o_orderkey, o_custkey) as g, shiftleft(o_orderkey, 2) as s, o_orderkey & 6 as b from {orders}", ("orders",),
     "select o_orderkey, round(log2(o_orderkey + 1), 9) as l, ceil(o_totalprice)::bigint as c, ((o_orderkey - 7) % 5 + 5) % 5 as m, greatest(o_orderkey, o_custkey) as g, o_orderkey << 2 as s, o_orderkey & 6 as b from orders")
_sql("fn_dates", "select o_orderkey, year(o_orderdate) as y, month(o_orderdate) as m, date_trunc('month', o_orderdate) as first_day, datediff(o_orderdate, timestamp '1992-01-01') as days, unix_micros(o_orderdate) as us from {orders}", ("orders",),
     "select o_orderkey, year(o_orderdate)::int as y, month(o_orderdate)::int as m, date_trunc('month', o_orderdate)::timestamp as first_day, date_diff('day', date '1992-01-01', o_orderdate::date)::int as days, epoch_us(o_orderdate) as us from orders")
_sql("fn_json", "select event_id, cast(get_json_object(props, '$.k') as bigint) as k from {events}", ("events",), "select event_id, cast(json_extract_string(props, '$.k') as bigint) as k from events")
_sql("fn_conditional", "select user_id, cast(sum(case when event_type = 'error' then 2 when value is null then 1 else 0 end) as bigint) as points, coalesce(max(nullif(event_type, 'view')), 'none') as top from {events} group by user_id", ("events",))


_sql("join_shuffled_hash", "select /*+ shuffle_hash(s) */ l_orderkey, l_linenumber, s_nationkey from {lineitem} l join {supplier} s on l_suppkey = s_suppkey", ("lineitem", "supplier"), "select l_orderkey, l_linenumber, s_nationkey from lineitem join supplier on l_suppkey = s_suppkey")
_sql("window_offsets", "select event_id, lag(event_id, 2) over w as second_last, nth_value(event_id, 2) over (partition by user_id order by ts, event_id rows between unbounded preceding and unbounded following) as second, last_value(event_id) over (partition by user_id order by ts, event_id rows between current row and unbounded following) as closer from {events} window w as (partition by user_id order by ts, event_id)", ("events",))
_sql("window_ranges", "select o_orderkey, cast(count(*) over (partition by o_custkey order by unix_seconds(o_orderdate) range between 7776000 preceding and current row) as bigint) as quarter from {orders}", ("orders",),
     "select o_orderkey, count(*) over (partition by o_custkey order by epoch_us(o_orderdate) // 1000000 range between 7776000 preceding and current row) as quarter from orders")
_sql("agg_top_k", "select item.item as l_linenumber, item.count as items from (select explode(approx_top_k(l_linenumber, 3)) as item from {lineitem})", ("lineitem",), "select l_linenumber, count(*) as items from lineitem group by l_linenumber order by items desc, l_linenumber limit 3")
_sql("fn_structs", "select k.status as status, max(k).price as price, count(distinct k) as kinds from (select named_struct('status', o_orderstatus, 'price', o_totalprice) as k from {orders}) group by k.status", ("orders",), "select o_orderstatus as status, max(o_totalprice) as price, count(distinct o_totalprice) as kinds from orders group by o_orderstatus")


def count_min(spark, sf_dir):
    """A count-min sketch of suppliers against exact counts: never below, and within its error but for its chance to fail."""
    li = table(spark, sf_dir, "lineitem").select("l_suppkey")
    raw = li.agg(F.count_min_sketch("l_suppkey", F.lit(0.001), F.lit(0.99), F.lit(7)).alias("sketch")).first()["sketch"]
    read = spark._jvm.org.apache.spark.util.sketch.CountMinSketch.readFrom(bytearray(raw))
    exact = li.groupBy("l_suppkey").count().orderBy(F.desc("count"), "l_suppkey").limit(100).collect()
    guess = [(read.estimateCount(r["l_suppkey"]), r["count"]) for r in exact]
    most = read.totalCount() * 0.001 + 1
    return _rows(spark, [(read.totalCount(), len(guess), all(g >= n for g, n in guess), sum(g - n <= most for g, n in guess) >= 0.9 * len(guess))], "total bigint, looked_up bigint, never_below boolean, within boolean")


add("agg_count_min", count_min, "select count(*) as total, least(100, count(distinct l_suppkey)) as looked_up, true as never_below, true as within from lineitem")


def sql_named_arguments(spark, sf_dir):
    """Components from SQL: a view of labels, a parameter by name, and the heavy summary as a function."""
    surface.register(spark)
    _labels(spark, sf_dir, "order_part")[1].createOrReplaceTempView("tributary_labels")
    return spark.sql("""select component, size, array_contains(kept, component) as kept from (select component, count(*) as size from tributary_labels group by component)
        cross join (select heavy_summary(component) as kept from tributary_labels) where size * 16 > (select count(*) from tributary_labels) and size >= :least""", args={"least": 3})


add("sql_named_arguments", sql_named_arguments, f"with recursive {cc_ctes(WORKLOADS['order_part'].sql)} select label as component, count(*) as size, true as kept from cc group by label having count(*) * 16 > (select count(*) from cc) and count(*) >= 3")


def fn_arrays(spark, sf_dir):
    """Neighbour arrays and higher-order functions over them."""
    g = workload(spark, sf_dir, BULK, "disk")
    near = g.edges.groupBy(F.col("src").alias("node")).agg(F.sort_array(F.collect_set("dst")).alias("near"))
    return near.select("node", F.size("near").alias("n"), F.array_min("near").alias("lo"), F.aggregate("near", F.lit(0).cast("bigint"), lambda a, x: a + x).alias("total"), F.size(F.filter("near", lambda x: x < F.col("node"))).alias("smaller"))


add("fn_arrays", fn_arrays, f"with {_BULK_EE}, e2 as (select a as u, b as v from ee1 union all select b, a from ee1) select u as node, count(*)::int as n, min(v) as lo, sum(v)::bigint as total, (count(*) filter (where v < u))::int as smaller from e2 group by u")


def fn_maps(spark, sf_dir):
    ev = table(spark, sf_dir, "events").groupBy("user_id", "event_type").agg(F.count(F.lit(1)).alias("n"))
    maps = ev.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return maps.select("user_id", F.size(F.map_keys("m")).alias("kinds"), F.coalesce(F.try_element_at("m", F.lit("error")), F.lit(0)).alias("errors"))


add("fn_maps", fn_maps, "select user_id, count(distinct event_type)::int as kinds, count(*) filter (where event_type = 'error') as errors from events group by user_id")


def fn_cosine(spark, sf_dir):
    v = table(spark, sf_dir, "embeddings")
    one = v.where("vec_id = 0").select(F.col("embedding").alias("e0"))
    return v.join(F.broadcast(one)).select("vec_id", F.round(cosine("embedding", "e0"), 6).alias("similarity"))


add("fn_cosine", fn_cosine, "select vec_id, round(list_cosine_similarity(embedding::double[], (select embedding from embeddings where vec_id = 0)::double[]), 6) as similarity from embeddings")


def pivot_types(spark, sf_dir):
    kinds = ["click", "error", "purchase", "signup", "view"]
    return table(spark, sf_dir, "events").groupBy("user_id").pivot("event_type", kinds).agg(F.count(F.lit(1))).select("user_id", *[F.coalesce(k, F.lit(0)).alias(k) for k in kinds])


add("agg_pivot", pivot_types, "select user_id, " + ", ".join(f"count(*) filter (where event_type = '{k}') as {k}" for k in ("click", "error", "purchase", "signup", "view")) + " from events group by user_id")


def sketches(spark, sf_dir):
    """Approximate distinct count, quantile and most frequent values beside the exact ones."""
    li = table(spark, sf_dir, "lineitem")
    a = li.agg(F.approx_count_distinct("l_partkey", 0.01).alias("approx_parts"), F.count_distinct("l_partkey").alias("parts"), F.percentile_approx("l_quantity", 0.5, 10000).alias("median"), F.hll_sketch_estimate(F.hll_sketch_agg("l_orderkey")).alias("hll_orders"))
    return a.select((F.abs(F.col("approx_parts") / F.col("parts") - 1) < 0.05).alias("distinct_close"), "median", (F.col("hll_orders") > 0).alias("sketched"))


add("agg_sketches", sketches, "select true as distinct_close, quantile_disc(l_quantity, 0.5) as median, true as sketched from lineitem")


def session_groups(spark, sf_dir):
    """Sessions by window functions: as many as the gap graph has components."""
    ev = relational.sessions(table(spark, sf_dir, "events"), "user_id", "ts", 7_200_000_000, ["ts", "event_id"])
    return ev.groupBy("user_id", "session").agg(F.min("event_id").alias("component"), F.count(F.lit(1)).alias("events"))


add("session_groups", session_groups, """select user_id, run::bigint as session, min(event_id) as component, count(*) as events from (
    select *, sum(far) over (partition by user_id order by ts, event_id) as run from (
      select *, case when epoch_us(ts) - epoch_us(lag(ts) over (partition by user_id order by ts, event_id)) > 7200000000 then 1 else 0 end as far from events)) group by user_id, run""")


def udtf_components(spark, sf_dir):
    """The sequential traversal as a table function over one task's rows."""
    surface.register(spark)
    workload(spark, sf_dir, "part_supp_rare", "disk").edges.where("src < dst").createOrReplaceTempView("tributary_pairs")
    return spark.sql("select node, component from components_udtf(table(select src, dst from tributary_pairs) with single partition)")


add("udtf_components", udtf_components, cc_sql("part_supp_rare"))


def udtf_tree_path(spark, sf_dir):
    """The way of every customer's node up the geography, by the table function."""
    surface.register(spark)
    given = {name: table(spark, sf_dir, name) for name in ("customer", "nation")}
    return spark.sql("""
        select c_custkey, step, node from (
          select c_custkey, 4 * c_custkey + 2 as node0, cast(4 * c_nationkey + 1 as bigint) as node1, cast(4 * n_regionkey as bigint) as node2
          from {customer} join {nation} on c_nationkey = n_nationkey), lateral tree_path(node0, map(node0, node1, node1, node2, node2, node2))""", **given)


add("udtf_tree_path", udtf_tree_path, """
    select c_custkey, 0::int as step, (4 * c_custkey + 2)::bigint as node from customer join nation on c_nationkey = n_nationkey
    union all select c_custkey, 1, 4 * c_nationkey + 1 from customer join nation on c_nationkey = n_nationkey
    union all select c_custkey, 2, 4 * n_regionkey from customer join nation on c_nationkey = n_nationkey""")


def udf_one_task(spark, sf_dir):
    return surface.components_in_one_task(workload(spark, sf_dir, "geo_tree", "disk").edges.where("src < dst"))


add("udf_one_task", udf_one_task, cc_sql("geo_tree"))


def udaf_heavy_summary(spark, sf_dir):
    """Suppliers that the grouped summary keeps, against exact counts: none above the bound is lost."""
    li = table(spark, sf_dir, "lineitem").select("l_returnflag", "l_suppkey")
    kept = li.groupBy("l_returnflag").agg(surface.heavy_summary(spark, 19)("l_suppkey").alias("kept"))
    exact = li.groupBy("l_returnflag", "l_suppkey").count()
    total = li.groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"))
    lost = exact.join(total, "l_returnflag").where("count * 20 > n").join(kept, "l_returnflag").where(~F.array_contains("kept", F.col("l_suppkey")))
    return lost.agg(F.count(F.lit(1)).alias("lost"))


add("udaf_heavy_summary", udaf_heavy_summary, "select 0::bigint as lost")


def udf_normal_form(spark, sf_dir):
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return docs.select("doc_id", F.length(surface.normalised("text")).alias("n"))


add("udf_normal_form", udf_normal_form, "select doc_id, length(nfc_normalize(text))::int as n from documents")


def io_formats(spark, sf_dir):
    """Edges through every source and sink format: rows that come back."""
    from tributary.sources import readers

    base = Workspace(spark, "io").root
    edges = WORKLOADS["part_supp_rare"].edges(spark, sf_dir)
    out = []
    for fmt in readers.FORMATS:
        if fmt == "text":
            lines = edges.select(F.concat_ws("\t", "src", "dst").alias("value")).union(spark.createDataFrame([("# comment",)], "value string"))
            lines.write.text(f"{base}/{fmt}")
        else:
            readers.write_labels(edges, f"{base}/{fmt}", fmt)
        out.append((fmt, readers.read_edges(spark, f"{base}/{fmt}", fmt, sep=",").count()))
    return _rows(spark, out, "fmt string, edges bigint")


add("io_formats", io_formats, f"select unnest(['parquet','orc','csv','json','text']) as fmt, (select count(*) from ({WORKLOADS['part_supp_rare'].sql})) as edges")


def io_tables(spark, sf_dir):
    """Labels through a bucketed table, a folder by partitions, a sink that writes nothing, and appended snapshots: rows that come back."""
    from tributary.sources import readers

    base, name = Workspace(spark, "io").root, f"tributary_io_{uuid.uuid4().hex}"
    labels = _labels(spark, sf_dir, "geo_tree")[1]
    out = [("bucketed", readers.save_bucketed(labels, name, 4).count())]
    labels.withColumn("kind", F.pmod("node", F.lit(4))).write.partitionBy("kind").parquet(f"{base}/parts")
    out.append(("partition", spark.read.parquet(f"{base}/parts").where("kind = 2").count()))
    labels.write.format("noop").mode("overwrite").save()
    for _ in range(2):
        labels.write.mode("append").parquet(f"{base}/snapshots")
    out.append(("appended", spark.read.parquet(f"{base}/snapshots").count()))
    spark.sql(f"drop table {name}")
    return _rows(spark, out, "sink string, n bigint")


_GEO = f"with recursive {cc_ctes(WORKLOADS['geo_tree'].sql)}"
add("io_tables", io_tables, f"{_GEO} select 'bucketed' as sink, count(*) as n from cc union all select 'partition', count(*) from cc where node % 4 = 2 union all select 'appended', 2 * count(*) from cc")


def generated_graphs(spark, sf_dir):
    """Nodes, edges and components of the generated shapes."""
    shapes = {
        "line": generate.line(spark, 50), "line_permuted": generate.line_permuted(spark, 50, 3), "star": generate.star(spark, 30), "cycle": generate.cycle(spark, 20),
        "clique": generate.clique(spark, 9), "grid": generate.grid(spark, 5, 7), "binary_tree": generate.binary_tree(spark, 5),
    }
    out = []
    for name, e in shapes.items():
        g = EdgeGraph.from_edges(e, partitions=2)
        n = g.degrees().agg(F.count(F.lit(1)), F.sum("deg")).first()
        out.append((name, n[0], n[1], connected_components(g).labels.select("component").distinct().count()))
        g.release()
    return _rows(spark, out, "shape string, nodes bigint, edges bigint, components bigint")


add("generated_graphs", generated_graphs, "select s as shape, n::bigint as nodes, e::bigint as edges, 1::bigint as components from (values ('line', 50, 98), ('line_permuted', 50, 98), ('star', 30, 58), ('cycle', 20, 40), ('clique', 9, 72), ('grid', 35, 116), ('binary_tree', 31, 60)) t(s, n, e)")


def rmat_components(spark, sf_dir):
    """Components of a recursive-matrix graph, with the smallest bucket and without."""
    out = []
    for label, bucket in (("full", None), ("bucket", 0.0001)):
        g = EdgeGraph.from_edges(generate.rmat(spark, 10, draws="modular"))
        r = connected_components(g, bucket=bucket, bucket_max_rounds=None)
        out.append((label, r.info["nodes"], r.labels.select("component").distinct().count(), r.rounds_executed, sum(x["offers"] for x in r.rounds)))
        g.release()
    return _rows(spark, out, "run string, nodes bigint, components bigint, rounds bigint, offers bigint")


def _rmat_row(run: str, t: str) -> str:
    return f"select '{run}' as run, (select count(*) from {t} where i = 0) as nodes, (select count(distinct label) from {t} where i = (select max(i) from {t})) as components, max(i) as rounds, sum(sent)::bigint as offers from {t}"


add("rmat_components", rmat_components, f"with recursive {rounds_cte('t', rmat_sql(10))}, {rounds_cte('b', rmat_sql(10), bucket=0.0001)} {_rmat_row('full', 't')} union all {_rmat_row('bucket', 'b')}")


def rmat_growth(spark, sf_dir):
    """Nodes, edges, rounds and offers as a recursive-matrix graph doubles."""
    out = []
    for scale in GROWTH:
        g = EdgeGraph.from_edges(generate.rmat(spark, scale, draws="modular"))
        r = connected_components(g)
        out.append((scale, r.info["nodes"], g.info["edges"], r.rounds_executed, sum(x["offers"] for x in r.rounds)))
        g.release()
    return _rows(spark, out, "scale bigint, nodes bigint, edges bigint, rounds bigint, offers bigint")


GROWTH = (6, 7, 8, 9, 10)
add("rmat_growth", rmat_growth, "with recursive " + ", ".join(rounds_cte(f"t{k}", rmat_sql(k)) for k in GROWTH) + " " + " union all ".join(f"select {k}::bigint as scale, (select count(*) from t{k} where i = 0) as nodes, (select sum(deg) from t{k} where i = 0)::bigint as edges, max(i) as rounds, sum(sent)::bigint as offers from t{k}" for k in GROWTH))

# -- streaming --------------------------------------------------------------------------------------


def stream_sessions(spark, sf_dir):
    """Sessions from the stream once the watermark has passed them; the last day's stay open."""
    return jobs.run_once(jobs.session_components(jobs.event_stream(spark, sf_dir)), spark, "sessions", "complete")


def stream_incremental_cc(spark, sf_dir):
    """Edges in four batches, against the same labels as in one."""
    inc = jobs.IncrementalComponents(spark)
    e = WORKLOADS[BULK].edges(spark, sf_dir)
    for k in range(4):
        inc.process_batch(e.where(F.pmod(F.xxhash64("src", "dst"), F.lit(4)) == k), k)
    return inc.labels()


add("stream_incremental_cc", stream_incremental_cc, cc_sql(BULK))
add("stream_session_components", stream_sessions, """select user_id, min(ts) as begun, count(*) as events from (
    select *, sum(far) over (partition by user_id order by ts, event_id) as run from (
      select *, case when epoch_us(ts) - epoch_us(lag(ts) over (partition by user_id order by ts, event_id)) > 7200000000 then 1 else 0 end as far from events)) group by user_id, run""")
add("stream_tumbling_edges", lambda s, d: jobs.run_once(jobs.tumbling(jobs.event_stream(s, d)), s, "tumbling", "complete"), "select time_bucket(interval '1 day', ts, timestamp '1970-01-01') as begun, event_type, count(*) as events from events group by all")
add("stream_sliding_edges", lambda s, d: jobs.run_once(jobs.tumbling(jobs.event_stream(s, d), "2 days", "1 day"), s, "sliding", "complete"), "select begun, event_type, count(*) as events from (select time_bucket(interval '1 day', ts, timestamp '1970-01-01') - k * interval '1 day' as begun, event_type from events, (values (0), (1)) t(k)) group by all")
add("stream_dedup", lambda s, d: jobs.run_once(jobs.distinct_events(jobs.event_stream(s, d)), s, "dedup").select("event_id", "user_id"), "select event_id, user_id from events")


def stream_running_counts(spark, sf_dir):
    """Events of each user so far, by an arbitrary stateful operator over several batches."""
    labelled = jobs.event_stream(spark, sf_dir).select(F.col("user_id").alias("label"))
    return jobs.last_of_each(jobs.running_counts(labelled), spark, "running", "label", "edges")


add("stream_running_counts", stream_running_counts, "select user_id as label, count(*) as edges from events group by user_id")


def stream_follow(spark, sf_dir):
    """Components that follow a folder of edge files, a file a batch."""
    place = Workspace(spark, "follow").root
    WORKLOADS[BULK].edges(spark, sf_dir).repartition(3, "src").write.parquet(f"{place}/edges")
    stream = spark.readStream.schema("src bigint, dst bigint").option("maxFilesPerTrigger", 1).parquet(f"{place}/edges")
    inc = jobs.IncrementalComponents(spark)
    inc.follow(stream).awaitTermination()
    return inc.labels()


add("stream_follow", stream_follow, cc_sql(BULK))


def stream_pairs(spark, sf_dir):
    """A purchase within an hour after a click of the same user: two streams joined."""
    e = jobs.event_stream(spark, sf_dir)
    return jobs.run_once(jobs.followed(e.where("event_type = 'click'"), e.where("event_type = 'purchase'"), "1 hour"), spark, "pairs")


add("stream_pairs", stream_pairs, "select a.event_id as first_id, b.event_id as then_id from events a join events b on a.user_id = b.user_id and a.event_type = 'click' and b.event_type = 'purchase' and b.ts >= a.ts and epoch_us(b.ts) - epoch_us(a.ts) <= 3600000000")


def stream_late(spark, sf_dir):
    """Days that close behind the watermark; what comes for them later is dropped. The newer half of the days arrives first."""
    ev = table(spark, sf_dir, "events").select("event_id", "ts", "event_type")
    span = ev.agg(F.min(F.to_date("ts")).alias("lo"), F.max(F.to_date("ts")).alias("hi")).first()
    half = span["lo"] + (span["hi"] - span["lo"]) / 2
    ws, out = Workspace(spark, "late"), None
    for k, part in enumerate((ev.where(F.to_date("ts") >= F.lit(half)), ev.where(F.to_date("ts") < F.lit(half)))):
        part.write.parquet(f"{ws.root}/in/batch={k}")
        stream = spark.readStream.schema("event_id bigint, ts timestamp, event_type string, batch int").parquet(f"{ws.root}/in")
        out = jobs.run_once(jobs.tumbling(stream.drop("batch")), spark, "late", root=f"{ws.root}/run")
    return out


add("stream_late", stream_late, """with s as (select min(ts)::date as lo, max(ts)::date as hi, max(ts) as last from events), h as (select lo + ((hi - lo) // 2)::int as half, last from s)
    select time_bucket(interval '1 day', ts, timestamp '1970-01-01') as begun, event_type, count(*) as events from events, h where ts::date >= half group by begun, event_type, last having begun + interval '1 day' <= last - interval '1 day'""")


def stream_enriched(spark, sf_dir):
    """A stream of events joined with static labels of the gap graph."""
    labels = _labels(spark, sf_dir, "event_gap")[1].select(F.col("node").alias("event_id"), "component")
    joined = jobs.event_stream(spark, sf_dir).join(labels, "event_id").select("event_id", "component")
    return jobs.run_once(joined, spark, "enriched")


add("stream_enriched", stream_enriched, f"select node as event_id, component from ({cc_sql('event_gap')})")
