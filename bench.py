"""Headline queries at ``$BENCH_SF_DIR`` on ``local[$BENCH_CPUS]``; prints one JSON line.

``value`` is the total of the queries' seconds. ``details`` has rounds, offers and updates for each
graph and method, which compare with published counts where seconds do not, and for the generated graphs edges a second.
``experiments.py`` has the sweeps over workers, bucket sizes and baselines.
"""

from __future__ import annotations

import json
import os
import sys
import time

os.environ["PYTHONPATH"] = os.pathsep.join([os.path.dirname(os.path.abspath(__file__)), os.environ.get("PYTHONPATH", "")])
sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

from tributary.operators.components import attempt  # noqa: E402
from tributary.session import local_session  # noqa: E402
from tributary.sources import generate  # noqa: E402
from tributary.sources.model import EdgeGraph  # noqa: E402
from tributary.sources.workloads import workload  # noqa: E402

SMALL = {"bucket": 0.0001, "bucket_max_rounds": None}
#: (key, graph, options); rmat graphs are named by scale, which grows fourfold from one to the next.
RUNS = [
    ("spread_hop_order_part", "order_part", {}),
    ("spread_hop_bucket_order_part", "order_part", SMALL),
    ("spread_hop_degree_order_part", "order_part", {"order_by": "degree"}),
    ("lp_order_part", "order_part", {"method": "min_label_lp"}),
    ("spread_hop_event_chain", "event_chain", {}),
    ("spread_hop_order_part_bulk", "order_part_bulk", {}),
    ("alternating_star_order_part_bulk", "order_part_bulk", {"method": "alternating_star"}),
    ("pair_relay_order_part_bulk", "order_part_bulk", {"method": "pair_relay"}),
    ("seed_prune_order_part_bulk", "order_part_bulk", {"method": "seed_prune"}),
    ("cluster_to_min_order_part_bulk", "order_part_bulk", {"method": "cluster_to_min"}),
    ("spread_hop_doc_line", "doc_line", {}),
    ("spread_hop_rmat14", 14, {}),
    ("spread_hop_bucket_rmat14", 14, SMALL),
    ("spread_hop_rmat16", 16, {}),
    ("spread_hop_rmat18", 18, {}),
    ("spread_hop_bucket_rmat18", 18, SMALL),
    ("spread_hop_rmat20", 20, {}),
]


def measure(spark, sf_dir: str, graph, options: dict, layout: str = "adjacency", timeout_sec: float = 300) -> dict:
    """Seconds to lay a graph out and to solve it, and what the rounds counted."""
    began = time.time()
    if isinstance(graph, int):
        g = EdgeGraph.from_edges(generate.rmat(spark, graph), layout=layout)
    else:
        g = workload(spark, sf_dir, graph, layout)
    laid = time.time()
    a = attempt(g, timeout_sec=timeout_sec, **options)
    r = a["result"]
    n = r.labels.count() if r else None
    done = time.time()
    g.release()
    m = g.info["edges"]
    rounds = r.rounds if r else []
    return {
        "status": a["status"], "nodes": n, "edges": m, "rounds": a["rounds"], "effective": r.rounds_effective if r else None, "offers": sum(x.get("offers") or 0 for x in rounds),
        "updates": sum(x.get("updates") or 0 for x in rounds), "lay_sec": round(laid - began, 2), "solve_sec": round(done - laid, 2), "edges_per_sec": round(m / max(1e-9, done - laid)),
        "sec": round(done - began, 2),
    }


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    spark = local_session(int(os.environ.get("BENCH_CPUS", os.cpu_count() or 4)))
    spark.sparkContext.setLogLevel("ERROR")
    # code is loaded and compiled once for all runs
    measure(spark, sf_dir, "order_part_bulk", {})
    measure(spark, sf_dir, "order_part", {})
    details = {key: measure(spark, sf_dir, graph, options) for key, graph, options in RUNS}
    queries = {key: d.pop("sec") for key, d in details.items()}
    print(json.dumps({"metric": "connected_components_total", "value": round(sum(queries.values()), 2), "unit": "sec", "queries": queries, "sf": sf_dir, "details": details}))


if __name__ == "__main__":
    main()
