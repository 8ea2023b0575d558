"""The sweeps behind the README's tables: graph size, workers, bucket size, rounds, baselines under a limit.

``python experiments.py growth|workers|buckets|rounds|baselines``; each prints a Markdown table. Workers are the threads of one
machine here; on a cluster pass the session's own.
"""

from __future__ import annotations

import os
import subprocess
import sys

from bench import SMALL, measure
from tributary.operators.baselines import METHODS
from tributary.operators.components import connected_components
from tributary.session import local_session
from tributary.sources import generate
from tributary.sources.model import EdgeGraph

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = int(os.environ.get("BENCH_CPUS", os.cpu_count() or 4))


def _table(head: list[str], rows: list[list]) -> None:
    print("| " + " | ".join(head) + " |\n| " + " | ".join("---" for _ in head) + " |")
    for r in rows:
        print("| " + " | ".join(f"{x:,}" if isinstance(x, int) else str(x) for x in r) + " |", flush=True)


def _session(cpus: int = CPUS):
    spark = local_session(cpus)
    spark.sparkContext.setLogLevel("ERROR")
    measure(spark, SF, 10, {})
    return spark


def growth(scales=(10, 12, 14, 16, 18, 20)) -> None:
    """Time against graph size with the workers fixed, without a bucket and with the smallest."""
    spark, rows = _session(), []
    for k in scales:
        full, small = measure(spark, SF, k, {}), measure(spark, SF, k, SMALL)
        rows.append([f"rmat({k})", full["nodes"], full["edges"], full["effective"], full["solve_sec"], small["solve_sec"], full["edges_per_sec"] // CPUS, f"{full['offers'] / max(1, small['offers']):.2f}"])
    _table(["graph", "nodes", "edges", "rounds", "s full", "s bucket", "edges/s a core, full", "offers saved by the bucket, times"], rows)


def one_worker_count(cpus: int, scale: int) -> None:
    spark = _session(cpus)
    best = min((measure(spark, SF, scale, {}) for _ in range(2)), key=lambda x: x["solve_sec"])
    print(f"RESULT {best['solve_sec']} {best['lay_sec']}", flush=True)


def workers(scale: int = 18, counts=(1, 2, 4, 8)) -> None:
    """Time of one graph against the number of workers, each in a session of its own."""
    rows, first = [], None
    for n in counts:
        out = subprocess.run([sys.executable, __file__, "one", str(n), str(scale)], capture_output=True, text=True, check=True).stdout
        solve, lay = (float(x) for x in next(x for x in out.splitlines() if x.startswith("RESULT")).split()[1:])
        first = first or solve
        rows.append([n, solve, lay, f"{first / solve:.2f}"])
    _table(["workers", f"s to solve rmat({scale})", "s to lay out", "speed-up"], rows)


def buckets(graphs=("order_part", "doc_line", 14, 18), shares=(0.0001, 0.001, 0.01, 0.1, None)) -> None:
    """Time, rounds and offers against the bucket's size; phase one runs to its fixed point."""
    spark, rows = _session(), []
    for g in graphs:
        for share in shares:
            d = measure(spark, SF, g, {"bucket": share, "bucket_max_rounds": None})
            rows.append([g if isinstance(g, str) else f"rmat({g})", "100 %" if share is None else f"{100 * share:g} %", d["rounds"], d["offers"], d["updates"], d["solve_sec"]])
    _table(["graph", "bucket", "rounds", "offers", "updates", "s"], rows)


def rounds(scale: int = 18) -> None:
    """Seconds and offers round by round, without a bucket and with one."""
    spark, rows = _session(), []
    for label, options in (("100 %", {}), ("0.01 %", SMALL)):
        g = EdgeGraph.from_edges(generate.rmat(spark, scale), layout="adjacency")
        for r in connected_components(g, **options).rounds:
            rows.append([label, r["phase"], r["iteration"], r["offers"], r["updates"], f"{r['round_sec']:.2f}", f"{r['cum_sec']:.2f}"])
        g.release()
    _table(["bucket", "phase", "round", "offers", "updates", "s", "s so far"], rows)


def baselines(graphs=("order_part", "event_chain", "doc_line", "page_link", 14), timeout_sec: float = 120) -> None:
    """Every method on every graph under one limit: how it ended and how long it took."""
    spark, rows = _session(), []
    for g in graphs:
        for m in ("spread_hop", *METHODS):
            d = measure(spark, SF, g, {"method": m}, timeout_sec=timeout_sec)
            rows.append([g if isinstance(g, str) else f"rmat({g})", m, d["status"], d["rounds"], d["solve_sec"]])
            print(rows[-1], file=sys.stderr, flush=True)
    _table(["graph", "method", "status", "rounds", "s"], rows)


if __name__ == "__main__":
    if sys.argv[1] == "one":
        one_worker_count(int(sys.argv[2]), int(sys.argv[3]))
    else:
        {f.__name__: f for f in (growth, workers, buckets, rounds, baselines)}[sys.argv[1]]()
