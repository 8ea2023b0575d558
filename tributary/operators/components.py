"""Connected components: the main method, its options and the loop that drives it."""

from __future__ import annotations

import json
import math
import time
from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tributary.operators import steps
from tributary.operators.requests import AUTO_FROM, MODES, answer_aggregated, answer_heavy, heavy_targets, replies_sent
from tributary.plans.snapshot import Workspace, exists, listing
from tributary.session import message_settings
from tributary.sources.model import EdgeGraph

TRACE = "method string, phase int, iteration int, offers bigint, notices bigint, requests bigint, replies bigint, updates bigint, spread_updates bigint, edges_after bigint, round_sec double, cum_sec double"


#: Up to this many smallest labels the cut of a bucket is found by one bounded sort; beyond, between quantiles.
EXACT_CUT = 1_000_000


class RoundLimit(RuntimeError):
    """A limit came first; ``status`` says which (``rounds``, ``timeout`` or ``guard``), ``trace`` holds the rounds so far."""

    def __init__(self, what: str, trace: list[dict], status: str = "rounds"):
        super().__init__(what)
        self.trace, self.status = trace, status


@dataclass
class CCResult:
    """``labels`` (node, component), one ``rounds`` entry a round, and facts about the run."""

    labels: DataFrame
    rounds: list[dict] = field(default_factory=list)
    info: dict = field(default_factory=dict)

    @property
    def trace(self) -> DataFrame:
        names = [c.split()[0] for c in TRACE.split(", ")]
        return self.labels.sparkSession.createDataFrame([tuple(r.get(n) for n in names) for r in self.rounds], TRACE)

    def close(self) -> None:
        """Delete the snapshots behind ``labels``, which nobody may read any more."""
        for ws in self.info.get("held", ()):
            ws.trim(0)

    @property
    def rounds_executed(self) -> int:
        return len(self.rounds)

    @property
    def rounds_effective(self) -> int:
        """Rounds that changed something; the confirming round does not count."""
        return sum(1 for r in self.rounds if r.get("updates"))


class Clock:
    """Collects the trace and enforces the limits."""

    def __init__(self, method: str, max_rounds: int | None, timeout_sec: float | None):
        self.method, self.max_rounds, self.timeout = method, max_rounds, timeout_sec
        self.begun = self.last = time.monotonic()
        self.rows: list[dict] = []

    def add(self, phase: int, **measures) -> dict:
        now = time.monotonic()
        row = {"method": self.method, "phase": phase, "iteration": len(self.rows) + 1, "round_sec": now - self.last, "cum_sec": now - self.begun} | measures
        self.last = now
        self.rows.append(row)
        return row

    def check(self) -> None:
        if self.max_rounds is not None and len(self.rows) >= self.max_rounds:
            raise RoundLimit(f"{self.method}: no fixed point after {len(self.rows)} rounds", self.rows, "rounds")
        if self.timeout is not None and time.monotonic() - self.begun > self.timeout:
            raise RoundLimit(f"{self.method}: timeout after {len(self.rows)} rounds", self.rows, "timeout")


def cut_value(state: DataFrame, bucket: float | int | None, n: int, exact: bool = True, most: int = EXACT_CUT) -> Column | None:
    """The k-th smallest first label as a literal; a fraction below 1 is taken of the n nodes.

    Labels that nodes begin with are what counts, so that a resumed run cuts where the first one did. ``exact=False`` takes
    the cut from the quantile sketch, since any cut is safe; so do whole-number and degree labels beyond ``most`` of them,
    unless ``exact`` holds: then the sketch narrows the range until one bounded sort can finish it.
    """
    if bucket is None:
        return None
    k = max(1, math.ceil(bucket * n)) if isinstance(bucket, float) else int(bucket)
    if k >= n:
        return None
    degrees = steps.by_degree(state)
    first = state.select(F.struct((-F.col("deg")).alias("neg_degree"), F.col("node").alias("id")).alias("label") if degrees else F.col("node").alias("label"))
    number = F.col("label.neg_degree") if degrees else F.col("label")
    plain = isinstance(state.schema["node"].dataType, T.NumericType)
    if not exact and (degrees or plain):
        value = first.agg(F.percentile_approx(number, k / n, 10_000)).first()[0]
        return F.struct(F.lit(value).alias("neg_degree"), F.lit(None).cast(state.schema["node"].dataType).alias("id")) if degrees else F.lit(value)
    while k > most and (degrees or plain):
        # everything below the lower quantile is counted and left out
        share = max(0.0, k / n - 0.001)
        low = first.agg(F.percentile_approx(number, share, 10_000)).first()[0]
        below = first.where(number < F.lit(low)).count()
        if not 0 < below < k:
            break
        first, k, n = first.where(number >= F.lit(low)), k - below, n - below
    value = first.orderBy("label").limit(k).agg(F.max("label").alias("cut")).first()[0]
    if degrees:
        return F.struct(F.lit(value[0]).cast("bigint").alias("neg_degree"), F.lit(value[1]).alias("id"))
    if isinstance(value, tuple):
        fields = first.schema["label"].dataType.fields
        return F.struct(*[F.lit(v).cast(f.dataType).alias(f.name) for v, f in zip(value, fields, strict=True)])
    return F.lit(value)


#: Options of the main method alone, with the values that leave them off.
OWN = {"jump_via": "previous", "jump_scope": "all", "order_by": "id", "request_mode": "auto", "heavy_k": 64, "checkpoint_dir": None, "resume": False, "auto_from": AUTO_FROM, "request_parts": None, "request_deal": "hash"}


def connected_components(
    g: EdgeGraph,
    method: str = "spread_hop",
    *,
    suppress: bool = True,
    bucket: float | int | None = None,
    bucket_max_rounds: int | str | None = "auto",
    bucket_exact: bool = True,
    jump_via: str = "previous",
    jump_scope: str = "all",
    order_by: str = "id",
    request_mode: str = "auto",
    heavy_k: int = 64,
    auto_from: int = AUTO_FROM,
    request_parts: int | None = None,
    request_deal: str = "hash",
    max_rounds: int | None = None,
    timeout_sec: float | None = None,
    checkpoint_dir: str | None = None,
    resume: bool = False,
    codec: str | None = None,
    **extra,
) -> CCResult:
    """Label every node with the smallest node id of its component.

    ``method`` is ``spread_hop`` or one of the baselines (see ``baselines.METHODS``).
    An empty graph gives an empty result. Edges are never rewritten or shuffled again by
    ``spread_hop``, ``min_label_lp`` and ``matrix_min``; only the node state moves. Options that a
    method does not have are an error.

    With ``bucket`` the rounds of phase one let only the smallest labels spread, for at most
    ``bucket_max_rounds`` rounds (``auto``: the logarithm of the node count, ``None``: to its
    fixed point); phase two goes on from there without the restriction. ``request_mode='auto'`` looks for heavy
    parents above ``auto_from`` nodes. Requests fold over ``request_parts`` logical partitions (as many as the edges have).
    ``codec`` compresses the state's snapshots.
    """
    if method != "spread_hop":
        return _baseline(g, method, locals(), extra)
    if extra:
        raise TypeError(f"spread_hop has no option {', '.join(sorted(extra))}")
    if request_mode not in MODES:
        raise ValueError(f"request_mode must be one of {MODES}")
    run = _Rounds(g, "spread_hop", order_by, max_rounds, timeout_sec, checkpoint_dir, resume, codec)
    parts = request_parts or max(1, g.partitions)

    def both(state: DataFrame, cut: Column | None, phase: int) -> tuple[DataFrame, dict]:
        # both supersteps read it: kept by the executors for the round, made again from the last snapshot if they are lost
        mid = steps.spread(g, state, cut, suppress).persist(StorageLevel.MEMORY_AND_DISK)
        mode = request_mode if request_mode != "auto" else ("heavy" if run.n > auto_from else "plain")
        answer, heavy = None, None
        if mode == "aggregate":
            answer = answer_aggregated(parts, request_deal)
        elif mode == "heavy":
            heavy = run.side.put(heavy_targets(mid, heavy_k, parts, deal=request_deal), "heavy")
            answer = answer_heavy(heavy)
        closed = steps.hop(mid, jump_via, jump_scope, answer, g.message_parts)
        counted = {
            "offers": F.coalesce(F.sum("sent"), F.lit(0)),
            "moved": F.count_if(F.col("mid") < F.col("old")),
            "updates": F.count_if(F.col("label") < F.col("old")),
        }
        closed, seen = run.save(closed, f"state-{phase}", counted)
        asks = run.n if jump_scope == "all" else seen["moved"]
        replies = asks if mode == "plain" else replies_sent(mid, heavy, parts, jump_scope, request_deal, asks)
        run.side.trim(0)
        mid.unpersist()
        measures = {"offers": seen["offers"], "notices": seen["moved"], "requests": asks, "replies": replies, "updates": seen["updates"], "spread_updates": seen["moved"]}
        return closed, measures

    return run.loop(both, bucket, bucket_max_rounds, bucket_exact)


def _baseline(g: EdgeGraph, method: str, given: dict, extra: dict) -> CCResult:
    from tributary.operators.baselines import METHODS

    if method not in METHODS:
        raise ValueError(f"unknown method {method!r}; known: spread_hop, {', '.join(METHODS)}")
    propagation = {"suppress": True, "bucket": None, "bucket_max_rounds": "auto", "bucket_exact": True}
    spare = OWN if method == "min_label_lp" else OWN | propagation
    unused = [name for name, off in spare.items() if given[name] != off]
    if unused or given["codec"] is not None:
        raise TypeError(f"{method} has no option {', '.join(unused or ['codec'])}")
    passed = {"max_rounds": given["max_rounds"], "timeout_sec": given["timeout_sec"]} | extra
    if method == "min_label_lp":
        passed |= {name: given[name] for name in propagation}
    return METHODS[method](g, **passed)


def attempt(g: EdgeGraph, method: str = "spread_hop", **options) -> dict:
    """One row of a comparison under limits: ``status`` is ``ok``, ``timeout``, ``guard`` or ``rounds``; ``result`` is there if it is ``ok``."""
    try:
        r = connected_components(g, method, **options)
    except RoundLimit as stop:
        return {"method": method, "status": stop.status, "rounds": len(stop.trace), "result": None}
    return {"method": method, "status": "ok", "rounds": r.rounds_executed, "result": r}


class _Rounds:
    """Drives a state from round to round: two phases, snapshots, resume, limits."""

    def __init__(self, g, method, order_by, max_rounds, timeout_sec, checkpoint_dir=None, resume=False, codec=None):
        self.g, self.method, self.codec = g, method, codec
        self.ws = Workspace(g.spark, method, checkpoint_dir, codec)
        self.side = Workspace(g.spark, f"{method}-side", codec=codec)
        self.manual = checkpoint_dir
        self.clock = Clock(method, max_rounds, timeout_sec)
        self.phase_from, state = 1, None
        if resume:
            if checkpoint_dir is None:
                raise ValueError("resume needs a checkpoint_dir")
            state = self._restore(checkpoint_dir)
        if state is None:
            state, seen = self.save(steps.initial_state(g, order_by), "state-0", {"n": F.count(F.lit(1))})
            self.n = seen["n"]
        else:
            self.n = state.count()
        self.state = state

    def _restore(self, root: str) -> DataFrame | None:
        """The newest snapshot that was written to its end."""
        spark = self.g.spark
        names = [x for x in listing(spark, root) if "-state-" in x and exists(spark, f"{root}/{x}/_SUCCESS")]
        if not names:
            return None
        self.ws._serial = int(names[-1].split("-")[0])
        self.phase_from = max(1, int(names[-1].rsplit("-", 1)[1]))
        return spark.read.parquet(f"{root}/{names[-1]}").select("node", "label", "announced", "deg")

    def save(self, state: DataFrame, name: str, observe: dict) -> tuple[DataFrame, dict]:
        """The state's snapshot, dealt by node like the edges by source, so that a round shuffles neither."""
        p = max(1, self.g.partitions)
        if name == "state-0":
            state = state.repartition(p, "node")
        out, seen = self.ws.cut(state, name, observe, p, ["node"])
        return out.select("node", "label", "announced", "deg"), seen

    def loop(self, one_round: Callable, bucket, bucket_max_rounds, bucket_exact=True) -> CCResult:
        cap = max(1, math.ceil(math.log2(max(2, self.n)))) if bucket_max_rounds == "auto" else bucket_max_rounds
        state, phases = self.state, []
        if bucket is not None and self.phase_from == 1:
            cut = cut_value(state, bucket, self.n, bucket_exact)
            if cut is not None:
                phases.append((1, cut, cap))
        phases.append((2 if phases or self.phase_from == 2 else 1, None, None))
        for phase, cut, most in phases:
            done = 0
            while self.n:
                self.clock.check()
                state, measures = one_round(state, cut, phase)
                self.clock.add(phase, **measures)
                done += 1
                if self.manual is None:
                    self.ws.trim(2)
                if not measures["updates"] or most is not None and done >= most:
                    break
        return self.finish(state)

    def finish(self, state: DataFrame) -> CCResult:
        if steps.by_degree(state):
            rows = state.select("node", F.col("label.id").alias("root"))
            least = rows.groupBy("root").agg(F.min("node").alias("component"))
            labels = rows.join(least, "root").select("node", "component")
        else:
            labels = state.select("node", F.col("label").alias("component"))
        bound = 4 * math.ceil(math.log2(max(2, self.n))) + 4
        info = {"method": self.method, "nodes": self.n, "partitions": self.g.partitions, "layout": self.g.layout, "status": "ok", "within_log_envelope": len(self.clock.rows) <= bound, "workspace": self.ws.root, "codec": self.codec, "messages": message_settings(self.g.spark), "memory": self.g.spark.sparkContext.getConf().get("spark.executor.memory", "1g"), "held": (self.ws, self.side)}
        return CCResult(labels, self.clock.rows, info)


def trace_json(result: CCResult) -> str:
    """The run's facts and rounds as one JSON line, for reports."""
    return json.dumps({"info": {k: v for k, v in result.info.items() if k != "held"}, "rounds": result.rounds})
