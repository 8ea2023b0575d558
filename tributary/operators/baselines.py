"""The methods that the main one is measured against, each as rounds of DataFrame plans."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tributary.functions.columns import order_free_hash
from tributary.operators import steps
from tributary.operators.components import CCResult, Clock, RoundLimit, _Rounds
from tributary.plans.snapshot import Workspace
from tributary.sources.model import EdgeGraph




def _seen(ws: Workspace, df: DataFrame, name: str, **more: Column) -> tuple[DataFrame, int, dict]:
    out, seen = ws.cut(df, name, {"rows": F.count(F.lit(1))} | more)
    return out, seen["rows"], seen


def _result(g, ws, clock, labels: DataFrame) -> CCResult:
    """Nodes that ``labels`` does not mention are their own component."""
    every = g.nodes().join(labels, "node", "left").select("node", F.coalesce("component", "node").alias("component"))
    info = {"method": clock.method, "partitions": g.partitions, "layout": g.layout, "status": "ok", "workspace": ws.root}
    return CCResult(ws.put(every, "labels"), clock.rows, info)


def min_label_lp(g, max_rounds=None, timeout_sec=None, suppress=True, bucket=None, bucket_max_rounds="auto", bucket_exact=True, name="min_label_lp") -> CCResult:
    """Every node takes the smallest label around it until none changes."""
    run = _Rounds(g, name, "id", max_rounds, timeout_sec)

    def one(state, cut, phase):
        after = steps.spread(g, state, cut, suppress)
        counted = {"offers": F.coalesce(F.sum("sent"), F.lit(0)), "updates": F.count_if(F.col("mid") < F.col("old"))}
        after, seen = run.save(after.withColumn("label", F.col("mid")), f"state-{phase}", counted)
        return after, seen | {"spread_updates": seen["updates"], "notices": 0, "requests": 0, "replies": 0}

    return run.loop(one, bucket, bucket_max_rounds, bucket_exact)


def matrix_min(g, max_rounds=None, timeout_sec=None) -> CCResult:
    """Repeated min product of the frozen edge matrix with a dense label vector."""
    return min_label_lp(g, max_rounds, timeout_sec, suppress=False, name="matrix_min")


def bfs(g: EdgeGraph, source, max_rounds=None) -> CCResult:
    """Level by level from one node: ``labels`` has node and distance (as component)."""
    ws, clock = Workspace(g.spark, "bfs"), Clock("bfs_frontier", max_rounds, None)
    node = g.edges.schema["src"].dataType
    start = g.spark.range(1).select(F.lit(source).cast(node).alias("node"), F.lit(0).cast("bigint").alias("component"))
    seen = front = ws.put(start, "front")
    while True:
        clock.check()
        near = g.edges.join(front.select(F.col("node").alias("src")), "src").select(F.col("dst").alias("node")).distinct()
        near = near.join(seen, "node", "left_anti").withColumn("component", F.lit(len(clock.rows) + 1).cast("bigint"))
        front, rows, _ = _seen(ws, near, "front")
        clock.add(1, updates=rows)
        if not rows:
            break
        seen = seen.unionByName(front)
    return CCResult(seen, clock.rows, {"method": "bfs_frontier", "eccentricity": len(clock.rows) - 1, "status": "ok"})


#: The sequential traversal refuses graphs beyond this many directed edges.
SEQUENTIAL_EDGES = 5_000_000


def traverse(pairs) -> dict:
    """Component of every node, by breadth-first search over (a, b) pairs in one process."""
    near: dict = {}
    for a, b in pairs:
        near.setdefault(a, []).append(b)
        near.setdefault(b, []).append(a)
    found: dict = {}
    for root in sorted(near):
        if root in found:
            continue
        found[root], queue = root, [root]
        while queue:
            queue = [v for u in queue for v in near[u] if found.setdefault(v, None) is None and not found.update({v: root})]
    return found


def bfs_sequential(g, max_rounds=None, timeout_sec=None, max_edges: int = SEQUENTIAL_EDGES) -> CCResult:
    """One process visits everything; guarded by the number of edges."""
    ws, clock = Workspace(g.spark, "bfs_sequential"), Clock("bfs_sequential", max_rounds, timeout_sec)
    m = g.edges.count()
    if m > max_edges:
        raise RoundLimit(f"bfs_sequential: {m} edges exceed the guard of {max_edges}", [], "guard")
    rows = g.edges.where("src < dst").toPandas()
    found = traverse(zip(rows["src"], rows["dst"], strict=True))
    kind = g.edges.schema["src"].dataType.simpleString()
    labels = g.spark.createDataFrame([(k, v) for k, v in found.items()], f"node {kind}, component {kind}")
    clock.add(1, updates=sum(k != v for k, v in found.items()), offers=m)
    return _result(g, ws, clock, labels)


def path_doubling(g, max_rounds=None, timeout_sec=None, max_edges: int = 50_000_000) -> CCResult:
    """Joins all neighbours of each node until components are cliques, then one propagation round."""
    ws, clock = Workspace(g.spark, "path_doubling"), Clock("path_doubling", max_rounds, timeout_sec)
    low, before, _ = _seen(ws, g.edges.where("src < dst").select("src", "dst"), "edges")
    clock.rows = []
    while before:
        clock.check()
        both = low.union(low.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
        mid = both.withColumnRenamed("src", "mid")
        two = mid.withColumnRenamed("dst", "src").join(mid, "mid").where("src < dst").select("src", "dst")
        low, rows, _ = _seen(ws, low.union(two).distinct(), "edges")
        clock.add(1, edges_after=rows, updates=rows - before)
        if rows > max_edges:
            raise RoundLimit(f"path_doubling: {rows} edges exceed the guard of {max_edges}", clock.rows, "guard")
        if rows == before:
            break
        before = rows
        ws.trim(2)
    both = low.union(low.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
    labels = both.groupBy(F.col("src").alias("node")).agg(F.least(F.min("src"), F.min("dst")).alias("component"))
    return _result(g, ws, clock, labels)


def _both(pairs: DataFrame) -> DataFrame:
    return pairs.select("a", "b").union(pairs.select(F.col("b").alias("a"), F.col("a").alias("b")))


def alternating_star(g, max_rounds=None, timeout_sec=None, materialize: str = "memory", salts: int = 16) -> CCResult:
    """Large-star and small-star rounds over a rewritten pair set.

    The smallest neighbour of a hub is found in two levels over ``salts`` sub-keys. A round's plan uses the pair set many times, so
    it is cut by a snapshot every round; ``materialize='storage'`` writes the pair set between the two half-rounds as well.
    """
    if materialize not in ("memory", "storage"):
        raise ValueError("materialize must be 'memory' or 'storage'")
    ws, clock = Workspace(g.spark, "alternating_star"), Clock(f"alternating_star[{materialize}]", max_rounds, timeout_sec)
    digest = {"digest": order_free_hash("a", "b")}

    def smallest(df: DataFrame) -> DataFrame:
        part = df.groupBy("a", F.pmod(F.xxhash64("b"), F.lit(salts)).alias("salt")).agg(F.min("b").alias("lo"))
        return part.groupBy("a").agg(F.min("lo").alias("lo"))

    pairs, rows, seen = _seen(ws, g.edges.where("src < dst").select(F.col("src").alias("a"), F.col("dst").alias("b")), "pairs", **digest)
    clock.begun = clock.last
    last = (rows, seen["digest"])
    while rows:
        clock.check()
        both = _both(pairs)
        lo = smallest(both).select("a", F.least("a", "lo").alias("lo"))
        large = both.where("b > a").join(lo, "a").where("b <> lo").select(F.col("b").alias("a"), F.col("lo").alias("b")).distinct()
        if materialize == "storage":
            large = ws.put(large, "large")
        down = large.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
        lo = smallest(down)
        ties = down.join(lo, "a").select(F.col("b").alias("a"), F.col("lo").alias("b")).union(lo.select("a", F.col("lo").alias("b")))
        pairs, rows, seen = _seen(ws, ties.where("a <> b").distinct(), "pairs", **digest)
        same = last == (rows, seen["digest"])
        clock.add(1, edges_after=rows, updates=0 if same else rows)
        if same:
            break
        last = (rows, seen["digest"])
        ws.trim(2)
    return _result(g, ws, clock, pairs.select(F.col("a").alias("node"), F.col("b").alias("component")))


def pair_relay(g, max_rounds=None, timeout_sec=None) -> CCResult:
    """Keys with a smaller neighbour relay it to all their neighbours, until nothing new is told."""
    ws, clock = Workspace(g.spark, "pair_relay"), Clock("pair_relay", max_rounds, timeout_sec)
    pairs, rows, _ = _seen(ws, g.edges.where("src < dst").select(F.col("dst").alias("a"), F.col("src").alias("b")), "pairs")
    while rows:
        clock.check()
        both = _both(pairs).distinct()
        lo = both.groupBy("a").agg(F.min("b").alias("lo")).where("lo < a")
        told = both.join(lo, "a").where("b <> lo").select(F.col("b").alias("a"), F.col("lo").alias("b"), F.lit(1).alias("fresh"))
        kept = lo.select("a", F.col("lo").alias("b"), F.lit(0).alias("fresh"))
        merged = told.unionByName(kept).groupBy("a", "b").agg(F.sum("fresh").alias("fresh"))
        pairs, rows, seen = _seen(ws, merged, "pairs", fresh=F.coalesce(F.sum("fresh"), F.lit(0)))
        clock.add(1, edges_after=rows, updates=seen["fresh"])
        if not seen["fresh"]:
            break
        ws.trim(2)
    return _result(g, ws, clock, pairs.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("component")))


def seed_prune(g, max_rounds=None, timeout_sec=None) -> CCResult:
    """Nodes that nobody chose as smallest leave the graph and hang below their smallest candidate."""
    ws, clock = Workspace(g.spark, "seed_prune"), Clock("seed_prune", max_rounds, timeout_sec)
    near, rows, _ = _seen(ws, g.edges.select(F.col("src").alias("a"), F.col("dst").alias("b")), "adjacency")
    tree = []
    while rows:
        clock.check()
        lo = near.groupBy("a").agg(F.min("b").alias("lo")).select("a", F.least("a", "lo").alias("lo"))
        near_lo = near.join(lo, "a").select(F.col("b").alias("x"), F.col("lo").alias("c"))
        cands = ws.put(near_lo.union(lo.select(F.col("a").alias("x"), F.col("lo").alias("c"))).distinct(), "candidates")
        tops = cands.groupBy("x").agg(F.min("c").alias("top"), F.max((F.col("c") == F.col("x")).cast("int")).alias("own"))
        tops = ws.put(tops, "tops")
        wire = cands.join(tops.select("x", "top"), "x").where("c <> top").select(F.col("c").alias("a"), F.col("top").alias("b"))
        near, rows, _ = _seen(ws, _both(wire).distinct(), "adjacency")
        left = tops.where("own = 0").select(F.col("x").alias("node"), F.col("top").alias("parent"))
        seeds = tops.where("own = 1").join(near.select(F.col("a").alias("x")).distinct(), "x", "left_anti").select(F.col("x").alias("node"), F.col("x").alias("parent"))
        grown, hung, _ = _seen(ws, left.unionByName(seeds), "tree")
        tree.append(grown)
        clock.add(1, edges_after=rows, updates=hung)
    if not tree:
        return _result(g, ws, clock, g.edges.select(F.col("src").alias("node"), F.col("src").alias("component")).limit(0))
    whole = tree[0]
    for t in tree[1:]:
        whole = whole.unionByName(t)
    rooted, moved = ws.put(whole, "rooted"), 1
    while moved:
        up = rooted.select(F.col("node").alias("parent"), F.col("parent").alias("above"))
        jumped = rooted.join(up, "parent", "left").select("node", F.coalesce("above", "parent").alias("parent"), F.col("parent").alias("was"))
        jumped, seen = ws.cut(jumped, "rooted", {"moved": F.count_if(F.col("parent") != F.col("was"))})
        rooted, moved = jumped.drop("was"), seen["moved"]
        clock.add(2, updates=moved)
    return _result(g, ws, clock, rooted.withColumnRenamed("parent", "component"))


def cluster_to_min(g, max_rounds=None, timeout_sec=None) -> CCResult:
    """Clusters of members: all go to the smallest member, the smallest goes to all."""
    ws, clock = Workspace(g.spark, "cluster_to_min"), Clock("cluster_to_min", max_rounds, timeout_sec)
    digest = {"digest": order_free_hash("node", "member")}
    self_rows = g.nodes().select("node", F.col("node").alias("member"))
    rows_df, rows, seen = _seen(ws, g.edges.select(F.col("src").alias("node"), F.col("dst").alias("member")).unionByName(self_rows), "clusters", **digest)
    last = (rows, seen["digest"])
    while rows:
        clock.check()
        lo = rows_df.groupBy("node").agg(F.min("member").alias("lo"))
        told = rows_df.join(lo, "node")
        sent = told.select(F.col("lo").alias("node"), "member").union(told.select(F.col("member").alias("node"), F.col("lo").alias("member"))).distinct()
        rows_df, rows, seen = _seen(ws, sent, "clusters", **digest)
        same = last == (rows, seen["digest"])
        clock.add(1, edges_after=rows, updates=0 if same else rows)
        if same:
            break
        last = (rows, seen["digest"])
        ws.trim(2)
    return _result(g, ws, clock, rows_df.groupBy("node").agg(F.min("member").alias("component")))


METHODS = {
    "min_label_lp": min_label_lp,
    "matrix_min": matrix_min,
    "bfs_sequential": bfs_sequential,
    "path_doubling": path_doubling,
    "alternating_star": alternating_star,
    "pair_relay": pair_relay,
    "seed_prune": seed_prune,
    "cluster_to_min": cluster_to_min,
}
