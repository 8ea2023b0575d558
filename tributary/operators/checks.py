"""Whether labels are right, and what the parent graph looks like on the way."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tributary.plans.snapshot import Workspace
from tributary.sources.model import EdgeGraph


def same_partition(a: DataFrame, b: DataFrame) -> bool:
    """Two labelings group the same nodes alike: labels correspond one to one."""
    both = a.select("node", F.col("component").alias("x")).join(b.select("node", F.col("component").alias("y")), "node", "full")
    odd = both.where("x is null or y is null").limit(1)
    many_y = both.groupBy("x").agg(F.min("y").alias("lo"), F.max("y").alias("hi")).where("lo <> hi").select(F.col("x").alias("bad"))
    many_x = both.groupBy("y").agg(F.min("x").alias("lo"), F.max("x").alias("hi")).where("lo <> hi").select(F.col("y").alias("bad"))
    return odd.isEmpty() and many_y.isEmpty() and many_x.isEmpty()


def is_star(labels: DataFrame) -> bool:
    """Every node's component is its own component."""
    root = labels.select(F.col("node").alias("component"), F.col("component").alias("above"))
    return labels.join(root, "component", "left").where("above is null or above <> component").isEmpty()


def check_against_edges(g: EdgeGraph, labels: DataFrame) -> bool:
    """No edge crosses components, and each component holds exactly one node that labels itself."""
    own = labels.select(F.col("node").alias("src"), F.col("component").alias("a"))
    other = labels.select(F.col("node").alias("dst"), F.col("component").alias("b"))
    crossing = g.edges.join(own, "src").join(other, "dst").where("a <> b")
    roots = labels.groupBy("component").agg(F.count_if(F.col("node") == F.col("component")).alias("roots")).where("roots <> 1")
    return crossing.isEmpty() and roots.isEmpty()


def parent_graph_stats(state: DataFrame, label: str = "label") -> dict:
    """Trees, height, whether it is a forest and whether it is a star, by pointer doubling.

    ``depth`` doubles each round, so the rounds are bounded by the logarithm of the height.
    """
    ws = Workspace(state.sparkSession, "parents")
    at = state.select("node", F.col(label).alias("up"), (F.col(label) != F.col("node")).cast("bigint").alias("depth"))
    falling = state.where(F.col(label) > F.col("node")).isEmpty()
    at = ws.put(at, "depth")
    for _ in range(64):
        above = at.select(F.col("node").alias("up"), F.col("up").alias("next"), F.col("depth").alias("more"))
        at, seen = ws.cut(at.join(above, "up").select("node", F.col("next").alias("up"), (F.col("depth") + F.col("more")).alias("depth"), F.col("more")), "depth", {"moved": F.count_if(F.col("more") > 0), "height": F.max("depth")})
        at = at.drop("more")
        if not seen["moved"]:
            break
        ws.trim(1)
    height, trees = seen["height"] or 0, at.select("up").distinct().count()
    ws.trim(0)
    return {"trees": trees, "height": height, "forest": falling, "star": height <= 1}


def graph_stats(g: EdgeGraph) -> DataFrame:
    """One row: nodes, edges in both directions, largest and mean degree, isolated nodes."""
    d = g.degrees()
    return d.agg(
        F.count(F.lit(1)).alias("nodes"),
        F.coalesce(F.sum("deg"), F.lit(0)).alias("edges"),
        F.coalesce(F.max("deg"), F.lit(0)).alias("max_degree"),
        F.round(F.avg("deg"), 6).alias("avg_degree"),
        F.count_if(F.col("deg") == 0).alias("isolated"),
    )
