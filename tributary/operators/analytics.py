"""What users ask once components are known."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from tributary.sources.model import EdgeGraph


def component_sizes(labels: DataFrame) -> DataFrame:
    return labels.groupBy("component").agg(F.count(F.lit(1)).alias("size"))


def size_histogram(labels: DataFrame) -> DataFrame:
    return component_sizes(labels).groupBy("size").agg(F.count(F.lit(1)).alias("components"))


def top_components(labels: DataFrame, k: int = 10) -> DataFrame:
    return component_sizes(labels).orderBy(F.desc("size"), "component").limit(k)


def giant_share(labels: DataFrame) -> DataFrame:
    sizes = component_sizes(labels)
    return sizes.agg(F.max("size").alias("largest"), F.sum("size").alias("nodes"), F.round(F.max("size") / F.sum("size"), 6).alias("share"))


def singletons(labels: DataFrame) -> DataFrame:
    return component_sizes(labels).where("size = 1").select(F.col("component").alias("node"))


def same_component(labels: DataFrame, pairs: DataFrame) -> DataFrame:
    """``a, b, same`` for pairs of nodes; unknown nodes are in no component."""
    one = pairs.join(labels.select(F.col("node").alias("a"), F.col("component").alias("ca")), "a", "left")
    two = one.join(labels.select(F.col("node").alias("b"), F.col("component").alias("cb")), "b", "left")
    return two.select("a", "b", F.coalesce(F.col("ca") == F.col("cb"), F.lit(False)).alias("same"))


def nodes_of(labels: DataFrame, node) -> DataFrame:
    """All nodes in the component of one node."""
    mine = labels.where(F.col("node") == F.lit(node)).select("component")
    return labels.join(F.broadcast(mine), "component").select("node")


def aggregate_by_component(labels: DataFrame, df: DataFrame, key: Column, *aggs: Column) -> DataFrame:
    return df.withColumn("node", key).join(labels, "node").groupBy("component").agg(*aggs)


def representatives(labels: DataFrame, df: DataFrame, key: str, order: Column | str) -> DataFrame:
    """For each component the row of ``df`` that is first by ``order`` (ties by key)."""
    first = W.partitionBy("component").orderBy(order, key)
    rows = df.join(labels.select(F.col("node").alias(key), "component"), key)
    return rows.withColumn("at", F.row_number().over(first)).where("at = 1").drop("at")


def quotient(g: EdgeGraph, labels: DataFrame) -> EdgeGraph:
    """The graph with each label's nodes merged into one."""
    a = labels.select(F.col("node").alias("src"), F.col("component").alias("a"))
    b = labels.select(F.col("node").alias("dst"), F.col("component").alias("b"))
    both = g.edges.join(a, "src").join(b, "dst").select(F.col("a").alias("src"), F.col("b").alias("dst"))
    return EdgeGraph.from_edges(both, nodes=labels.select(F.col("component").alias("node")))


def cross_edges(g: EdgeGraph, labels: DataFrame) -> DataFrame:
    """One row: undirected edges inside and across labels."""
    a = labels.select(F.col("node").alias("src"), F.col("component").alias("a"))
    b = labels.select(F.col("node").alias("dst"), F.col("component").alias("b"))
    both = g.edges.where("src < dst").join(a, "src").join(b, "dst")
    return both.agg(F.count_if(F.col("a") == F.col("b")).alias("inside"), F.count_if(F.col("a") != F.col("b")).alias("across"))


def edges_by_component(g: EdgeGraph, labels: DataFrame) -> DataFrame:
    inside = g.edges.where("src < dst").join(labels.select(F.col("node").alias("src"), "component"), "src")
    return inside.groupBy("component").agg(F.count(F.lit(1)).alias("edges"))


def diff_labelings(a: DataFrame, b: DataFrame) -> DataFrame:
    """Nodes whose label differs or that one side lacks: ``node, left_label, right_label``."""
    both = a.select("node", F.col("component").alias("left_label")).join(b.select("node", F.col("component").alias("right_label")), "node", "full")
    return both.where(~F.col("left_label").eqNullSafe(F.col("right_label")))
