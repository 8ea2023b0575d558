"""The two supersteps over the node state.

State rows are ``node, label, announced, deg``: the current label, the label the
node last offered to its neighbours (null: none yet) and its degree. Labels are
node ids, or ``struct<neg_degree, id>`` where labels follow degrees.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tributary.sources.model import EdgeGraph


def by_degree(df: DataFrame, column: str = "label") -> bool:
    kind = df.schema[column].dataType
    return isinstance(kind, T.StructType) and kind.fieldNames() == ["neg_degree", "id"]


def pointee(df: DataFrame, column: str) -> Column:
    """The node that a label names."""
    return F.col(f"{column}.id") if by_degree(df, column) else F.col(column)


def initial_state(g: EdgeGraph, order_by: str = "id") -> DataFrame:
    """Every node labelled with itself; with ``order_by='degree'`` hubs hold the smallest labels."""
    if order_by not in ("id", "degree"):
        raise ValueError("order_by must be 'id' or 'degree'")
    d = g.degrees()
    label = F.col("node") if order_by == "id" else F.struct((-F.col("deg")).alias("neg_degree"), F.col("node").alias("id"))
    state = d.select("node", label.alias("label"), "deg")
    return state.withColumn("announced", F.lit(None).cast(state.schema["label"].dataType)).select("node", "label", "announced", "deg")


def frontier(suppress: bool = True, cut: Column | None = None) -> Column:
    """Which nodes offer their label: those that fell below what they last offered, inside the bucket."""
    going = (F.col("announced").isNull() | (F.col("label") < F.col("announced"))) if suppress else F.lit(True)
    return going if cut is None else going & (F.col("label") <= cut)


def dealt(df: DataFrame, key: str, parts: int | None) -> DataFrame:
    """Messages dealt by ``key`` over so many partitions as they are; without ``parts`` they fold first, into the session's."""
    return df.repartition(parts, key) if parts else df


def offers_of(g: EdgeGraph, active: DataFrame) -> DataFrame:
    """Smallest label offered to each neighbour; where there are many, offers fold per target before they are shuffled.

    The edges, or their arrays, are scanned where they lie; the state of the sources, which fits in memory by
    partition, is what they are matched with. Where hubs are dealt over salts, only their own state rows are repeated.
    """
    sent = active.select(F.col("node").alias("src"), "label", *(["deg"] if g.hubs else []))
    keys = ["src"]
    if g.hubs:
        every = F.when(F.col("deg") > g.hubs[0], F.sequence(F.lit(0), F.lit(g.hubs[1] - 1))).otherwise(F.array(F.lit(0)))
        sent, keys = sent.select("src", "label", F.explode(every).alias("salt")), ["src", "salt"]
    sent = sent.hint("shuffle_hash")
    if g.arrays is not None:
        told = g.arrays.join(sent, keys).select("label", F.explode("near").alias("target"))
    else:
        told = g.edges.join(sent, keys).select("label", F.col("dst").alias("target"))
    return dealt(told, "target", g.message_parts).groupBy("target").agg(F.min("label").alias("offer"))


def spread(g: EdgeGraph, state: DataFrame, cut: Column | None = None, suppress: bool = True) -> DataFrame:
    """Superstep one: ``node, old, mid, announced, deg, sent``."""
    going = frontier(suppress, cut)
    offers = offers_of(g, state.where(going))
    met = state.join(offers.hint("shuffle_hash"), F.col("node") == F.col("target"), "left")
    return met.select(
        "node",
        F.col("label").alias("old"),
        F.least("label", "offer").alias("mid"),
        F.when(going, F.col("label")).otherwise(F.col("announced")).alias("announced"),
        "deg",
        F.when(going, F.col("deg")).otherwise(F.lit(0)).alias("sent"),
    )


def hop_notice(mid: DataFrame) -> DataFrame:
    """``target, notice``: what nodes that fell tell their old parents; folded with the replies."""
    return mid.where("mid < old").select(pointee(mid, "old").alias("target"), F.col("mid").alias("notice"))


def reply_table(mid: DataFrame, via: str = "previous") -> DataFrame:
    """What a node answers to its children: its label before, or after, the spread."""
    if via not in ("previous", "current"):
        raise ValueError("jump_via must be 'previous' or 'current'")
    return mid.select(F.col("node").alias("parent"), F.col("old" if via == "previous" else "mid").alias("reply"))


def asks_of(mid: DataFrame, scope: str = "all") -> DataFrame:
    """``node, mid, parent``: who asks whom."""
    if scope not in ("all", "changed"):
        raise ValueError("jump_scope must be 'all' or 'changed'")
    asking = mid if scope == "all" else mid.where("mid < old")
    return asking.select("node", "mid", pointee(asking, "mid").alias("parent"))


def answer_plainly(asks: DataFrame, replies: DataFrame) -> DataFrame:
    """Every node asks its parent; roots need not ask themselves."""
    return asks.where("parent <> node").join(replies.hint("shuffle_hash"), "parent").select("node", "mid", "reply")


def hop_jump(mid: DataFrame, via: str = "previous", scope: str = "all", answer=None, parts: int | None = None) -> DataFrame:
    """``node, reply`` where the parent's label is below the node's own.

    ``answer`` brings requests (node, mid, parent) and replies together; the request modes supply their own.
    """
    if answer is None:
        return answer_plainly(dealt(asks_of(mid, scope).where("parent <> node"), "parent", parts), reply_table(mid, via)).where("reply < mid").select("node", "reply")
    return answer(asks_of(mid, scope), reply_table(mid, via)).where("reply < mid").select("node", "reply")


def hop(mid: DataFrame, via: str = "previous", scope: str = "all", answer=None, parts: int | None = None) -> DataFrame:
    """Superstep two: ``node, old, mid, label, announced, deg, sent``.

    Replies and notices cross one shuffle together, folded by their target; nodes stay where they are (in ``parts`` partitions, if given).
    """
    replies = hop_jump(mid, via, scope, answer, parts).select(F.col("node").alias("target"), F.col("reply").alias("word"))
    notices = hop_notice(mid).select("target", F.col("notice").alias("word"))
    heard = dealt(replies.unionByName(notices), "target", parts).groupBy("target").agg(F.min("word").alias("heard"))
    noted = mid.join(heard.hint("shuffle_hash"), F.col("node") == F.col("target"), "left")
    return noted.select("node", "old", "mid", F.least("mid", "heard").alias("label"), "announced", "deg", "sent")
