"""Edges and events that arrive over time."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from tributary.operators.components import connected_components
from tributary.plans.snapshot import Workspace, exists, listing, scratch
from tributary.session import zoned
from tributary.sources.model import EdgeGraph

EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a file stream. A stream needs a folder: a single file is matched inside its parent."""
    return zoned(spark.readStream.schema(EVENTS).option("pathGlobFilter", "events.parquet").parquet(sf_dir))


def run_once(stream: DataFrame, spark: SparkSession, label: str, mode: str = "append", root: str | None = None) -> DataFrame:
    """Everything that is there now, through the stream into Parquet, read back as a batch; under the same ``root`` a run goes on from the last."""
    ws = Workspace(spark, f"stream-{label}", root)
    out, at = f"{ws.root}/out", f"{ws.root}/at"
    schema = stream.schema
    if mode == "append":
        q = stream.writeStream.format("parquet").option("path", out).option("checkpointLocation", at).outputMode("append").trigger(availableNow=True).start()
    else:

        def replace(batch: DataFrame, epoch: int) -> None:
            batch.write.mode("overwrite").parquet(out)

        q = stream.writeStream.foreachBatch(replace).option("checkpointLocation", at).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(schema).parquet(out)


def session_components(stream: DataFrame, gap: str = "2 hours", watermark: str = "1 day") -> DataFrame:
    """Sessions of a user with their event counts; a session is a component of events at most ``gap`` apart."""
    seen = stream.withWatermark("ts", watermark)
    s = seen.groupBy(F.session_window("ts", gap), "user_id").agg(F.count(F.lit(1)).alias("events"), F.min("event_id").alias("first_event"))
    return s.select("user_id", F.col("session_window.start").alias("begun"), "events")


def last_of_each(stream: DataFrame, spark: SparkSession, label: str, key: str, value: str) -> DataFrame:
    """Everything that is there now, through a stream that updates rows; the largest value of each key at its end.

    Arbitrary state needs the RocksDB store, which the session gets for as long as the query starts.
    """
    ws = Workspace(spark, f"stream-{label}")
    out, schema = f"{ws.root}/out", stream.schema

    def append(batch: DataFrame, epoch: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/epoch={epoch}")

    store, rocks = "spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"
    before = spark.conf.get(store, None)
    spark.conf.set(store, rocks)
    try:
        stream.writeStream.foreachBatch(append).option("checkpointLocation", f"{ws.root}/at").outputMode("update").trigger(availableNow=True).start().awaitTermination()
    finally:
        spark.conf.set(store, before) if before else spark.conf.unset(store)
    return spark.read.schema(schema).parquet(out).groupBy(key).agg(F.max(value).alias(value))


def followed(first: DataFrame, then: DataFrame, within: str, watermark: str = "1 day") -> DataFrame:
    """Pairs of events of a user, the second at most ``within`` after the first: two streams, whose state the watermarks bound."""
    a = first.withWatermark("ts", watermark).select(F.col("user_id").alias("a_user"), F.col("ts").alias("a_ts"), F.col("event_id").alias("first_id"))
    b = then.withWatermark("ts", watermark).select(F.col("user_id").alias("b_user"), F.col("ts").alias("b_ts"), F.col("event_id").alias("then_id"))
    near = (F.col("a_user") == F.col("b_user")) & (F.col("b_ts") >= F.col("a_ts")) & (F.col("b_ts") <= F.col("a_ts") + F.expr(f"interval {within}"))
    return a.join(b, near).select("first_id", "then_id")


def tumbling(stream: DataFrame, width: str = "1 day", slide: str | None = None, watermark: str = "1 day") -> DataFrame:
    """Events by window and type; ``slide`` makes the windows overlap."""
    seen = stream.withWatermark("ts", watermark)
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    n = seen.groupBy(w, "event_type").agg(F.count(F.lit(1)).alias("events"))
    return n.select(F.col("window.start").alias("begun"), "event_type", "events")


def distinct_events(stream: DataFrame, watermark: str = "1 day") -> DataFrame:
    return stream.withWatermark("ts", watermark).dropDuplicatesWithinWatermark(["event_id"])


class RunningCounts(StatefulProcessor):
    """Edges seen for each label so far."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.n = handle.getValueState("n", "n bigint")

    def handleInputRows(self, key, rows, timerValues) -> Iterator[pd.DataFrame]:  # noqa: N802, N803
        n = (self.n.get()[0] if self.n.exists() else 0) + sum(len(r) for r in rows)
        self.n.update((n,))
        yield pd.DataFrame({"label": [key[0]], "edges": [n]})

    def close(self) -> None:
        pass


def running_counts(stream: DataFrame) -> DataFrame:
    """``label, edges`` after each batch, by an arbitrary stateful operator; needs the RocksDB state store."""
    return stream.groupBy("label").transformWithStateInPandas(RunningCounts(), "label bigint, edges bigint", "Update", "None")


class IncrementalComponents:
    """Components of a growing edge set.

    A batch of new edges is rewritten through the current labels; what remains is the graph of components that the batch
    touches, which is solved by itself, and labels are mapped through its result. Deletions are not supported: labels only
    merge. A batch is applied once, by its number, so that a replay after a failure changes nothing.
    """

    def __init__(self, spark: SparkSession, store: str | None = None):
        self.spark = spark
        self.store = store or f"{Workspace(spark, 'incremental').root}"

    def labels(self) -> DataFrame | None:
        done = [x for x in listing(self.spark, self.store) if x.startswith("labels-") and exists(self.spark, f"{self.store}/{x}/_SUCCESS")]
        return self.spark.read.parquet(f"{self.store}/{done[-1]}") if done else None

    def process_batch(self, edges: DataFrame, epoch: int) -> None:
        target = f"{self.store}/labels-{epoch:09d}"
        if exists(self.spark, f"{target}/_SUCCESS"):
            return
        with scratch():
            old = self.labels()
            fresh = edges.select("src", "dst").where("src is not null and dst is not null")
            if old is None:
                old = fresh.select(F.col("src").alias("node"), F.col("src").alias("component")).limit(0)
            at = lambda side: old.select(F.col("node").alias(side), F.col("component").alias(f"{side}_c"))
            through = fresh.join(at("src"), "src", "left").join(at("dst"), "dst", "left")
            merged = through.select(F.coalesce("src_c", "src").alias("src"), F.coalesce("dst_c", "dst").alias("dst"))
            seen = fresh.select(F.col("src").alias("node")).union(fresh.select("dst")).distinct().join(old, "node", "left_anti")
            loops = merged.select(F.col("src").alias("node")).union(merged.select("dst"))
            solved = connected_components(EdgeGraph.from_edges(merged, nodes=loops, layout="disk")).labels
            known = old.unionByName(seen.select("node", F.col("node").alias("component")))
            moved = known.join(solved.select(F.col("node").alias("component"), F.col("component").alias("new")), "component", "left")
            moved.select("node", F.coalesce("new", "component").alias("component")).write.mode("overwrite").parquet(target)

    def follow(self, stream: DataFrame, at: str | None = None):
        """Start a query that applies each micro-batch of (src, dst) rows."""
        place = at or f"{self.store}/at-{uuid.uuid4().hex}"
        return stream.writeStream.foreachBatch(self.process_batch).option("checkpointLocation", place).trigger(availableNow=True).start()
