"""The graph: distinct edges in both directions, laid out by source once."""

from __future__ import annotations

import uuid
from dataclasses import dataclass, field

from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tributary.plans.snapshot import Workspace
from tributary.session import shuffle_partitions

LAYOUTS = ("cached", "disk", "bucketed", "adjacency")
#: Edges that a partition holds at least before another is used.
PART_EDGES = 50_000
#: Busy sources that are broadcast at most, when edges are laid out.
BUSY_ROWS = 1_000_000
#: Edges of a source below which ``hubs="auto"`` never salts.
HUB_EDGES = 64


def fitting_parts(shuffled: int, edges: int | None) -> int:
    """The largest divisor of the session's shuffle partitions that leaves a partition enough edges: a shuffled partition then lies in one bucket.

    Where no divisor comes near what is wanted, all of them.
    """
    wanted = max(1, min(shuffled, shuffled if edges is None else -(-edges // PART_EDGES)))
    best = max(d for d in range(1, shuffled + 1) if shuffled % d == 0 and d <= wanted)
    return best if 4 * best >= wanted else shuffled


def measured_hubs(both: DataFrame, edges: int, parts: int) -> tuple[int, int] | None:
    """(degree, salts) for the sources with more than a quarter of a partition's share of the edges; None if there are none."""
    share = max(HUB_EDGES, edges // (4 * parts))
    top = both.groupBy("src").agg(F.count(F.lit(1)).alias("n")).agg(F.max("n")).first()[0] or 0
    return (share, min(parts, -(-top // share))) if top > share else None


def _orderable(kind: T.DataType) -> bool:
    if isinstance(kind, T.StructType):
        return all(_orderable(f.dataType) for f in kind.fields)
    if isinstance(kind, T.ArrayType):
        return _orderable(kind.elementType)
    return not isinstance(kind, (T.MapType, T.VariantType))


@dataclass
class EdgeGraph:
    """Normalised undirected graph.

    ``edges`` holds every edge in both directions, without repeats and loops;
    ``extra_nodes`` adds nodes that no edge may reach. A null endpoint drops its
    edge, a null extra node is dropped. Node ids may be of any orderable type.
    """

    edges: DataFrame
    extra_nodes: DataFrame | None = None
    layout: str = "cached"
    partitions: int = 0
    info: dict = field(default_factory=dict)
    #: (degree, salts): edges of sources above that degree are dealt over so many partitions by a hash of their target.
    hubs: tuple[int, int] | None = None
    #: Neighbour arrays, ``src[, salt], near``, where the layout has them.
    arrays: DataFrame | None = None
    #: What the edges lie in, if they lie in files.
    store: Workspace | None = None

    @property
    def spark(self) -> SparkSession:
        return self.edges.sparkSession

    @property
    def message_parts(self) -> int | None:
        """How many partitions a round deals its messages over, where the graph has fewer than the session shuffles into; else None.

        Dealt like this they meet a state that stays where it is, and no stage has more tasks than the graph has partitions. Messages are
        not folded before, so a partition may hold no more than twice the edges that another one would be used for.
        """
        few = 0 < self.partitions < shuffle_partitions(self.spark) and self.info.get("edges", 1 << 62) <= 2 * PART_EDGES * self.partitions
        return self.partitions if few else None

    @classmethod
    def from_edges(cls, df, src="src", dst="dst", nodes=None, node_col=None, layout="cached", partitions=None, hubs=None, codec=None):
        """Normalise and lay out. ``hubs``: None, (degree, salts), or ``auto``, which measures degrees and salts what exceeds its share."""
        if layout not in LAYOUTS:
            raise ValueError(f"layout must be one of {LAYOUTS}")
        a, b = df.schema[src].dataType, df.schema[dst].dataType
        if a != b:
            wide = {T.ByteType(), T.ShortType(), T.IntegerType(), T.LongType()}
            if a not in wide or b not in wide:
                raise TypeError(f"endpoints differ in type: {a.simpleString()} and {b.simpleString()}")
            df = df.withColumns({src: F.col(src).cast("bigint"), dst: F.col(dst).cast("bigint")})
        elif not _orderable(a):
            raise TypeError(f"node ids of type {a.simpleString()} have no order")
        one = df.select(F.col(src).alias("src"), F.col(dst).alias("dst")).where("src is not null and dst is not null and src <> dst")
        # oriented before the dedup, so that each unordered pair crosses the shuffle once; written, so that it is made once
        ws = Workspace(df.sparkSession, "pairs", codec=codec)
        low, seen = ws.cut(one.select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst")).distinct(), "pairs", {"n": F.count(F.lit(1))})
        both = low.union(low.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
        if nodes is not None:
            name = node_col or nodes.columns[0]
            nodes = nodes.select(F.col(name).cast(both.schema["src"].dataType).alias("node")).where("node is not null").distinct()
        info = {"edges": 2 * seen["n"]}
        if hubs == "auto":
            hubs = measured_hubs(both, info["edges"], max(partitions or 0, shuffle_partitions(df.sparkSession)))
        out = cls(both, nodes, layout, 0, info, hubs).with_layout(layout, partitions, codec)
        if layout == "cached":
            out.store = ws  # lost blocks are made again from here
        else:
            ws.trim(0)
        return out

    @classmethod
    def read(cls, spark: SparkSession, path: str, fmt: str = "parquet", **options) -> EdgeGraph:
        """A graph from an edge list in one of the formats of ``readers``."""
        from tributary.sources.readers import read_graph

        return read_graph(spark, path, fmt, **options)

    def with_layout(self, layout: str, partitions: int | None = None, codec: str | None = None) -> EdgeGraph:
        """Place the edges by source, once: cached, or bucketed files of edges or of neighbour arrays.

        ``disk`` and ``adjacency`` lie in the shared folder, ``bucketed`` is a table of the warehouse. A scan of any of them knows
        where each source lies, so no round moves an edge. Without ``partitions`` there are as many as the session
        shuffles into, or a divisor of that where they would hold less than ``PART_EDGES`` edges.
        """
        spark = self.spark
        p = partitions or fitting_parts(shuffle_partitions(spark), self.info.get("edges"))
        keys = ["src"]
        placed = self.edges.select("src", "dst")
        if self.hubs is not None:
            degree, salts = self.hubs
            busy = placed.groupBy("src").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > degree).select("src", F.lit(True).alias("busy"))
            salt = F.when(F.col("busy"), F.pmod(F.xxhash64("dst"), F.lit(salts))).otherwise(F.lit(0)).cast("int")
            # at most one source in ``degree`` edges is busy
            few = self.info.get("edges", 1 << 62) // max(1, degree) <= BUSY_ROWS
            placed, keys = placed.join(F.broadcast(busy) if few else busy, "src", "left").select("src", "dst", salt.alias("salt")), ["src", "salt"]
        placed = placed.repartition(p, *keys)
        store, arrays = None, None
        if layout == "cached":
            placed = placed.persist(StorageLevel.MEMORY_AND_DISK)
        elif layout == "bucketed":
            name = f"tributary_edges_{uuid.uuid4().hex}"
            writer = placed.write.mode("overwrite").bucketBy(p, *keys).sortBy(*keys).format("parquet")
            (writer.option("compression", codec) if codec else writer).saveAsTable(name)
            placed = spark.table(name)
            self.info["table"] = name
        else:
            store = Workspace(spark, "edges", codec=codec)
            if layout == "disk":
                placed = store.put(placed, "edges", buckets=p, keys=keys)
            else:
                arrays = store.put(placed.groupBy(*keys).agg(F.collect_list("dst").alias("near")), "adjacency", buckets=p, keys=keys)
                placed = arrays.select(*keys, F.explode("near").alias("dst"))
        return EdgeGraph(placed, self.extra_nodes, layout, p, dict(self.info), self.hubs, arrays, store)

    def release(self) -> None:
        """Give back the memory or the files that the edges lie in."""
        if self.layout == "cached":
            self.edges.unpersist()
        if self.store is not None:
            self.store.trim(0)
        if "table" in self.info:
            self.spark.sql(f"drop table if exists {self.info['table']}")

    def nodes(self) -> DataFrame:
        found = self.edges.select(F.col("src").alias("node")).distinct()
        return found if self.extra_nodes is None else found.union(self.extra_nodes).distinct()

    def degrees(self) -> DataFrame:
        """Every node with its degree; isolated nodes have 0."""
        d = self.edges.groupBy(F.col("src").alias("node")).agg(F.count(F.lit(1)).alias("deg"))
        if self.extra_nodes is None:
            return d
        zero = self.extra_nodes.select("node", F.lit(0).cast("bigint").alias("deg"))
        return d.unionByName(zero).groupBy("node").agg(F.max("deg").alias("deg"))

    def encode_ids(self) -> tuple[EdgeGraph, DataFrame]:
        """The same graph over dense long ids in the order of the original ids, and the mapping."""
        ids = dense_ranks(Workspace(self.spark, "ids"), self.nodes(), "node")
        left = self.edges.join(ids.select(F.col("node").alias("src"), F.col("rank").alias("a")), "src")
        both = left.join(ids.select(F.col("node").alias("dst"), F.col("rank").alias("b")), "dst")
        lone = None if self.extra_nodes is None else self.extra_nodes.join(ids, "node").select(F.col("rank").alias("node"))
        g = EdgeGraph(both.select(F.col("a").alias("src"), F.col("b").alias("dst")), lone, self.layout, self.partitions, {"edges": self.info["edges"]} if "edges" in self.info else {})
        return g.with_layout(self.layout, self.partitions), ids


def dense_ranks(ws: Workspace, df: DataFrame, name: str) -> DataFrame:
    """Distinct values of a column with their position in sort order, from 0.

    Range partitions are ranked each on their own and shifted by the sizes of the
    partitions before them, so that no task sees more than one range. Nulls get no rank.
    """
    from pyspark.sql import Window as W

    p = max(2, shuffle_partitions(ws.spark))
    ranged = df.select(name).where(F.col(name).isNotNull()).distinct().repartitionByRange(p, name)
    ranged = ws.put(ranged.withColumn("part", F.spark_partition_id()), "ranges")
    local = ranged.withColumn("at", F.row_number().over(W.partitionBy("part").orderBy(name)))
    sizes = ranged.groupBy("part").count()
    # one row per range partition: as many rows as there are shuffle partitions, never more
    before = sizes.alias("a").join(sizes.alias("b"), F.col("b.part") < F.col("a.part"), "left")
    before = before.groupBy(F.col("a.part").alias("part")).agg(F.coalesce(F.sum("b.count"), F.lit(0)).alias("shift"))
    ranked = local.join(F.broadcast(before), "part")
    return ws.put(ranked.select(name, (F.col("at") - 1 + F.col("shift")).cast("bigint").alias("rank")), "ranks")
