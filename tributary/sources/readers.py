"""Edge lists in the formats public graphs come in, and sinks for labels."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tributary.sources.model import EdgeGraph

FORMATS = ("parquet", "orc", "csv", "json", "text")


def read_edges(spark: SparkSession, path: str, fmt: str = "parquet", src: str = "src", dst: str = "dst", kind: str = "bigint", sep: str = ",") -> DataFrame:
    """``src, dst`` of an edge list. ``text``: two fields parted by white space, ``#`` starts a comment line.

    Rows that do not parse have null endpoints, which the graph model drops.
    """
    if fmt not in FORMATS:
        raise ValueError(f"format must be one of {FORMATS}")
    if fmt == "text":
        parts = F.split(F.trim("value"), r"\s+")
        rows = spark.read.text(path).where(~F.col("value").startswith("#") & (F.size(parts) >= 2))
        return rows.select(parts[0].try_cast(kind).alias("src"), parts[1].try_cast(kind).alias("dst"))
    schema = f"{src} {kind}, {dst} {kind}"
    reader = spark.read.schema(schema)
    if fmt == "csv":
        df = reader.option("header", "true").option("sep", sep).csv(path)
    else:
        df = reader.format(fmt).load(path)
    return df.select(F.col(src).alias("src"), F.col(dst).alias("dst"))


def read_graph(spark: SparkSession, path: str, fmt: str = "parquet", **options) -> EdgeGraph:
    layout = options.pop("layout", "cached")
    return EdgeGraph.from_edges(read_edges(spark, path, fmt, **options), layout=layout)


def write_labels(labels: DataFrame, path: str, fmt: str = "parquet", partitions: int | None = None, mode: str = "overwrite") -> None:
    """Labels as files, dealt by node so that parts have even sizes whatever the components are."""
    dealt = labels.repartition(partitions, "node") if partitions else labels
    writer = dealt.write.mode(mode).format(fmt)
    (writer.option("header", "true") if fmt == "csv" else writer).save(path)


def save_bucketed(labels: DataFrame, name: str, buckets: int, key: str = "node") -> DataFrame:
    """Labels as a bucketed table, for joins without a shuffle."""
    labels.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).format("parquet").saveAsTable(name)
    return labels.sparkSession.table(name)
