"""Components and summaries from SQL: table functions, functions and views."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf, udtf

from tributary.operators.baselines import SEQUENTIAL_EDGES, traverse
from tributary.operators.requests import summarise


class _Components:
    """One partition of (a, b) rows in, (node, component) rows out; more edges than one process may hold are an error."""

    def __init__(self):
        self.pairs: list = []

    def eval(self, row):
        if row[0] is not None and row[1] is not None:
            self.pairs.append((row[0], row[1]))
        if len(self.pairs) > SEQUENTIAL_EDGES:
            raise ValueError(f"more than {SEQUENTIAL_EDGES} edges in one task")

    def terminate(self):
        yield from traverse(self.pairs).items()


class _TreePath:
    """The way from a node to its root, from a map of parents."""

    def eval(self, node: int, parents: dict):
        step = 0
        while node is not None and step <= len(parents or {}):
            yield step, node
            up = (parents or {}).get(node)
            if up is None or up == node:
                return
            node, step = up, step + 1


def heavy_summary(spark: SparkSession, k: int = 16):
    """A grouped-aggregate function: the targets of a group that its summary of ``k`` entries keeps."""

    @pandas_udf(T.ArrayType(T.LongType()))
    def summary(targets: pd.Series) -> list:
        return sorted(summarise(targets.dropna().astype("int64"), k))

    return summary


def register(spark: SparkSession, sf_dir: str | None = None) -> None:
    """``components_udtf``, ``tree_path`` and ``heavy_summary`` for SQL, and a view for each workload's edges."""
    spark.udtf.register("components_udtf", udtf(_Components, returnType="node bigint, component bigint"))
    spark.udtf.register("tree_path", udtf(_TreePath, returnType="step int, node bigint"))
    spark.udf.register("heavy_summary", heavy_summary(spark))
    if sf_dir is not None:
        from tributary.sources.workloads import WORKLOADS

        for name, w in WORKLOADS.items():
            w.edges(spark, sf_dir).createOrReplaceTempView(f"edges_{name}")


def components_in_one_task(edges: DataFrame) -> DataFrame:
    """The sequential traversal as a table function over one partition, through Arrow."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        pairs: list = []
        for b in batches:
            pairs.extend(zip(b["src"], b["dst"], strict=True))
            if len(pairs) > SEQUENTIAL_EDGES:
                raise ValueError(f"more than {SEQUENTIAL_EDGES} edges in one task")
        yield pd.DataFrame(list(traverse(pairs).items()), columns=["node", "component"])

    return edges.select("src", "dst").coalesce(1).mapInPandas(run, "node bigint, component bigint")


def normalised(text: str):
    """A scalar Arrow function for what no built-in does: Unicode normal form C."""

    @pandas_udf("string")
    def nfc(s: pd.Series) -> pd.Series:
        return s.str.normalize("NFC")

    return nfc(F.col(text))
