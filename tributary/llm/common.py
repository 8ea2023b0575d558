"""What the operators share: batch helpers, safe-character tests and label propagation over links."""

from __future__ import annotations

import re
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tributary.operators.components import connected_components
from tributary.plans.snapshot import Workspace
from tributary.sources.model import EdgeGraph

#: Rows in a broadcast set of ids: 16 MB of longs. Above it the join shuffles.
BROADCAST_IDS = 2_000_000

#: Characters on which every regular-expression engine agrees about letters, digits and white space.
ODD = re.compile(r"[^\x20-\x7e\t\n\rÀ-ÖØ-öø-ÿ]")


def texts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Only the two columns an operator needs, so that other columns can have any names."""
    return docs.select(F.col(id_col).cast("bigint").alias("doc_id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))


def row_key(df: DataFrame):
    """A hash of all columns: rows of one key are the same row again."""
    return F.xxhash64(*[F.isnull(c) for c in df.columns], *df.columns)


def numbered(df: DataFrame, *names: str) -> tuple[DataFrame, list[str]]:
    """``df`` with its columns named by number, so that none clashes with an operator's own, and the new names of some."""
    new = [f"c{i}" for i in range(len(df.columns))]
    return df.toDF(*new), [new[df.columns.index(n)] for n in names]


def set_aside(df: DataFrame, names: tuple[str, ...]) -> DataFrame:
    """``df`` with columns of these names renamed: ``_given`` is put behind them, as often as it takes."""
    for name in [c for c in df.columns if c in names]:
        new = f"{name}_given"
        while new in df.columns or new in names:
            new += "_given"
        df = df.withColumnRenamed(name, new)
    return df


#: Bytes of a batch that are worked on at a time, so that what a worker holds beside the batch is bounded.
SLICE_BYTES = 4 << 20


def over_batches(df: DataFrame, schema: str, fn: Callable[[pa.RecordBatch], pa.RecordBatch | None]) -> DataFrame:
    """``fn`` over Arrow batches, a slice of bounded size at a time; a single larger row is a slice of its own."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            step = max(1, b.num_rows * SLICE_BYTES // max(1, b.nbytes))
            for at in range(0, b.num_rows, step):
                if (out := fn(b.slice(at, step))) is not None:
                    yield out
            # workers are used again by later stages: what this one no longer needs goes back
            pa.default_memory_pool().release_unused()

    return df.mapInArrow(run, schema)


def in_ids(df: DataFrame, ids: DataFrame, count: int, key: str = "doc_id") -> DataFrame:
    """Rows whose id is in ``ids`` (``count`` rows): broadcast below a fixed size, by shuffle above."""
    return df.join(F.broadcast(ids) if count <= BROADCAST_IDS else ids, key, "left_semi")


def link_components(ws: Workspace, links: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """``node, component`` of the nodes that links mention; only ids and labels move.

    Groups of copies make hubs, whose links are dealt over several partitions; in graphs with very many nodes each
    partition asks a heavy parent once.
    """
    g = EdgeGraph.from_edges(links, a, b, layout="disk", hubs="auto")
    found = connected_components(g)
    out = ws.put(found.labels, "components")
    found.close()
    g.release()
    return out
