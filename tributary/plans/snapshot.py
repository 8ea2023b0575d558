"""Lineage cuts in the cluster's shared folder.

Iterative plans are cut by writing a Parquet snapshot below the folder that
``spark.checkpoint.dir`` names and reading it back: the snapshot outlives any
executor, keeps file statistics for join planning and can be resumed from. A snapshot
may be bucketed by a key, so that joins on that key read it without a shuffle.
"""

from __future__ import annotations

import re
import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, Observation, SparkSession

_FALLBACK: dict[str, str] = {}
#: Workspaces opened inside each :func:`scratch` that is open now.
_SCRATCH: list[list[Workspace]] = []

#: Codecs that snapshots and edge layouts may be written with; None leaves it to the session.
CODECS = (None, "uncompressed", "snappy", "lz4", "zstd", "gzip")


def shared_root(spark: SparkSession) -> str:
    """The cluster's shared folder; a temporary one only where the session names none and runs in one process."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if named:
        return named.rstrip("/")
    app = spark.sparkContext.applicationId
    if app not in _FALLBACK:
        if not re.fullmatch(r"local(\[[^\]]*\])?", spark.sparkContext.master):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        _FALLBACK[app] = "file://" + tempfile.mkdtemp(prefix="tributary-")
    return _FALLBACK[app]


@contextmanager
def scratch() -> Iterator[None]:
    """Deletes at its end the snapshots of all workspaces that were opened inside; what is to stay has been written elsewhere by then."""
    _SCRATCH.append([])
    try:
        yield
    finally:
        for ws in _SCRATCH.pop():
            ws.trim(0)


class Workspace:
    """Numbered snapshots of one run; ``keep`` of them survive each :meth:`trim`."""

    def __init__(self, spark: SparkSession, label: str, root: str | None = None, codec: str | None = None):
        if codec not in CODECS:
            raise ValueError(f"codec must be one of {CODECS}")
        self.spark = spark
        self.root = root or f"{shared_root(spark)}/{label}-{uuid.uuid4().hex}"
        self.codec = codec
        self._serial = 0
        self._live: list[str] = []
        self._tables: dict[str, str] = {}
        if _SCRATCH:
            _SCRATCH[-1].append(self)

    def cut(self, df: DataFrame, name: str = "step", observe: dict | None = None, buckets: int | None = None, keys: list[str] | None = None) -> tuple[DataFrame, dict]:
        """Write ``df``, return it reread from disk and the observed aggregates (one job in all).

        With ``buckets`` the snapshot is a table bucketed by ``keys``; rows that come dealt by these keys into as many
        partitions make one file a bucket.
        """
        self._serial += 1
        path = f"{self.root}/{self._serial:05d}-{name}"
        seen: dict = {}
        watch = None
        if observe:
            watch = Observation()
            df = df.observe(watch, *[c.alias(k) for k, c in observe.items()])
        schema = df.schema
        writer = df.write.mode("overwrite")
        if self.codec:
            writer = writer.option("compression", self.codec)
        self._live.append(path)
        if buckets:
            table = f"tributary_{uuid.uuid4().hex}"
            writer.bucketBy(buckets, *keys).sortBy(*keys).format("parquet").option("path", path).saveAsTable(table)
            self._tables[path] = table
            out = self.spark.table(table)
        else:
            writer.parquet(path)
            out = self.spark.read.schema(schema).parquet(path)
        if watch is not None:
            seen = dict(watch.get)
        out._snapshot = path
        return out, seen

    def put(self, df: DataFrame, name: str = "step", **how) -> DataFrame:
        return self.cut(df, name, **how)[0]

    def _drop(self, path: str) -> None:
        if path in self._tables:
            self.spark.sql(f"drop table if exists {self._tables.pop(path)}")
        remove(self.spark, path)

    def trim(self, keep: int) -> None:
        """Delete all but the last ``keep`` snapshots."""
        while len(self._live) > keep:
            self._drop(self._live.pop(0))

    def keep(self, *frames: DataFrame) -> None:
        """Delete all snapshots but those that these frames, as this workspace returned them, read."""
        stay = {getattr(f, "_snapshot", None) for f in frames}
        for path in [p for p in self._live if p not in stay]:
            self._live.remove(path)
            self._drop(path)

    def paths(self) -> list[str]:
        return list(self._live)


def remove(spark: SparkSession, path: str) -> None:
    target = spark._jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark._jsc.hadoopConfiguration()).delete(target, True)


def exists(spark: SparkSession, path: str) -> bool:
    target = spark._jvm.org.apache.hadoop.fs.Path(path)
    return target.getFileSystem(spark._jsc.hadoopConfiguration()).exists(target)


def listing(spark: SparkSession, path: str) -> list[str]:
    target = spark._jvm.org.apache.hadoop.fs.Path(path)
    fs = target.getFileSystem(spark._jsc.hadoopConfiguration())
    return sorted(s.getPath().getName() for s in fs.listStatus(target)) if fs.exists(target) else []
