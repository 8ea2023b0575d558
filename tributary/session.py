"""Session and table helpers."""

from __future__ import annotations

import os

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


#: How messages travel between supersteps: what Spark calls it, and its default. All are fixed when a session starts.
MESSAGES = {"compress": ("spark.shuffle.compress", "true"), "codec": ("spark.io.compression.codec", "lz4"), "buffer": ("spark.shuffle.file.buffer", "32k"), "in_flight": ("spark.reducer.maxSizeInFlight", "48m")}


def message_settings(spark: SparkSession) -> dict[str, str]:
    """How this session buffers and compresses what partitions send each other."""
    conf = spark.sparkContext.getConf()
    return {name: conf.get(key, default) for name, (key, default) in MESSAGES.items()}


def local_session(cpus: int | None = None, partitions: int = 8, memory: str = "8g", **messages: str) -> SparkSession:
    """A local session for tests and benches; on a cluster the caller brings its own.

    ``messages`` sets buffers and compression by the names of ``MESSAGES``.
    """
    n = cpus or os.cpu_count() or 4
    if unknown := set(messages) - set(MESSAGES):
        raise TypeError(f"unknown message settings: {', '.join(sorted(unknown))}")
    return (
        SparkSession.builder.master(f"local[{n}]")
        .appName("tributary")
        .config("spark.sql.shuffle.partitions", str(partitions))
        .config("spark.sql.adaptive.enabled", "true")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.driver.memory", memory)
        .config(map={MESSAGES[name][0]: value for name, value in messages.items()})
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables; ``sf_dir`` may be any path that Spark can read."""
    return zoned(spark.read.parquet(f"{sf_dir}/{name}.parquet"))


def zoned(df: DataFrame) -> DataFrame:
    """Timestamps without a zone as instants of the session's zone, which is to be UTC."""
    bare = [f.name for f in df.schema.fields if isinstance(f.dataType, T.TimestampNTZType)]
    return df.withColumns({c: F.col(c).cast("timestamp") for c in bare}) if bare else df


def shuffle_partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions", "200"))


def ship(spark: SparkSession) -> None:
    """Send this package to the executors, unless their Python finds it anyway."""
    import pathlib
    import shutil
    import tempfile

    here = pathlib.Path(__file__).resolve().parent
    known = [p for p in os.environ.get("PYTHONPATH", "").split(os.pathsep) if p]
    if str(here.parent) in (os.path.realpath(p) for p in [*known, os.getcwd()]):
        return
    sc = spark.sparkContext
    if any(os.path.basename(str(f)) == "tributary.zip" for f in sc._python_includes):
        return
    folder = tempfile.mkdtemp(prefix="tributary-ship-")
    sc.addPyFile(shutil.make_archive(f"{folder}/tributary", "zip", here.parent, "tributary"))
