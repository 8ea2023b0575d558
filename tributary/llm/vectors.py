"""Checks and codebooks that both vector operators use."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def usable(column: str = "embedding"):
    """True for vectors that are not null or zero and hold no null or non-finite component."""
    v = F.col(column)
    bad = F.exists(v, lambda x: x.isNull() | F.isnan(x.cast("double")) | (F.abs(x.cast("double")) == F.lit(float("inf"))))
    some = F.exists(v, lambda x: x != 0)
    return v.isNotNull() & (F.size(v) > 0) & ~F.coalesce(bad, F.lit(True)) & F.coalesce(some, F.lit(False))


def usual_length(df: DataFrame, column: str = "embedding") -> int:
    """The most common vector length (one row to the driver), 0 for an empty table."""
    top = df.groupBy(F.size(column).alias("d")).count().orderBy(F.desc("count"), "d").first()
    return top["d"] if top else 0


def sample_rows(df: DataFrame, key: str, column: str, most: int) -> DataFrame:
    """``vector``: at most ``most`` vectors in one partition, the first by a hash of their id, in that order.

    Hashes are even, so those that can be among the first are known from the number of rows. They are merged by an executor:
    left to the driver, each task would send it ``most`` rows.
    """
    rows, n = df.select(F.xxhash64(key).alias("drawn"), F.col(key).alias("key"), F.col(column).alias("vector")), df.count()
    if n > 4 * most:
        low = rows.where(F.col("drawn") < -(2**63) + 2**64 * 2 * most // n)
        # repeated ids can leave too few of them
        rows = low if low.count() >= most else rows
    return rows.orderBy("drawn", "key").limit(most).coalesce(1).select("vector")


def bounded_sample(df: DataFrame, key: str, column: str, most: int) -> np.ndarray:
    """The vectors of :func:`sample_rows`, on the driver."""
    return np.array([r[0] for r in sample_rows(df, key, column, most).collect()], dtype=np.float64)


def kmeans(x: np.ndarray, k: int, rounds: int = 10, seed: int = 7) -> np.ndarray:
    """Lloyd's centroids from a fixed seed; fewer where there are fewer points."""
    rng = np.random.default_rng(seed)
    k = max(1, min(k, len(x)))
    c = x[rng.choice(len(x), k, replace=False)].copy()
    for _ in range(rounds):
        near = np.argmin((c**2).sum(1) - 2 * x @ c.T, axis=1)
        total = np.zeros_like(c)
        np.add.at(total, near, x)
        n = np.bincount(near, minlength=k)
        c = np.where(n[:, None] > 0, total / np.maximum(n, 1)[:, None], c)
    return c
