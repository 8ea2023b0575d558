"""Joins that Spark has no single operator for."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def as_of(left: DataFrame, right: DataFrame, by: str, left_ts: str, right_ts: str, value: str, out: str) -> DataFrame:
    """Each left row with the last right value at or before it, by a union and one window; no row multiplies."""
    a = left.withColumn("_t", F.col(left_ts)).withColumn("_side", F.lit(1)).withColumn(out, F.lit(None).cast(right.schema[value].dataType))
    b = right.select(by, F.col(right_ts).alias("_t"), F.lit(0).alias("_side"), F.col(value).alias(out))
    w = W.partitionBy(by).orderBy("_t", "_side", out).rowsBetween(W.unboundedPreceding, W.currentRow)
    merged = a.unionByName(b, allowMissingColumns=True)
    return merged.withColumn(out, F.last(out, ignorenulls=True).over(w)).where("_side = 1").drop("_t", "_side")


def within_range(a: DataFrame, b: DataFrame, a_ts: str, b_ts: str, width: int, by: list[str]) -> DataFrame:
    """Pairs at most ``width`` apart on whole numbers: bins make it an equi-join on neighbouring bins."""
    left = a.withColumn("_bin", F.explode(F.array(*[F.floor(F.col(a_ts) / width) + k for k in (-1, 0, 1)])))
    right = b.withColumn("_bin", F.floor(F.col(b_ts) / width))
    return left.join(right, [*by, "_bin"]).where(F.abs(F.col(a_ts) - F.col(b_ts)) <= width).drop("_bin")


def salted_join(big: DataFrame, small: DataFrame, key: str, salts: int = 8, spread_by: str | None = None) -> DataFrame:
    """An equi-join whose hot keys are dealt over ``salts`` tasks; the small side is repeated that often."""
    salt = F.pmod(F.xxhash64(spread_by) if spread_by else F.monotonically_increasing_id(), F.lit(salts)).cast("int")
    left = big.withColumn("_salt", salt)
    right = small.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return left.join(right, [key, "_salt"]).drop("_salt")


def sessions(events: DataFrame, by: str, ts: str, gap_us: int, order: list[str]) -> DataFrame:
    """Adds ``session``: how many gaps longer than ``gap_us`` came before, within ``by``."""
    w = W.partitionBy(by).orderBy(*order)
    far = F.coalesce((F.unix_micros(ts) - F.unix_micros(F.lag(ts).over(w)) > gap_us).cast("int"), F.lit(0))
    return events.withColumn("_far", far).withColumn("session", F.sum("_far").over(w)).drop("_far")
