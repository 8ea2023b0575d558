"""Generated graphs; ids and random bits come from hashes of the row, so that retries agree."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tributary.functions.columns import bits, modular_bits, unit_bits

#: Quadrant probabilities of the recursive-matrix family.
QUADRANTS = (0.57, 0.19, 0.19, 0.05)


def _edges(df: DataFrame, src, dst) -> DataFrame:
    return df.select(src.cast("bigint").alias("src"), dst.cast("bigint").alias("dst"))


def line(spark: SparkSession, n: int) -> DataFrame:
    return _edges(spark.range(max(0, n - 1)), F.col("id"), F.col("id") + 1)


def line_permuted(spark: SparkSession, n: int, seed: int = 1) -> DataFrame:
    """A line over ids that carry no order: positions are scattered by a bijection modulo a power of two."""
    bits = max(1, (n - 1).bit_length())
    mask, odd = (1 << bits) - 1, (0x9E3779B1 * (2 * seed + 1)) | 1

    def scatter(c):
        x = (c * F.lit(odd)).bitwiseAND(mask)
        x = x.bitwiseXOR(F.shiftright(x, max(1, bits // 2)))
        return (x * F.lit(odd)).bitwiseAND(mask)

    return _edges(spark.range(max(0, n - 1)), scatter(F.col("id")), scatter(F.col("id") + 1))


def star(spark: SparkSession, n: int) -> DataFrame:
    return _edges(spark.range(1, n), F.lit(0), F.col("id"))


def cycle(spark: SparkSession, n: int) -> DataFrame:
    return _edges(spark.range(n), F.col("id"), (F.col("id") + 1) % n)


def clique(spark: SparkSession, n: int) -> DataFrame:
    grown = spark.range(n).select("id", F.explode(F.sequence(F.col("id"), F.lit(n - 1))).alias("other"))
    return _edges(grown.where("id < other"), F.col("id"), F.col("other"))


def grid(spark: SparkSession, rows: int, cols: int) -> DataFrame:
    cell = spark.range(rows * cols)
    right = _edges(cell.where(F.col("id") % cols < cols - 1), F.col("id"), F.col("id") + 1)
    return right.union(_edges(cell.where(F.col("id") < (rows - 1) * cols), F.col("id"), F.col("id") + cols))


def binary_tree(spark: SparkSession, depth: int) -> DataFrame:
    return _edges(spark.range(1, (1 << depth) - 1), F.col("id"), F.floor((F.col("id") - 1) / 2))


def uniform(spark: SparkSession, n: int, m: int, seed: int = 1) -> DataFrame:
    return _edges(spark.range(m), F.floor(unit_bits(seed, "id") * n), F.floor(unit_bits(seed + 1, "id") * n))


def rmat(spark: SparkSession, scale: int, edge_factor: int = 16, seed: int = 1, probs: tuple = QUADRANTS, shuffle_ids: bool = False, draws: str = "hash") -> DataFrame:
    """Recursive-matrix edges: each level draws a quadrant, which adds one bit to both ids.

    ``draws="modular"`` takes them from arithmetic that SQL can repeat, for graphs up to some billions of edges.
    """
    if draws not in ("hash", "modular"):
        raise ValueError("draws must be 'hash' or 'modular'")
    draw, whole = (bits, 1 << 40) if draws == "hash" else (modular_bits, 1)
    # a draw is compared with the borders between quadrants as it is, not as a fraction
    a, b, c, _ = probs
    low, half, high = (math.ceil(x * whole) if whole > 1 else x for x in (a, a + b, a + b + c))
    drawn = spark.range(edge_factor << scale).select("id", *[draw(seed * 1000 + k, "id").alias(f"u{k}") for k in range(scale)])
    src = dst = F.lit(0).cast("bigint")
    for k in range(scale):
        u, place = F.col(f"u{k}"), 1 << (scale - 1 - k)
        src = src + F.when(u >= half, place).otherwise(0)
        dst = dst + F.when((u >= low) & (u < half) | (u >= high), place).otherwise(0)
    # a generator of one row keeps later filters from being worked out of the draws a second time
    drawn = drawn.select(F.inline(F.array(F.struct(src.alias("src"), dst.alias("dst")))))
    if shuffle_ids:
        drawn = drawn.select(F.xxhash64(F.lit(seed), "src").alias("src"), F.xxhash64(F.lit(seed), "dst").alias("dst"))
    return drawn


FIXTURES: dict[str, list[tuple[int, int]]] = {
    "paper6": [(1, 2), (2, 3), (3, 4), (5, 6)],
    "line8": [(i, i + 1) for i in range(1, 8)],
    "paper9": [(3, 4), (4, 5), (5, 6), (6, 7), (7, 20), (20, 15), (15, 8), (8, 10)],
}


def fixture(spark: SparkSession, name: str) -> DataFrame:
    """A worked example as an edge table."""
    return spark.createDataFrame(FIXTURES[name], "src bigint, dst bigint")
