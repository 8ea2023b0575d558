"""Column expressions shared by the operators; all stay in the JVM."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F



def order_free_hash(*cols: Column | str) -> Column:
    """An aggregate that is equal for equal multisets of rows, in any order."""
    return F.sum(F.xxhash64(*cols).cast("decimal(38,0)"))


def dot(a: Column | str, b: Column | str) -> Column:
    """Inner product in double precision."""
    pair = F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double"))
    return F.aggregate(pair, F.lit(0.0), lambda acc, x: acc + x)


def cosine(a: Column | str, b: Column | str) -> Column:
    norms = F.sqrt(dot(a, a)) * F.sqrt(dot(b, b))
    return F.when(norms > 0, dot(a, b) / norms)


def host_of(url: Column | str) -> Column:
    """The part of an address between ``://`` and the next slash."""
    return F.regexp_extract(url, "://([^/]+)", 1)


def bits(seed: int, *cols: Column | str) -> Column:
    """Forty random bits that depend only on their inputs, so that retries agree."""
    return F.xxhash64(F.lit(seed), *cols).bitwiseAND(F.lit((1 << 40) - 1))


def unit_bits(seed: int, *cols: Column | str) -> Column:
    """A uniform number in [0, 1) from these bits."""
    return bits(seed, *cols) / F.lit(float(1 << 40))


def modular_bits(seed: int, name: str) -> Column:
    """The same draw as an expression that any SQL engine reads alike: modular squares of a whole-number column."""
    from tributary.sources.rounds import draw_text

    return F.expr(draw_text(name, seed).replace("::double", "D"))
