"""How nodes ask their parents: plainly, folded at the source, or split by heavy parents."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tributary.operators.steps import pointee

MODES = ("plain", "aggregate", "heavy", "auto")
#: Above this many nodes ``auto`` looks for heavy parents; below, a plain join is cheaper than the look.
AUTO_FROM = 20_000_000
#: Entries of the frequent-items sketch for each heavy parent wanted.
TRACKED = 16
#: Heavy parents that are broadcast at most; more of them are answered like light ones.
BROADCAST_PARENTS = 1_000_000


def logical_part(column: str, parts: int, deal: str = "hash"):
    """A partition number that does not depend on where Spark put the row; ``deal='mod'`` goes by whole-number ids themselves."""
    return F.pmod(F.col(column) if deal == "mod" else F.xxhash64(column), F.lit(parts))


def answer_aggregated(parts: int, deal: str = "hash"):
    """Each partition asks a parent once and hands the reply to its waiting nodes."""

    def answer(asks: DataFrame, replies: DataFrame) -> DataFrame:
        asked = asks.withColumn("part", logical_part("node", parts, deal))
        folded = asked.select("part", "parent").distinct()
        told = folded.join(replies.hint("shuffle_hash"), "parent")
        return asked.join(told.hint("shuffle_hash"), ["part", "parent"]).select("node", "mid", "reply")

    return answer


def answer_heavy(heavy: DataFrame):
    """Replies of heavy parents are broadcast, all others are joined by shuffle.

    ``heavy`` (``part, parent, freq``) has fewer than k rows a partition, whatever the graph's size; beyond
    ``BROADCAST_PARENTS`` parents nothing is broadcast.
    """
    marks = heavy.select("parent").distinct()
    if marks.count() > BROADCAST_PARENTS:
        return answer_aggregated(heavy.sparkSession.sparkContext.defaultParallelism)

    def answer(asks: DataFrame, replies: DataFrame) -> DataFrame:
        big = replies.join(F.broadcast(marks), "parent")
        done = asks.join(F.broadcast(big), "parent").select("node", "mid", "reply")
        light = asks.where("parent <> node").join(F.broadcast(marks), "parent", "left_anti")
        return light.join(replies.hint("shuffle_hash"), "parent").select("node", "mid", "reply").unionByName(done)

    return answer


def replies_sent(mid: DataFrame, heavy: DataFrame | None, parts: int, scope: str = "all", deal: str = "hash", asks: int | None = None) -> int:
    """Replies when a partition asks a heavy parent once and any other parent once a node; without ``heavy`` every parent once."""
    asked = mid if scope == "all" else mid.where("mid < old")
    rows = asked.select(pointee(asked, "mid").alias("parent"), logical_part("node", parts, deal).alias("part"))
    if heavy is None:
        return rows.distinct().count()
    busy = rows.join(F.broadcast(heavy.select("parent").distinct()), "parent").groupBy("part", "parent").agg(F.count(F.lit(1)).alias("n"))
    once = busy.agg(F.count(F.lit(1)).alias("pairs"), F.coalesce(F.sum("n"), F.lit(0)).alias("rows")).first()
    return (rows.count() if asks is None else asks) - once["rows"] + once["pairs"]


def summarise(targets: Iterator, k: int) -> dict:
    """One-pass summary of at most ``k`` targets that keeps every one with more than n/(k+1) of the items."""
    kept: dict = {}
    for target in targets:
        if target in kept:
            kept[target] += 1
        elif len(kept) < k:
            kept[target] = 1
        else:
            kept = {t: c - 1 for t, c in kept.items() if c > 1}
    return kept


def local_heavy(mid: DataFrame, k: int, parts: int | None = None, column: str = "mid", deal: str = "hash") -> DataFrame:
    """``part, parent, freq`` of each partition's summary; ``freq`` is a lower bound of the true count.

    Memory is O(k) a partition and the pass is linear. Without ``parts`` the physical
    partitions are summarised where they lie; with it, rows are first dealt to logical ones.
    """
    kind = mid.select(pointee(mid, column).alias("p")).schema["p"].dataType
    source = mid.select(pointee(mid, column).alias("parent"), (F.spark_partition_id() if parts is None else logical_part("node", parts, deal)).cast("bigint").alias("part"))
    if parts is not None:
        source = source.repartition(parts, "part")

    def scan(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        kept: dict[int, dict] = {}
        for b in batches:
            for part, rows in b.groupby("part", sort=False)["parent"]:
                own = kept.get(part, {})
                # runs of equal targets count at once, which leaves the guarantee as it is
                for target, n in rows.value_counts(sort=False).items():
                    if target in own or len(own) < k:
                        own[target] = own.get(target, 0) + n
                    else:
                        least = min(n, min(own.values()))
                        own = {t: c - least for t, c in own.items() if c > least}
                        if n > least:
                            own[target] = n - least
                kept[part] = own
        out = [(p, t, c) for p, own in kept.items() for t, c in own.items()]
        yield pd.DataFrame(out, columns=["part", "parent", "freq"])

    return source.mapInPandas(scan, f"part bigint, parent {kind.simpleString()}, freq bigint")


def _above_share(counts: DataFrame, sizes: DataFrame, k: int) -> DataFrame:
    return counts.join(F.broadcast(sizes), "part").where(F.col("freq") * F.lit(k) > F.col("n_p")).select("part", "parent", "freq")


def exact_heavy(mid: DataFrame, k: int, parts: int, column: str = "mid", deal: str = "hash") -> DataFrame:
    """Targets with more than n_p/k of the rows of a logical partition, from counts of all targets."""
    rows = mid.select(pointee(mid, column).alias("parent"), logical_part("node", parts, deal).alias("part"))
    counts = rows.groupBy("part", "parent").agg(F.count(F.lit(1)).alias("freq"))
    return _above_share(counts, rows.groupBy("part").agg(F.count(F.lit(1)).alias("n_p")), k)


def candidates(mid: DataFrame, k: int, parts: int, deal: str = "hash") -> DataFrame:
    """``part, parent``: a few times k of a partition's targets, among them all with more than n_p/k of its requests.

    Numbers and strings go through the JVM's frequent-items sketch, whose error is below a third of that share at
    ``TRACKED`` entries for each wanted one; other types through the summary above.
    """
    kind = mid.select(pointee(mid, "mid").alias("p")).schema["p"].dataType
    if not isinstance(kind, (T.NumericType, T.StringType)):
        return local_heavy(mid, k, parts, deal=deal).select("part", "parent")
    rows = mid.select(pointee(mid, "mid").alias("parent"), logical_part("node", parts, deal).cast("bigint").alias("part"))
    top = rows.groupBy("part").agg(F.expr(f"approx_top_k(parent, {2 * k}, {TRACKED * k})").alias("top"))
    return top.select("part", F.explode("top.item").alias("parent"))


def heavy_targets(mid: DataFrame, k: int, parts: int = 8, exact: bool = False, deal: str = "hash") -> DataFrame:
    """``part, parent, freq``: the parents with more than n_p/k of a partition's requests, fewer than k each.

    A one-pass summary names candidates, at most 2k a partition, which include all such parents; a second pass counts
    the candidates alone and keeps those above the threshold.
    """
    if exact:
        return exact_heavy(mid, k, parts, deal=deal)
    found = candidates(mid, k, parts, deal)
    rows = mid.select(pointee(mid, "mid").alias("parent"), logical_part("node", parts, deal).cast("bigint").alias("part"))
    # candidates are at most 2k a partition, and partitions are named by the caller
    held = rows.join(F.broadcast(found) if 2 * k * parts <= BROADCAST_PARENTS else found, ["part", "parent"])
    counts = held.groupBy("part", "parent").agg(F.count(F.lit(1)).alias("freq"))
    return _above_share(counts, rows.groupBy("part").agg(F.count(F.lit(1)).alias("n_p")), k)


def requests(mid: DataFrame, mode: str, parts: int, deal: str = "hash") -> DataFrame:
    """Requests that each parent receives: ``parent, requests``, for the hot-spot measures."""
    asked = mid.select("node", pointee(mid, "mid").alias("parent")).withColumn("part", logical_part("node", parts, deal))
    if mode == "aggregate":
        asked = asked.select("part", "parent").distinct()
    return asked.groupBy("parent").agg(F.count(F.lit(1)).alias("requests"))
