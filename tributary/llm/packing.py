"""Best-fit packing of token pieces into sequences, planned on the histogram of lengths.

The plan needs only how many pieces have each length, at most ``capacity`` numbers
whatever the corpus, so it is made on the driver; what places the pieces is their rank
among those of equal length. Pieces above a third of the capacity meet at most in twos:
the longest left takes the longest that still fits beside it. All smaller ones then
go, longest first, to the tightest gap that takes them.
"""

from __future__ import annotations

import bisect
from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from tributary.llm.tokens import cut_pieces
from tributary.plans.snapshot import Workspace

#: Pieces of one length are ranked in so many groups, so that a length that a third of all rows share is not one task.
RANK_GROUPS = 512


class Gaps:
    """Open sequences by what is free in them; each entry is (first sequence, how many)."""

    def __init__(self, capacity: int):
        self.capacity = capacity
        self.runs: dict[int, list[tuple[int, int]]] = defaultdict(list)
        self.sizes: list[int] = []

    def put(self, free: int, first: int, count: int) -> None:
        if free > 0 and count > 0:
            if not self.runs[free]:
                bisect.insort(self.sizes, free)
            self.runs[free].append((first, count))

    def tightest(self, size: int) -> int | None:
        at = bisect.bisect_left(self.sizes, size)
        return self.sizes[at] if at < len(self.sizes) else None

    def take(self, free: int, most: int) -> tuple[int, int]:
        first, count = self.runs[free].pop()
        used = min(count, most)
        if used < count:
            self.runs[free].append((first + used, count - used))
        if not self.runs[free]:
            self.sizes.remove(free)
        return first, used


def plan(counts: dict[int, int], capacity: int) -> tuple[np.ndarray, int]:
    """Segments ``length, rank_from, count, sequence_from, offset`` and the number of sequences.

    In a segment the pieces of one length with consecutive ranks go to consecutive sequences.
    """
    left = {n: c for n, c in counts.items() if c}
    done: dict[int, int] = defaultdict(int)
    out: list[tuple[int, int, int, int, int]] = []
    gaps, sequences = Gaps(capacity), 0

    def place(length: int, count: int, first: int, offset: int) -> None:
        out.append((length, done[length], count, first, offset))
        done[length] += count
        left[length] -= count

    large = sorted(n for n in left if 3 * n > capacity)
    while large:
        a = large[-1]
        if not left[a]:
            large.pop()
            continue
        at = bisect.bisect_right(large, capacity - a) - 1
        while at >= 0 and (not left[large[at]] or large[at] == a and left[a] < 2):
            at -= 1
        b = large[at] if at >= 0 else 0
        count = left[a] if not b else left[a] // 2 if a == b else min(left[a], left[b])
        place(a, count, sequences, 0)
        if b:
            place(b, count, sequences, a)
        gaps.put(capacity - a - b, sequences, count)
        sequences += count
    for size in sorted((n for n in left if 3 * n <= capacity), reverse=True):
        while left[size]:
            free = gaps.tightest(size)
            if free is not None:
                first, count = gaps.take(free, left[size])
                place(size, count, first, capacity - free)
                gaps.put(free - size, first, count)
                continue
            fit = capacity // size
            full, rest = divmod(left[size], fit)
            for k in range(fit):
                if full:
                    place(size, full, sequences, k * size)
            gaps.put(capacity - fit * size, sequences, full)
            sequences += full
            for k in range(rest):
                place(size, 1, sequences, k * size)
            if rest:
                gaps.put(capacity - rest * size, sequences, 1)
                sequences += 1
    return np.asarray(out, dtype=np.int64).reshape(-1, 5), sequences


def ranked(pieces: DataFrame) -> DataFrame:
    """``rank`` of each piece among those of its length: rank in a group plus the groups before."""
    dealt = pieces.withColumn("grp", F.pmod(F.xxhash64("doc_id", "piece"), F.lit(RANK_GROUPS)).cast("int"))
    sizes = dealt.groupBy("length", "grp").agg(F.count(F.lit(1)).alias("n"))
    before = sizes.withColumn("shift", F.sum("n").over(W.partitionBy("length").orderBy("grp").rowsBetween(W.unboundedPreceding, -1)))
    within = F.row_number().over(W.partitionBy("length", "grp").orderBy("doc_id", "piece"))
    local = dealt.withColumn("local", within)
    joined = local.join(before.select("length", "grp", F.coalesce("shift", F.lit(0)).alias("shift")), ["length", "grp"])
    return joined.withColumn("rank", F.col("local") - 1 + F.col("shift")).drop("grp", "local", "shift")


def pack(docs: DataFrame, capacity: int = 4096, vocabulary: str = "word_bpe_49k.json", end_id: int = 1, keep_ids: bool = False, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row a piece: ``doc_id, piece, start, length, ids_crc32, sequence_id, offset[, ids]``.

    A null or empty text is one piece that holds the end id alone. Repeated rows are packed
    once each. An empty table gives an empty result. Sequences are gapless from offset 0.
    """
    ws = Workspace(docs.sparkSession, "packing")
    pieces = ws.put(cut_pieces(docs, capacity, vocabulary, end_id, keep_ids, id_col, text_col), "pieces")
    # at most ``capacity`` rows
    counts = {r["length"]: r["n"] for r in pieces.groupBy("length").agg(F.count(F.lit(1)).alias("n")).collect()}
    segments, _ = plan(counts, capacity)
    order = np.lexsort((segments[:, 1], segments[:, 0]))
    length, low, _, first, offset = (np.ascontiguousarray(segments[order, k]) for k in range(5))
    starts = np.searchsorted(length, np.arange(capacity + 2))

    def place(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            size, rank = b["length"].to_numpy(), b["rank"].to_numpy()
            at = np.empty(len(b), dtype=np.int64)
            for n in np.unique(size):
                mine = size == n
                a, z = starts[n], starts[n + 1]
                at[mine] = a + np.searchsorted(low[a:z], rank[mine], side="right") - 1
            yield b.drop(columns="rank").assign(sequence_id=first[at] + rank - low[at], offset=offset[at])

    schema = "doc_id bigint, piece int, start bigint, length bigint, ids_crc32 bigint" + (", ids array<int>" if keep_ids else "") + ", sequence_id bigint, offset bigint"
    cols = [c.split()[0] for c in schema.split(", ")]
    return ranked(pieces).mapInPandas(place, ", ".join(schema.split(", "))).select(*cols)
