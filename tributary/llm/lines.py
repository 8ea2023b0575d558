"""Line dedup by pairwise alignment.

Documents that share blocks are found through hashes of their shortest runs of lines with enough words, mostly single
lines: every shared run leads to the earliest document that holds it, so a line that a third of all documents share gives
each of them one pair and not one with every other. For each line that has to go the rarest of the shared runs around it
names the partner, so no shared block is left without a pair. Patience diff then anchors on the lines
that are unique in both, keeps the longest increasing run of anchors, grows it to whole common blocks and goes on between
them. Repeated and crossing blocks are looked up by their shortest runs with enough words, so that every common block
with enough words leaves the later document.
"""

from __future__ import annotations

import bisect
import hashlib
import struct

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tributary.llm.common import numbered, over_batches, set_aside
from tributary.plans.snapshot import Workspace

#: Words that a common block needs to be deleted.
MIN_WORDS = 5
#: Pairs that one earlier document has in a lot.
LOT = 256


def line_keys(text: str) -> tuple[list[int], list[int]]:
    """A hash and a number of words for each line; blank lines have hash 0. Case and the width of white space don't count."""
    keys, words = [], []
    for line in text.split("\n"):
        parts = line.split()
        words.append(len(parts))
        digest = hashlib.blake2b(" ".join(parts).lower().encode(), digest_size=8).digest()
        keys.append((int.from_bytes(digest, "little", signed=True) or 1) if parts else 0)
    return keys, words


def patience(a: list[int], b: list[int]) -> list[tuple[int, int]]:
    """Aligned positions of equal lines of two documents, increasing in both; stretches between anchors are aligned again."""
    taken: dict[int, int] = {}
    todo = [(0, len(a), 0, len(b))]
    while todo:
        low_i, end_i, low_j, end_j = todo.pop()
        chain, unique = _chain(a, b, low_i, end_i, low_j, end_j)
        stops = [*chain, (end_i, end_j)]
        for n, (i, j) in enumerate(chain):
            x, y = i, j
            while x >= low_i and y >= low_j and a[x] == b[y]:
                taken[y] = x
                x, y = x - 1, y - 1
            if unique and x >= low_i and y >= low_j:
                todo.append((low_i, x + 1, low_j, y + 1))
            x, y = i + 1, j + 1
            while x < stops[n + 1][0] and y < stops[n + 1][1] and a[x] == b[y]:
                taken[y] = x
                x, y = x + 1, y + 1
            low_i, low_j = x, y
        if unique and low_i < end_i and low_j < end_j:
            todo.append((low_i, end_i, low_j, end_j))
    return sorted((x, y) for y, x in taken.items())


def _chain(a: list[int], b: list[int], low_i: int, end_i: int, low_j: int, end_j: int) -> tuple[list[tuple[int, int]], bool]:
    """Anchors of a stretch: the longest increasing run of its lines that are unique in both, else its first common line; which of both."""
    many_a, many_b = _counts(a[low_i:end_i]), _counts(b[low_j:end_j])
    at_a = {a[i]: i for i in range(end_i - 1, low_i - 1, -1) if a[i]}
    anchors = [(at_a[b[j]], j) for j in range(low_j, end_j) if many_b.get(b[j]) == 1 == many_a.get(b[j])]
    if not anchors:
        # no line is unique in both: the first common line leads, as repeated lines have no better order
        return next(([(at_a[b[j]], j)] for j in range(low_j, end_j) if b[j] in at_a), []), False
    tails: list[int] = []
    back: list[int] = []
    heads: list[int] = []
    for n, (i, _) in enumerate(anchors):
        at = bisect.bisect_left(tails, i)
        back.append(heads[at - 1] if at else -1)
        tails[at : at + 1] = [i]
        heads[at : at + 1] = [n]
    chain, n = [], heads[-1]
    while n >= 0:
        chain.append(anchors[n])
        n = back[n]
    return chain[::-1], True


def _counts(keys: list[int]) -> dict[int, int]:
    out: dict[int, int] = {}
    for k in keys:
        if k:
            out[k] = out.get(k, 0) + 1
    return out


def windows(keys: list[int], words: list[int], least: int) -> list[tuple[int, int]]:
    """First and last lines of the shortest runs with ``least`` words: from each line on, up to each line and around blank lines.

    Runs begin and end with lines that are not blank. Any line of any longer run of ``least`` words lies in one of these inside it.
    """
    least = max(1, least)
    full = [i for i, k in enumerate(keys) if k]
    out = {(i, j) for i, j in zip(full, full[1:], strict=False) if j > i + 1 and words[i] + words[j] >= least}
    n, total = 0, 0
    for m, j in enumerate(full):
        total += words[j]
        while total - words[full[n]] >= least:
            total -= words[full[n]]
            n += 1
        if total >= least:
            out.add((full[n], j))
    n, total = len(full) - 1, 0
    for i in reversed(full):
        total += words[i]
        while total - words[full[n]] >= least:
            total -= words[full[n]]
            n -= 1
        if total >= least:
            out.add((i, full[n]))
    return sorted(out)


def run_hash(keys: list[int]) -> int:
    """A hash of consecutive lines."""
    return int.from_bytes(hashlib.blake2b(struct.pack(f"<{len(keys)}q", *keys), digest_size=8).digest(), "little", signed=True)


def common_blocks(a: list[int], b: list[int], words: list[int], least: int) -> list[int]:
    """Line numbers of ``b`` in blocks that are contiguous in both and have ``least`` words or more.

    The alignment finds those that keep their order; what it leaves, as repeated or crossing, is looked up run by run.
    Blank lines go inside a block, never at its ends.
    """
    out: set[int] = set()
    block: list[int] = []
    last = (-2, -2)
    for x, y in [*patience(a, b), (-9, -9)]:
        if (x, y) != (last[0] + 1, last[1] + 1):
            if sum(words[j] for j in block) >= max(1, least):
                while not b[block[0]]:
                    block.pop(0)
                while not b[block[-1]]:
                    block.pop()
                out.update(block)
            block = []
        block.append(y)
        last = (x, y)
    size = dict(zip(b, words, strict=True))
    left = [(i, j) for i, j in windows(b, words, least) if not out.issuperset(range(i, j + 1))]
    held = {tuple(a[i : j + 1]) for i, j in windows(a, [size.get(k, least) for k in a], least)} if left else set()
    for i, j in left:
        if tuple(b[i : j + 1]) in held:
            out.update(range(i, j + 1))
    return sorted(out)


def _sign(text: str):
    """Tells apart the texts of rows that repeat an id."""
    return F.xxhash64(F.coalesce(text, F.lit("")))


def cuts(docs: DataFrame, least: int = MIN_WORDS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, sign, removed`` of the texts that lose lines."""
    spark = docs.sparkSession
    ws = Workspace(spark, "lines")
    rows = docs.select(F.col(id_col).cast("bigint").alias("doc_id"), F.col(text_col).cast("string").alias("raw"))
    sign = _sign("raw").alias("sign")

    def keyed(b: pa.RecordBatch) -> pa.RecordBatch:
        keys, words = zip(*[line_keys(t) for t in b.column(2).to_pylist()], strict=True)
        return pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(keys, pa.list_(pa.int64())), pa.array(words, pa.list_(pa.int32()))], ["doc_id", "sign", "keys", "words"])

    fed = rows.where(F.col("doc_id").isNotNull() & F.col("raw").isNotNull()).select("doc_id", sign, "raw")
    lined = over_batches(fed, "doc_id bigint, sign bigint, keys array<bigint>, words array<int>", keyed)
    lined = ws.put(lined.dropDuplicates(["doc_id", "sign"]), "lines")

    def spelled(b: pa.RecordBatch) -> pa.RecordBatch:
        at, runs, starts, ends = [], [], [], []
        for n, (keys, words) in enumerate(zip(b.column(2).to_pylist(), b.column(3).to_pylist(), strict=True)):
            for i, j in windows(keys, words, least):
                at.append(n)
                runs.append(keys[i] if i == j else run_hash(keys[i : j + 1]))
                starts.append(i)
                ends.append(j)
        at = pa.array(at, pa.int64())
        return pa.RecordBatch.from_arrays([b.column(0).take(at), b.column(1).take(at), pa.array(runs, pa.int64()), pa.array(starts, pa.int32()), pa.array(ends, pa.int32())], ["doc_id", "sign", "run", "start", "stop"])

    runs = ws.put(over_batches(lined, "doc_id bigint, sign bigint, run bigint, start int, stop int", spelled), "runs")
    first = runs.groupBy("run").agg(F.min(F.struct("doc_id", "sign")).alias("first"), F.count(F.lit(1)).alias("held")).where("held > 1")
    # written, so that the join's two sides are plain shuffles, of which a run that very many documents hold can be split
    first = ws.put(first, "first")
    shared = runs.join(first, "run").where("first.doc_id < doc_id")
    lead = shared.withColumn("line", F.explode(F.sequence("start", "stop"))).groupBy("doc_id", "sign", "line").agg(F.min(F.struct("held", "first")).alias("rarest"))
    pairs = lead.select(F.col("rarest.first.doc_id").alias("x_id"), F.col("rarest.first.sign").alias("x_sign"), "doc_id", "sign").distinct()
    pairs = ws.put(pairs, "pairs")
    # a document that very many others share lines with meets them in lots: its lines are repeated once a lot
    busy = ws.put(pairs.groupBy("x_id", "x_sign").agg(F.ceil(F.count(F.lit(1)) / F.lit(LOT)).cast("int").alias("lots")), "busy")
    left = lined.select(F.col("doc_id").alias("x_id"), F.col("sign").alias("x_sign"), F.col("keys").alias("a")).join(busy, ["x_id", "x_sign"])
    left = left.withColumn("lot", F.explode(F.sequence(F.lit(0), F.col("lots") - 1))).drop("lots")
    few = ws.put(busy.where("lots > 1"), "busiest")
    dealt = pairs.join(few, ["x_id", "x_sign"], "left").withColumn("lot", F.pmod(F.xxhash64("doc_id", "sign"), F.coalesce("lots", F.lit(1))).cast("int")).drop("lots")
    right = lined.select("doc_id", "sign", F.col("keys").alias("b"), "words")
    both = dealt.join(left, ["x_id", "x_sign", "lot"]).join(right, ["doc_id", "sign"])

    def align(b: pa.RecordBatch) -> pa.RecordBatch:
        cut = [common_blocks(x, y, w, least) for x, y, w in zip(b.column(2).to_pylist(), b.column(3).to_pylist(), b.column(4).to_pylist(), strict=True)]
        return pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(cut, pa.list_(pa.int32()))], ["doc_id", "sign", "cut"])

    found = over_batches(both.select("doc_id", "sign", "a", "b", "words"), "doc_id bigint, sign bigint, cut array<int>", align)
    numbers = found.select("doc_id", "sign", F.explode("cut").alias("line")).distinct()
    gone = numbers.groupBy("doc_id", "sign").agg(F.sort_array(F.collect_list("line")).alias("removed"))
    gone = ws.put(gone, "cuts")
    ws.keep(gone)
    return gone


def dedup_rows(docs: DataFrame, least: int = MIN_WORDS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """All columns of ``docs`` with ``removed`` (line numbers from 0) and ``kept_text`` behind them; columns that have these names already get ``_given`` behind theirs."""
    names = set_aside(docs, ("removed", "kept_text")).columns
    kept, (at, text) = numbered(docs, id_col, text_col)
    gone = cuts(kept, least, at, text).select(F.col("doc_id").alias("cut_id"), F.col("sign").alias("cut_sign"), F.col("removed").alias("cut"))
    same = (F.col(at).cast("bigint") == F.col("cut_id")) & (_sign(text) == F.col("cut_sign"))
    out = kept.join(gone, same, "left").withColumn("removed", F.coalesce("cut", F.array().cast("array<int>"))).drop("cut_id", "cut_sign", "cut")
    lines = F.filter(F.split(text, "\n", -1), lambda x, i: ~F.array_contains("removed", i.cast("int")))
    return out.withColumn("kept_text", F.when(F.size("removed") == 0, F.col(text)).otherwise(F.array_join(lines, "\n"))).toDF(*names, "removed", "kept_text")


def dedup_lines(docs: DataFrame, least: int = MIN_WORDS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, n_lines, removed, text`` for each row: which lines go (from 0, sorted) and the text without them.

    Earlier means the smaller doc_id. Blank lines never align. A null text stays null and an empty one empty; a null id is
    never aligned. Rows that repeat an id are not aligned with each other; each text of such an id is aligned by itself.
    A text whose lines all go becomes empty.
    """
    done = dedup_rows(docs.select(F.col(id_col).cast("bigint").alias("doc_id"), F.col(text_col).cast("string").alias("raw")), least, "doc_id", "raw")
    n = F.when(F.col("raw").isNull(), 0).otherwise(F.size(F.split("raw", "\n", -1))).cast("bigint")
    return done.select("doc_id", n.alias("n_lines"), "removed", F.col("kept_text").alias("text"))
