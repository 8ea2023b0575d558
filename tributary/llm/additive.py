"""Nearest neighbours by largest inner product, through additive quantisation.

A vector is a sum of one codeword from each of several full-dimensional codebooks. Codebooks start as residual centroids and
are then solved for jointly; encoding keeps a beam of the best partial sums. A query's inner products with all codewords fill
a table; a candidate's estimate is the sum of its codes' entries. The stored norms of codes (what is left of each vector
beyond its code, as a length) bound how far an estimate can be off: the best estimates are ranked again by the exact
vectors, and so is whatever could still reach the k-th of them. Equal vectors are one candidate with its smallest ids.
Every row is indexed; only the codebooks come from a bounded sample.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from tributary.llm.common import over_batches
from tributary.llm.vectors import kmeans, sample_rows, usable, usual_length
from tributary.plans.snapshot import Workspace
from tributary.session import shuffle_partitions

#: Vectors that the codebooks are fitted on, at most; codebooks, codes in each, width of the beam, joint solutions.
SAMPLE, BOOKS, CODES, BEAM, SOLVES = 8192, 16, 256, 4, 1
#: Passes over the books in a joint solution.
SWEEPS = 8
#: Candidates in a block and queries in a party.
BLOCK, PARTY = 8192, 512
#: Parties whose nearest so far a task holds, about.
HELD = 64
#: Queries of a party that are looked up together.
LOOKS = 32
#: Of a block's candidates this share, and this multiple of k at least, is ranked exactly before the bound decides on the others.
SHARE, MULTIPLE = 0.03, 12


def train_books(x: np.ndarray, books: int = BOOKS, codes: int = CODES) -> np.ndarray:
    """``books x codes x length``: residual centroids, then joint least squares over the encoded sample, book after book."""
    codes = max(1, min(codes, len(x) // 2 or 1))
    left, out = x.copy(), []
    for m in range(books):
        c = kmeans(left, codes, rounds=8, seed=m + 1)
        left = left - c[np.argmin((c**2).sum(1) - 2 * left @ c.T, axis=1)]
        out.append(c)
    book = np.stack(out)
    for _ in range(SOLVES):
        z = encode(x, book)
        left = x - book[np.arange(books), z].sum(axis=1)
        for _ in range(SWEEPS):
            for m in range(books):
                # with the other books held, a codeword's best value is what its vectors have left on average
                total = np.zeros_like(book[m])
                np.add.at(total, z[:, m], left)
                step = total / (np.bincount(z[:, m], minlength=codes) + 0.1)[:, None]
                book[m] += step
                left -= step[z[:, m]]
    return book


def encode(x: np.ndarray, book: np.ndarray, beam: int = BEAM) -> np.ndarray:
    """Codes by beam search: of all extensions of the kept partial sums the best ``beam`` go on."""
    books, codes, _ = book.shape
    flat = book.reshape(books * codes, -1).astype(np.float32)
    norms = (flat**2).sum(axis=1)
    out = []
    for at in range(0, len(x), 1024):
        part = x[at : at + 1024].astype(np.float32)
        n = len(part)
        # what each kept partial sum leaves of its vector, and the codes that made it
        left, z = part[:, None, :], np.zeros((n, 1, 0), dtype=np.uint8)
        for m in range(books):
            own = slice(m * codes, (m + 1) * codes)
            cost = (left**2).sum(axis=2)[:, :, None] + norms[own] - 2 * left @ flat[own].T
            cost = cost.reshape(n, -1)
            width = min(beam, cost.shape[1])
            best = np.argpartition(cost, width - 1, axis=1)[:, :width]
            parent, code = best // codes, best % codes
            left = np.take_along_axis(left, parent[:, :, None], 1) - book[m].astype(np.float32)[code]
            z = np.concatenate([np.take_along_axis(z, parent[:, :, None], 1), code[:, :, None].astype(np.uint8)], axis=2)
        out.append(z[np.arange(n), np.argmin((left**2).sum(axis=2), axis=1)])
    return np.concatenate(out) if out else np.zeros((0, books), np.uint8)


def trained_books(sample: DataFrame) -> np.ndarray:
    """:func:`train_books` over the ``vector`` rows of one partition: an executor trains, the driver gets the codebooks alone."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        x = [np.asarray(v, dtype=np.float64) for b in batches for v in b.column(0).to_pylist()]
        if x:
            book = train_books(np.stack(x))
            yield pa.RecordBatch.from_arrays([pa.array([book.shape], pa.list_(pa.int32())), pa.array([book.tobytes()], pa.binary())], ["shape", "book"])

    row = sample.mapInArrow(run, "shape array<int>, book binary").first()
    return np.frombuffer(row["book"], np.float64).reshape(row["shape"])


def _packed(df: DataFrame, group: str, ws: Workspace, name: str, book: np.ndarray | None) -> DataFrame:
    """One row a group: ids (of each vector ``counts`` many), vectors and, with codebooks, codes and residual norms, as packed bytes."""
    listed = df.groupBy(group).agg(F.collect_list(F.struct("ids", "embedding")).alias("rows"))

    def run(b: pa.RecordBatch) -> pa.RecordBatch:
        ids, counts, vectors, codes, norms = [], [], [], [], []
        for rows in b.column(1).to_pylist():
            x = np.array([r["embedding"] for r in rows], dtype=np.float32)
            ids.append(np.array([i for r in rows for i in r["ids"]], dtype=np.int64).tobytes())
            counts.append(np.array([len(r["ids"]) for r in rows], dtype=np.int64).tobytes())
            vectors.append(x.tobytes())
            z = encode(x.astype(np.float64), book) if book is not None else np.zeros((0, 1), np.uint8)
            rest = np.linalg.norm(x - book[np.arange(len(book)), z].sum(axis=1), axis=1) if book is not None else np.zeros(0)
            codes.append(np.ascontiguousarray(z.T).tobytes())
            norms.append(rest.astype(np.float32).tobytes())
        return pa.RecordBatch.from_arrays([b.column(0), *[pa.array(v, pa.binary()) for v in (ids, counts, vectors, codes, norms)]], [group, "ids", "counts", "vectors", "codes", "norms"])

    return ws.put(over_batches(listed, f"{group} int, ids binary, counts binary, vectors binary, codes binary, norms binary", run), name)


def distinct_vectors(fed: DataFrame, k: int) -> DataFrame:
    """``embedding, ids, node``: for each distinct vector its rows with the ``k + 1`` smallest ids, ``k`` of each id at most, and the smallest.

    No query takes more of a vector's rows than ``k``, and it passes over one id, its own.
    """
    rows = fed.groupBy("embedding", "vec_id").agg(F.count(F.lit(1)).alias("copies"))
    order = W.partitionBy("embedding").orderBy("vec_id")
    rows = rows.withColumn("nth", F.row_number().over(order)).where(F.col("nth") <= k + 1)
    same = F.array_repeat(F.col("vec_id"), F.least("copies", F.lit(k)).cast("int"))
    return rows.groupBy("embedding").agg(F.sort_array(F.flatten(F.collect_list(same))).alias("ids"), F.min("vec_id").alias("node"))


def search(rows: DataFrame, every: int = 20, k: int = 20, share: float = SHARE, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """``query_id, rank, vec_id, score``: for each row whose id is divisible by ``every`` the ``k`` nearest others.

    Vectors that are null, empty, zero, of another length than the usual one, or that hold a null or non-finite component take
    no part, nor do rows with a null id. Repeated ids are candidates each, but never of a query with their id; a query
    that is repeated with its vector is asked once. Ties go to the smaller id. Fewer candidates than ``k`` are all returned.
    """
    spark = rows.sparkSession
    ws = Workspace(spark, "additive")
    fed = rows.select(F.col(id_col).cast("bigint").alias("vec_id"), F.col(vector_col).cast("array<float>").alias("embedding")).where(F.col("vec_id").isNotNull() & usable())
    fed = ws.put(fed, "vectors")
    length = usual_length(fed)
    result = "query_id bigint, rank int, vec_id bigint, score double"
    if not length:
        return spark.createDataFrame([], result)
    fed = fed.where(F.size("embedding") == length)
    classes = ws.put(distinct_vectors(fed, k), "classes")
    stated = fed.where(F.col("vec_id") % every == 0).select("embedding", F.array("vec_id").alias("ids")).distinct()
    n, asked = classes.count(), stated.count()
    book = trained_books(sample_rows(classes, "node", "embedding", SAMPLE))
    blocks, parties = max(1, math.ceil(n / BLOCK)), max(1, math.ceil(asked / PARTY))
    # ids that repeat are told apart by their vectors, so that no id can fill a block
    spread = F.xxhash64("ids", "embedding")
    base = _packed(classes.withColumn("block", F.pmod(spread, F.lit(blocks)).cast("int")), "block", ws, "blocks", book)
    queries = _packed(stated.withColumn("party", F.pmod(spread, F.lit(parties)).cast("int")), "party", ws, "parties", None)
    ws.keep(base, queries)
    # the stated queries meet all rows block by block: a product that is read where its sides lie, so that neither is written again for
    # each row of the other; a task goes through its blocks with its parties and hands on only the nearest of all of them
    tasks = max(-(-parties // HELD), min(parties, shuffle_partitions(spark)))
    sent = queries.select("party", F.col("ids").alias("q_ids"), F.col("vectors").alias("q_vectors")).repartition(tasks)
    met = base.coalesce(max(1, min(blocks, -(-2 * spark.sparkContext.defaultParallelism // tasks)))).hint("shuffle_replicate_nl").crossJoin(sent)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        nearest: dict[int, list] = {}
        for b in batches:
            for i in range(b.num_rows):
                one = b.slice(i, 1)
                meet(one, nearest.setdefault(one.column("party")[0].as_py(), []))
            pa.default_memory_pool().release_unused()
        for held in nearest.values():
            for at in range(0, len(held), PARTY):
                some = held[at : at + PARTY]
                qs = [np.full(len(own), q) for q, own, _ in some]
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(v)) for v in (qs, [own for _, own, _ in some], [score for _, _, score in some])], ["query_id", "vec_id", "score"])

    def meet(b: pa.RecordBatch, held: list) -> None:
        """A party meets a block; ``held`` has its queries with the ids and scores of their nearest so far."""
        raw = {name: b.column(name)[0].as_buffer() for name in ("q_ids", "q_vectors", "ids", "counts", "vectors", "codes", "norms")}
        q_ids, ids = np.frombuffer(raw["q_ids"], np.int64), np.frombuffer(raw["ids"], np.int64)
        held.extend([] if held else [(q, np.zeros(0, np.int64), np.zeros(0)) for q in q_ids])
        q = np.frombuffer(raw["q_vectors"], np.float32).reshape(-1, length).astype(np.float64)
        x = np.frombuffer(raw["vectors"], np.float32).reshape(-1, length).astype(np.float64)
        z = np.frombuffer(raw["codes"], np.uint8).reshape(len(book), -1)
        norms, ends = np.frombuffer(raw["norms"], np.float32), np.cumsum(np.frombuffer(raw["counts"], np.int64))
        starts = np.concatenate([[0], ends[:-1]])
        lone, several = ids[starts], ids[starts] != ids[ends - 1]
        longest = float(np.sqrt((x**2).sum(1).max()))
        tables = np.einsum("ql,mcl->qmc", q, book).astype(np.float32)
        sizes, most_of = np.linalg.norm(q, axis=1), np.abs(tables).max(axis=2).sum(axis=1)
        width = min(len(x), max(MULTIPLE * k, math.ceil(share * len(x))))
        for low in range(0, len(q_ids), LOOKS):
            # a few queries at a time look their tables up for all candidates
            some = slice(low, low + LOOKS)
            every = np.zeros((len(q_ids[some]), len(x)), np.float32)
            for m in range(len(book)):
                every += tables[some, m][:, z[m]]
            free = several[None, :] | (lone[None, :] != q_ids[some, None])
            # an estimate can be short by the residual's share along the query; a typical one has its length over the root of the dimension
            guess = np.where(free, every + (sizes[some, None] / math.sqrt(length)).astype(np.float32) * norms, -np.inf)
            # the best estimates, with all that tie with the last of them
            firsts = guess >= np.partition(guess, len(x) - width, axis=1)[:, len(x) - width, None]
            for r in range(len(every)):
                at, size = low + r, sizes[low + r]
                first = firsts[r] & free[r]
                top = np.flatnonzero(first)
                score = x[top] @ q[at]
                known = held[at][2]
                if len(top) >= k or len(known) >= k:
                    # what is left can exceed its sum by its whole residual along the query, and by the rounding of single precision
                    least = max(np.partition(score, len(top) - k)[len(top) - k] if len(top) >= k else -np.inf, known[k - 1] if len(known) >= k else -np.inf)
                    most = every[r] + size * 1.0001 * norms.astype(np.float64) + 1e-4 * size * longest + 1e-5 * most_of[at]
                    rest = np.flatnonzero((most >= least) & free[r] & ~first)
                    top, score = np.concatenate([top, rest]), np.concatenate([score, x[rest] @ q[at]])
                if len(top) > k:
                    best = score >= np.partition(score, len(top) - k)[len(top) - k]
                    top, score = top[best], score[best]
                own = np.concatenate([np.arange(starts[c], ends[c]) for c in top]) if len(top) else np.zeros(0, np.int64)
                score = np.repeat(score, (ends - starts)[top])[ids[own] != q_ids[at]]
                own = ids[own][ids[own] != q_ids[at]]
                own, score = np.concatenate([held[at][1], own]), np.concatenate([known, score])
                order = np.lexsort((own, -score))[:k]
                held[at] = (q_ids[at], own[order], score[order])

    found = met.select("party", "q_ids", "q_vectors", "ids", "counts", "vectors", "codes", "norms").mapInArrow(run, "query_id bigint, vec_id bigint, score double")
    order = W.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
