"""Embedding near duplicates by an inverted multi-index.

Unit vectors are cut into halves; each half has its own codebook, and the pairs of codes form a grid of cells. A
vector lies in the cell of its nearest codes and looks into other cells in the order of how far beyond their borders a
neighbour would have to lie (multi-sequence traversal), until no neighbour can lie further: the borders of both halves bound the
distance from below, and the threshold bounds it from above. A target recall below one stops earlier, by a model of random
differences. What it meets there is compared in double precision.

Equal vectors of one label are one class and compared once. Cells are cut into blocks of bounded size for comparison, so
that a cell with a third of all vectors is many tasks. Links are counted where they are found; of the links of a block only a
spanning forest is kept, which has the same components.
"""

from __future__ import annotations

import math
from statistics import NormalDist

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from tributary.llm.common import link_components, over_batches
from tributary.llm.vectors import bounded_sample, kmeans, usable, usual_length
from tributary.plans.snapshot import Workspace

#: Vectors that the codebooks are fitted on, at most.
SAMPLE = 20_000
#: Vectors wanted in a cell, codes in a codebook at most.
CELL, CODES = 1024, 1024
#: Rows of a block: those that lie in the cell and those that look into it.
BLOCK, VISITORS = 1024, 4096
#: Share of the neighbours at the threshold that the traversal has to reach: all.
RECALL = 1.0
#: What rounding can add to a distance.
SLACK = 1e-9


def code_gaps(codes: np.ndarray) -> np.ndarray:
    """How far codes are from each other."""
    return np.sqrt(np.maximum((codes**2).sum(1)[:, None] - 2 * codes @ codes.T + (codes**2).sum(1), 0))


def border_distances(x: np.ndarray, codes: np.ndarray, gaps: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """For each row its nearest code, and how far from it the border of every code's region is at least."""
    gaps = code_gaps(codes) if gaps is None else gaps
    d = (x**2).sum(1)[:, None] - 2 * x @ codes.T + (codes**2).sum(1)
    near = np.argmin(d, axis=1)
    beyond = (d - d[np.arange(len(x)), near][:, None]) / np.maximum(2 * gaps[near], 1e-12)
    # codes that are one and the same have no border between them
    beyond[gaps[near] < 1e-9] = 0
    return near, np.maximum(beyond, 0)


def traverse(h1: np.ndarray, h2: np.ndarray, reach: float) -> list[int]:
    """Cells by growing distance ``h1^2 + h2^2`` of their borders, up to ``reach``; cell = first code * codes + second."""
    a, b = np.argsort(h1, kind="stable"), np.argsort(h2, kind="stable")
    s1, s2 = h1[a] ** 2, h2[b] ** 2
    out, limit = [], reach * reach
    for i in range(len(a)):
        if s1[i] > limit:
            break
        stop = int(np.searchsorted(s2, limit - s1[i], side="right"))
        out.extend(int(a[i]) * len(h2) + int(j) for j in b[:stop])
    return out


def reach_for(cosine: float, length: int, recall: float) -> float:
    """How far past borders neighbours at the threshold can lie: as far as unit vectors of that cosine are apart. For less than
    full recall a difference of that size is taken to have a random direction, with a normal share along any border's
    normal; the quantile leaves out less than one minus ``recall``."""
    r = math.sqrt(max(0.0, 2 - 2 * cosine)) + SLACK
    if recall >= 1:
        return r
    z = NormalDist().inv_cdf(1 - (1 - recall) / 2)
    return min(r, z * r / math.sqrt(max(1, length)))


def _forest(i: np.ndarray, j: np.ndarray, left: np.ndarray, right: np.ndarray) -> set[tuple[int, int]]:
    """Edges with the components of the links (i, j): every vector to the smallest it is joined with."""
    la, lb = left.copy(), right.copy()
    while True:
        na, nb = la.copy(), lb.copy()
        np.minimum.at(na, i, nb[j])
        np.minimum.at(nb, j, na[i])
        if (na == la).all() and (nb == lb).all():
            break
        la, lb = na, nb
    pairs = np.concatenate([np.stack([left[np.unique(i)], la[np.unique(i)]], 1), np.stack([right[np.unique(j)], lb[np.unique(j)]], 1)])
    return {(int(a), int(b)) for a, b in pairs if a != b}


def near_vectors(rows: DataFrame, cosine: float = 0.98, recall: float = RECALL, cell: int = CELL, codes: int = CODES, id_col: str = "vec_id", vector_col: str = "embedding", label_col: str = "label") -> DataFrame:
    """``vec_id, n_links, component_id, kept`` for every row.

    Only vectors of equal, non-null label and equal length are compared. Vectors that are null, empty, zero or hold a null or
    non-finite component, and those without a label, are linked with nothing. A null id keeps its row, unlinked. Repeated
    rows are vectors like others, and so are different vectors that repeat an id. Vectors of another length than the usual one share one
    cell a length. The grid has as many cells as the largest label fills with ``cell`` vectors each, ``codes`` a half at most. At full
    recall all links are found and counted at both ends; below it a pair that only one end's traversal meets counts there alone.
    """
    spark = rows.sparkSession
    ws = Workspace(spark, "multi-index")
    fed = rows.select(F.col(id_col).cast("bigint").alias("vec_id"), F.col(vector_col).cast("array<float>").alias("embedding"), F.col(label_col).cast("bigint").alias("label"))
    fed = ws.put(fed.withColumn("ok", usable() & F.col("label").isNotNull() & F.col("vec_id").isNotNull()), "rows")
    live = fed.where("ok")
    classes = live.groupBy("label", "embedding").agg(F.min("vec_id").alias("first"), F.count(F.lit(1)).alias("copies"))
    # the smallest id names a class, but for classes that share it
    nth = F.row_number().over(W.partitionBy("first").orderBy("label", F.xxhash64("embedding"), "embedding"))
    classes = ws.put(classes.withColumn("node", F.when(nth == 1, F.col("first")).otherwise(F.xxhash64("first", nth))), "classes")
    length = usual_length(classes)
    if not length:
        return fed.select("vec_id", F.lit(0).cast("bigint").alias("n_links"), F.col("vec_id").alias("component_id"), F.lit(True).alias("kept"))
    sample = bounded_sample(classes.where(F.size("embedding") == length), "node", "embedding", SAMPLE)
    sample /= np.linalg.norm(sample, axis=1, keepdims=True)
    most = classes.groupBy("label").count().agg(F.max("count")).first()[0]
    k, half = max(1, min(codes, round(math.sqrt(most / cell)))), max(1, length // 2)
    books = kmeans(sample[:, :half], k), kmeans(sample[:, half:], k) if length > 1 else np.zeros((1, 0))
    gaps = [code_gaps(book) for book in books]
    reach = reach_for(cosine, length, recall)

    def place(b: pa.RecordBatch) -> pa.RecordBatch:
        cells, visits = [], []
        vectors = b.column(0).to_pylist()
        usual = [i for i, v in enumerate(vectors) if len(v) == length]
        found: dict[int, tuple[int, list[int]]] = {}
        if usual:
            x = np.array([vectors[i] for i in usual], dtype=np.float64)
            x /= np.linalg.norm(x, axis=1, keepdims=True)
            n1, h1 = border_distances(x[:, :half], books[0], gaps[0])
            n2, h2 = border_distances(x[:, half:], books[1], gaps[1]) if length > 1 else (np.zeros(len(x), int), np.zeros((len(x), 1)))
            for r, i in enumerate(usual):
                found[i] = int(n1[r]) * len(books[1]) + int(n2[r]), traverse(h1[r], h2[r], reach)
        for i, v in enumerate(vectors):
            cell, visit = found.get(i, (-len(v), [-len(v)]))
            cells.append(cell)
            visits.append(visit)
        return pa.RecordBatch.from_arrays([b.column(k) for k in range(4)] + [pa.array(cells, pa.int64()), pa.array(visits, pa.list_(pa.int64()))], ["embedding", "node", "copies", "label", "cell", "visits"])

    schema = "embedding array<float>, node bigint, copies bigint, label bigint, cell bigint, visits array<bigint>"
    placed = ws.put(over_batches(classes.select("embedding", "node", "copies", "label"), schema, place), "cells")
    looks = placed.select("label", "node", "embedding", F.explode("visits").alias("cell"))
    lie = placed.groupBy("label", "cell").agg(F.ceil(F.count(F.lit(1)) / F.lit(BLOCK)).cast("int").alias("blocks"))
    come = looks.groupBy("label", "cell").agg(F.ceil(F.count(F.lit(1)) / F.lit(VISITORS)).cast("int").alias("parties"))
    grid = ws.put(lie.join(come, ["label", "cell"]), "grid")

    def deal(n: str) -> F.Column:
        return F.pmod(F.xxhash64("node"), F.col(n)).cast("int")

    def every(n: str) -> F.Column:
        return F.explode(F.sequence(F.lit(0), F.col(n) - 1))

    residents = placed.select("label", "cell", "node", "copies", "embedding").join(grid, ["label", "cell"])
    residents = residents.withColumn("block", deal("blocks")).withColumn("party", every("parties")).drop("blocks", "parties")
    visitors = looks.join(grid, ["label", "cell"]).withColumn("party", deal("parties")).withColumn("block", every("blocks")).drop("blocks", "parties")
    key = ["label", "cell", "block", "party"]

    def unit(vectors: pd.Series) -> np.ndarray:
        x = np.array(vectors.tolist(), dtype=np.float64)
        return x / np.linalg.norm(x, axis=1, keepdims=True)

    def compare(here: pd.DataFrame, there: pd.DataFrame) -> pd.DataFrame:
        if not len(here) or not len(there):
            return pd.DataFrame({"node": [], "other": [], "links": []}).astype("int64")
        a, b = there["visitor"].to_numpy(), here["node"].to_numpy()
        x, y, copies = unit(there["vector"]), unit(here["embedding"]), here["copies"].to_numpy()
        ii, jj = [], []
        for at in range(0, len(a), 512):
            i, j = np.nonzero((x[at : at + 512] @ y.T >= cosine) & (a[at : at + 512, None] != b[None, :]))
            ii.append(i + at)
            jj.append(j)
        i, j = np.concatenate(ii), np.concatenate(jj)
        n = np.bincount(i, weights=copies[j], minlength=len(a)).astype(np.int64)
        out = [(int(v), int(v), int(c)) for v, c in zip(a, n, strict=True) if c]
        out += [(p, q, 0) for p, q in _forest(i, j, a, b)]
        return pd.DataFrame(out, columns=["node", "other", "links"]).astype("int64")

    visitors = visitors.select(*[F.col(c).alias(f"at_{c}") for c in key], F.col("node").alias("visitor"), F.col("embedding").alias("vector"))
    met = residents.groupBy(*key).cogroup(visitors.groupBy(*[f"at_{c}" for c in key])).applyInPandas(compare, "node bigint, other bigint, links bigint")
    met = ws.put(met, "met")
    parts = link_components(ws, met.where("node <> other"), "node", "other")
    ws.keep(fed, classes, met, parts)
    # components are named by the smallest id in them, which need not be the smallest name of a class
    parts = classes.select("node", "first").join(parts, "node")
    least = parts.groupBy("component").agg(F.min("first").alias("root"))
    parts = parts.join(least, "component").select("node", "root")
    counts = met.groupBy("node").agg(F.sum("links").alias("links"))
    joined = classes.join(counts, "node", "left").join(parts, "node", "left")
    joined = joined.select("label", "embedding", (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"), F.coalesce("root", "first").alias("component_id"))
    # only classes with links travel back by their vectors; all other rows stand alone
    linked = joined.where("n_links > 0")
    back = fed.join(linked, ["label", "embedding"], "left")
    ok = F.col("ok") & F.col("n_links").isNotNull()
    out = back.select("vec_id", F.when(ok, F.col("n_links")).otherwise(F.lit(0)).cast("bigint").alias("n_links"), F.when(ok, F.col("component_id")).otherwise(F.col("vec_id")).alias("component_id"))
    return out.withColumn("kept", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(True)))


def near_vectors_sql(cosine: float = 0.98) -> str:
    """DuckDB SQL that compares all pairs of a label."""
    return f"""
    with recursive v as (
      select vec_id, label, embedding::double[] as x from embeddings
      where label is not null and embedding is not null and len(list_filter(embedding, lambda c: c is null or isnan(c) or isinf(c))) = 0
        and len(list_filter(embedding, lambda c: c <> 0)) > 0),
    e as (select a.vec_id as u, b.vec_id as v from v a join v b on a.label = b.label and a.vec_id <> b.vec_id and len(a.x) = len(b.x)
          where list_cosine_similarity(a.x, b.x) >= {cosine}),
    n as (select u, count(*) as n from e group by u),
    cc(node, lab) using key (node) as (
      select distinct u, u from e
      union select e.v, min(r.lab) from cc r join e on e.u = r.node join recurring.cc c on c.node = e.v where r.lab < c.lab group by e.v)
    select vec_id, coalesce(n, 0)::bigint as n_links, coalesce(lab, vec_id) as component_id, coalesce(lab, vec_id) = vec_id as kept
    from embeddings left join n on u = vec_id left join cc on node = vec_id"""
