"""Quality by a regularised quadratic discriminant over transformed document statistics.

Each class is a Gaussian over the statistics; its covariance is shrunk towards the pooled one and that towards a scaled
identity. The score compares log densities, by Mahalanobis distances through Cholesky factors that are computed once.
"""

from __future__ import annotations

import re
import zlib
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tributary.llm.common import over_batches, texts
from tributary.llm.linear import sigmoid
from tributary.plans.snapshot import Workspace

#: Labelled documents that the densities are fitted on, at most (the first by a hash of their id).
SAMPLE = 20_000
#: Shares of the pooled covariance in a class covariance, and of the scaled identity in both.
TO_POOLED, TO_IDENTITY = 0.1, 0.02
#: Log-density differences are divided by this before the logistic curve; statistics of a text are correlated beyond a Gaussian.
TEMPER = 2.0

STATISTICS = (
    "log_words", "word_length", "letters", "marks", "upper", "digits", "distinct_words", "repeats", "distinct_lines",
    "line_words", "symbol_words", "odd_ends", "ended", "bars", "longest_run", "distinct_pairs",
)
_SYMBOL = re.compile(r"[#$%&*|~^_=<>{}\[\]\\@+]")
_UPPER = re.compile(r"[A-ZÀ-ÖØ-Þ]")
_DIGIT = re.compile(r"[0-9]")
_MARK = re.compile(r"[^\w\s]")
_ODD_END = re.compile(r"(?:[^\w\s.,;:?\"')-]|!!)(?:\s|$)")
_ENDED = re.compile(r"[.?!](?:\s|$)")


def _logit(part: float, whole: float) -> float:
    return float(np.log((part + 0.5) / (whole - part + 0.5)))


def statistics(text: str) -> list[float]:
    """Transformed statistics of a text: counts as logarithms, shares as smoothed log odds."""
    words = text.split()
    n, chars = len(words), len(text)
    lines = [x for x in text.split("\n") if x.strip()]
    letters = sum(map(len, words))
    marks = len(_MARK.findall(text))
    upper = len(_UPPER.findall(text))
    same = run = most = 0
    for a, b in zip(words, words[1:], strict=False):
        if a == b:
            same += 1
            run += 1
            most = max(most, run)
        else:
            run = 0
    pairs = len(set(zip(words, words[1:], strict=False))) if n > 1 else 0
    # repeats grow with length even in good prose; the root of it is what a text can well hold
    return [
        float(np.log1p(n)), float(np.log1p(letters / max(1, n))), _logit(letters - marks, letters) if letters else 0.0, _logit(marks, letters), _logit(upper, letters),
        _logit(len(_DIGIT.findall(text)), letters), _logit(len(set(words)), n), _logit(same, max(0, n - 1)), _logit(len(set(lines)), len(lines)),
        float(np.log1p(n / max(1, len(lines)))), _logit(min(n, len(_SYMBOL.findall(text))), n), _logit(min(n, len(_ODD_END.findall(text))), n), _logit(min(n, len(_ENDED.findall(text))), n),
        _logit(min(n, text.count("|")), n), float(np.log1p(most)), _logit(pairs, max(0, n - 1)) if chars else 0.0,
    ]


@dataclass
class Discriminant:
    """Standardisation, and for each class its log prior, mean, inverse Cholesky factor and log determinant."""

    centre: np.ndarray
    scale: np.ndarray
    prior: np.ndarray
    means: list[np.ndarray]
    factors: list[np.ndarray]
    log_dets: list[float]

    def score(self, x: np.ndarray) -> np.ndarray:
        z = np.clip((x - self.centre) / self.scale, -8, 8)
        dens = []
        for k in (0, 1):
            w = self.factors[k] @ (z - self.means[k]).T
            dens.append(self.prior[k] - 0.5 * ((w**2).sum(axis=0) + self.log_dets[k]))
        return sigmoid((dens[1] - dens[0]) / TEMPER)


def fit(x: np.ndarray, y: np.ndarray) -> Discriminant:
    centre, scale = x.mean(axis=0), np.maximum(x.std(axis=0), 1e-6)
    z = np.clip((x - centre) / scale, -8, 8)
    groups = [z[y == k] for k in (0, 1)]
    means = [g.mean(axis=0) for g in groups]
    own = [np.cov(g.T, bias=True) if len(g) > 1 else np.eye(z.shape[1]) for g in groups]
    pooled = sum(len(g) * c for g, c in zip(groups, own, strict=True)) / len(z)
    factors, dets = [], []
    for c in own:
        mixed = (1 - TO_POOLED) * c + TO_POOLED * pooled
        mixed = (1 - TO_IDENTITY) * mixed + TO_IDENTITY * np.trace(mixed) / len(mixed) * np.eye(len(mixed)) + 1e-9 * np.eye(len(mixed))
        low = np.linalg.cholesky(mixed)
        # solved against the identity once; every batch then needs one product
        factors.append(np.tril(np.linalg.solve(low, np.eye(len(low)))))
        dets.append(2 * float(np.log(np.diag(low)).sum()))
    return Discriminant(centre, scale, np.log([len(g) / len(z) for g in groups]), means, factors, dets)


def held_out(doc: int | None) -> bool:
    """Rows that never teach: the crc32 of the id as text leaves 1 when divided by 3."""
    return zlib.crc32(str(doc).encode()) % 3 == 1


def train(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality") -> Discriminant | None:
    """Fitted on at most ``sample`` labelled rows that are not held out; None unless both labels occur."""
    ws = Workspace(docs.sparkSession, "quality")
    marked = labels.select(F.col(id_col).cast("bigint").alias("doc_id"), F.col(label_col).cast("int").alias("y")).where("doc_id is not null and y in (0, 1)")
    marked = marked.where(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 3 != 1).groupBy("doc_id").agg(F.max("y").alias("y"))
    picked = ws.put(marked.orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample), "picked")
    # at most ``sample`` rows are broadcast
    known = texts(docs, id_col, text_col).join(F.broadcast(picked), "doc_id").select("doc_id", "text", "y")

    def measured(b: pa.RecordBatch) -> pa.RecordBatch:
        x = [statistics(t) for t in b.column(1).to_pylist()]
        return pa.RecordBatch.from_arrays([b.column(0), b.column(2), pa.array(x, pa.list_(pa.float64()))], ["doc_id", "y", "x"])

    rows: pd.DataFrame = over_batches(known, "doc_id bigint, y int, x array<double>", measured).orderBy("doc_id").toPandas()
    ws.trim(0)
    if rows["y"].nunique() < 2:
        return None
    return fit(np.array(rows["x"].tolist()), rows["y"].to_numpy())


def score(docs: DataFrame, model: Discriminant | None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, held_out, score, predicted`` of every whole text, one row for each input row.

    Null and empty texts get the score of a text without words. Without a model every score is 0.5.
    A null id counts by its text ``None``.
    """

    def run(b: pa.RecordBatch) -> pa.RecordBatch:
        x = np.array([statistics(t) for t in b.column(1).to_pylist()])
        s = model.score(x) if model is not None else np.full(len(x), 0.5)
        held = [held_out(d) for d in b.column(0).to_pylist()]
        return pa.RecordBatch.from_arrays([b.column(0), pa.array(held), pa.array(s)], ["doc_id", "held_out", "score"])

    scored = over_batches(texts(docs, id_col, text_col), "doc_id bigint, held_out boolean, score double", run)
    return scored.withColumn("predicted", F.when(F.col("score") >= 0.5, 1).otherwise(0))
