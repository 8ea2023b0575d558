"""Toxicity by a chain of classifiers.

The labels say only whether a document is toxic, so the categories of the chain are learnt: clusters of the sample's
toxic documents by the features that they hold. Features are words and beginnings of words, the latter because languages inflect. Each
link is a linear model over features and the probabilities of all earlier categories; those
probabilities come out of fold while later links are trained, so that no link learns from a probability that had seen
its own label. The last link predicts toxicity itself.
"""

from __future__ import annotations

import re
from collections.abc import Iterable
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tributary.llm.common import over_batches, set_aside, texts
from tributary.llm.linear import fit_logistic, predict
from tributary.llm.vectors import kmeans
from tributary.plans.snapshot import Workspace

#: Labelled documents that the models are fitted on, at most (the first by a hash of their id).
SAMPLE = 20_000
#: Features: those with the clearest evidence in the sample, one for each toxic document but within these bounds; and how many
#: sampled documents hold one at least.
FEW, TERMS, LEAST = 64, 256, 2
#: Lengths of the beginnings of longer words that are features beside whole words.
HEADS = (4, 5, 6)
#: Ridge of the links.
RIDGE = 0.1
CATEGORIES, FOLDS = 3, 5
#: Documents at or above this probability are toxic.
THRESHOLD = 0.5

WORD = re.compile(r"[^\W\d_]+")


def features(text: str) -> set[str]:
    """Lower-case words, and beginnings of longer ones behind a caret."""
    words = set(WORD.findall(text.lower()))
    return words.union(*({"^" + w[:k] for w in words if len(w) > k} for k in HEADS))


@dataclass
class Chain:
    """The fitted chain: features, the centres of its categories and one weight vector a link."""

    terms: list[str]
    centres: np.ndarray
    links: list[np.ndarray]

    def __post_init__(self):
        self.place = {t: i for i, t in enumerate(self.terms)}
        self.words = frozenset(t for t in self.terms if t[0] != "^")
        self.heads = {k: frozenset(t[1:] for t in self.terms if t[0] == "^" and len(t) == k + 1) for k in HEADS}

    def held(self, text: str) -> list[int]:
        """Which features a text holds."""
        words = set(WORD.findall(text.lower()))
        out = [self.place[w] for w in words & self.words]
        for k, heads in self.heads.items():
            if heads:
                out += [self.place["^" + w] for w in {w[:k] for w in words if len(w) > k} & heads]
        return out

    def probabilities(self, rows: Iterable[list[int]]) -> np.ndarray:
        """One column a category, the last for toxicity, each fed by those before it. Only rows that hold a feature are worked out singly."""
        rows = list(rows)
        some = [i for i, r in enumerate(rows) if r]
        x = np.zeros((len(some) + 1, len(self.terms)))
        for k, i in enumerate(some):
            x[k, rows[i]] = 1.0
        for w in self.links:
            x = np.hstack([x, predict(w, x)[:, None]])
        p = x[:, len(self.terms) :]
        out = np.repeat(p[-1:], len(rows), axis=0)
        out[some] = p[:-1]
        return out


def categories(x: np.ndarray, toxic: np.ndarray, many: np.ndarray) -> np.ndarray:
    """Centres of the toxic rows that hold features, by their directions."""
    rows = np.repeat(x[(toxic > 0) & (x.sum(axis=1) > 0)], many[(toxic > 0) & (x.sum(axis=1) > 0)].astype(int), axis=0)
    if not len(rows):
        return np.zeros((0, x.shape[1]))
    return kmeans(rows / np.linalg.norm(rows, axis=1, keepdims=True), CATEGORIES)


def fit_chain(terms: list[str], x: np.ndarray, toxic: np.ndarray, many: np.ndarray, fold: np.ndarray) -> Chain:
    """Links over 0/1 feature columns; a toxic row is of the category whose centre it is nearest to."""
    centres = categories(x, toxic, many)
    unit = x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-9)
    near = np.argmin((centres**2).sum(1) - 2 * unit @ centres.T, axis=1) if len(centres) else np.zeros(len(x), int)
    goals = [toxic * (near == c) * (x.sum(axis=1) > 0) for c in range(CATEGORIES)] + [toxic]
    links = []
    for goal in goals:
        links.append(fit_logistic(x, goal, RIDGE, many=many))
        unseen = np.zeros(len(x))
        for k in range(FOLDS):
            out = fold == k
            if out.any() and (~out).any():
                unseen[out] = predict(fit_logistic(x[~out], goal[~out], RIDGE, many=many[~out]), x[out])
        x = np.hstack([x, unseen[:, None]])
    return Chain(terms, centres, links)


def _evidence(bad: Column, n: Column, toxic: int, total: int) -> Column:
    """Twice the log likelihood ratio of a feature's table against independence; 0 where it speaks against toxicity."""
    clean, rate = n - bad, toxic / total
    cell = lambda seen, due: F.when(seen > 0, seen * F.log(seen / due)).otherwise(0.0)
    missing_bad, missing_clean = F.lit(toxic) - bad, F.lit(total - toxic) - clean
    ratio = cell(bad, n * rate) + cell(clean, n * (1 - rate)) + cell(missing_bad, (total - n) * rate) + cell(missing_clean, (total - n) * (1 - rate))
    return F.when(bad > n * rate, 2 * ratio).otherwise(0.0)


def train(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic") -> Chain | None:
    """A chain from at most ``sample`` labelled documents; None without both kinds of labels or features that speak for toxicity.

    Rows without an id teach nothing. To the driver go only the chosen features and, folded, which of them the sampled documents hold.
    """
    ws = Workspace(docs.sparkSession, "toxicity")
    marked = labels.select(F.col(id_col).cast("bigint").alias("doc_id"), F.col(label_col).cast("int").alias("y")).where("doc_id is not null and y in (0, 1)")
    marked = marked.groupBy("doc_id").agg(F.max("y").alias("y"))
    picked = ws.put(marked.orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample), "picked")
    # at most ``sample`` rows are broadcast
    known = texts(docs, id_col, text_col).join(F.broadcast(picked), "doc_id")

    def spelt(b: pa.RecordBatch) -> pa.RecordBatch:
        held = [list(features(t)) for t in b.column(1).to_pylist()]
        return pa.RecordBatch.from_arrays([b.column(0), b.column(2), pa.array(held, pa.list_(pa.string()))], ["doc_id", "y", "held"])

    known = ws.put(over_batches(known.select("doc_id", "text", "y"), "doc_id bigint, y int, held array<string>", spelt), "features")
    sizes = known.agg(F.count(F.lit(1)).alias("n"), F.sum("y").alias("toxic")).first()
    n, toxic = sizes["n"], sizes["toxic"]
    if not n or not toxic or toxic == n:
        ws.trim(0)
        return None
    seen = known.select("y", F.explode("held").alias("term")).groupBy("term").agg(F.sum("y").alias("bad"), F.count(F.lit(1)).alias("n")).where(F.col("n") >= LEAST)
    seen = seen.select("term", _evidence(F.col("bad"), F.col("n"), toxic, n).alias("evidence")).where("evidence > 0")
    top = seen.orderBy(F.desc("evidence"), "term").limit(max(FEW, min(TERMS, toxic))).collect()
    if not top:
        ws.trim(0)
        return None
    terms = [r["term"] for r in top]
    place = {t: i for i, t in enumerate(terms)}
    own = F.array_sort(F.array_intersect("held", F.array(*[F.lit(t) for t in terms])))
    rows = known.groupBy(own.alias("held"), "y", F.pmod(F.xxhash64("doc_id"), F.lit(FOLDS)).alias("fold")).agg(F.count(F.lit(1)).alias("many"))
    rows = sorted(rows.collect(), key=lambda r: (r["held"], r["y"], r["fold"]))
    ws.trim(0)
    x = np.zeros((len(rows), len(terms)))
    for i, r in enumerate(rows):
        x[i, [place[t] for t in r["held"]]] = 1.0
    y, many, fold = (np.array([r[c] for r in rows], dtype=float) for c in ("y", "many", "fold"))
    return fit_chain(terms, x, y, many, fold)


def _probabilities(chain: Chain | None, text: Column) -> Column:
    """``categories, toxicity`` of a text; only the text leaves the JVM and only these come back."""

    @F.arrow_udf("categories array<double>, toxicity double")
    def run(column: pa.Array) -> pa.Array:
        held = [chain.held(t.as_py()) if chain else [] for t in column]
        p = chain.probabilities(held) if chain else np.zeros((len(held), CATEGORIES + 1))
        return pa.StructArray.from_arrays([pa.array(list(p[:, :-1]), pa.list_(pa.float64())), pa.array(p[:, -1])], ["categories", "toxicity"])

    return run(F.coalesce(text.cast("string"), F.lit("")))


def score(docs: DataFrame, chain: Chain | None, threshold: float = THRESHOLD, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, categories, toxicity, toxic`` of every whole text, one row for each input row.

    ``categories`` are the probabilities of the chain's categories. Null and empty texts hold no feature and get the
    chain's base probability; a null id stays null; repeated rows are scored alike; a very long text needs memory for its different
    words. Without a chain (no usable labels) nothing is called toxic. Other columns are not read.
    """
    rows = texts(docs, id_col, text_col).select("doc_id", _probabilities(chain, F.col("text")).alias("p"))
    return rows.select("doc_id", "p.categories", "p.toxicity").withColumn("toxic", F.col("toxicity") >= F.lit(threshold))


def score_rows(docs: DataFrame, chain: Chain | None, threshold: float = THRESHOLD, text_col: str = "text") -> DataFrame:
    """All columns of ``docs`` with ``toxicity`` and ``toxic`` behind them; columns that have these names already get ``_given`` behind theirs."""
    kept = set_aside(docs, ("toxicity", "toxic"))
    scored = kept.withColumn("toxicity", _probabilities(chain, F.col(text_col))["toxicity"])
    return scored.withColumn("toxic", F.col("toxicity") >= F.lit(threshold))
