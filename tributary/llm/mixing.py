"""Mixing sources to target weights by entropy balancing.

Every document gets a rate, how often the mix takes it. Rates stay as close as possible, in relative entropy
over documents, to taking each once, while the words of each source come to its target and no rate exceeds a bound. The dual of that problem
is convex and has one unknown a source, the multiplier of its words: a document's rate is the exponential of the multiplier times its
size, cut off at the bound. Newton steps on all multipliers at once find the minimum; gradient and curvature are sums over the
table of (source, size, documents). Rates become whole copies by carrying the error in words from one document to the
next inside small groups.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tributary.llm.common import numbered, row_key
from tributary.plans.snapshot import Workspace
from tributary.sources.model import dense_ranks

#: Words of a text.
WORD = "[^\\x20\\x09-\\x0D]+"
#: Copies of one document at most, and so the largest multiple of a source.
MOST = 3
#: Documents whose rounding errors cancel together, on average.
GROUP = 512
#: Steps after which an unfinished balance is an error; how far a source may be off, as a share of its target.
NEWTON_STEPS, CLOSE = 100, 1e-9


def source_targets(ws: Workspace, histogram: DataFrame, weights: tuple[float, ...] = (5.0, 2.0, 1.0), most: float = MOST, share: float = 1.0) -> DataFrame:
    """``source, source_size, n_docs, target`` from (source, size, n): weights cycle over the sources by code point, null last.

    A target stops at ``most`` times its source; what is over is shared among the others by weight, again and
    again until none is above. The loop moves a few sums to the driver and ends after at most as many rounds as
    there are sources; in practice a handful.
    """
    per = ws.put(histogram.groupBy("source").agg(F.sum(F.col("size") * F.col("n")).alias("source_size"), F.sum("n").alias("n_docs")), "sources")
    named = dense_ranks(ws, per.where("source is not null"), "source")
    n_named = F.lit(named.count())
    cycle = F.array(*[F.lit(float(w)) for w in weights])
    at = per.join(named, "source", "left").withColumn("place", F.coalesce("rank", n_named))
    state = at.withColumn("weight", F.element_at(cycle, (F.pmod("place", F.lit(len(weights))) + 1).cast("int")))
    state = ws.put(state.select("source", "source_size", "n_docs", "weight", F.lit(False).alias("full")), "shares")
    total = (state.agg(F.sum("source_size")).first()[0] or 0) * share
    while True:
        got = state.agg(
            F.sum(F.when(F.col("full"), F.col("source_size") * F.lit(float(most))).otherwise(0.0)).alias("used"),
            F.sum(F.when(~F.col("full"), F.col("weight")).otherwise(0.0)).alias("open"),
        ).first()
        per_weight = (total - (got["used"] or 0.0)) / got["open"] if got["open"] else 0.0
        above = ~F.col("full") & (F.col("weight") * F.lit(per_weight) > F.col("source_size") * F.lit(float(most)))
        state, seen = ws.cut(state.withColumn("now", above).withColumn("full", F.col("full") | F.col("now")), "shares", {"n": F.count_if("now")})
        state = state.drop("now")
        if not seen["n"]:
            break
    target = F.when(F.col("full"), F.col("source_size") * F.lit(float(most))).otherwise(F.col("weight") * F.lit(per_weight))
    return state.select("source", "source_size", "n_docs", target.alias("target"))


def tilted_rates(ws: Workspace, targets: DataFrame, histogram: DataFrame, most: int = MOST) -> tuple[DataFrame, int]:
    """Adds ``tilt`` to ``targets``: the multiplier by words over the source's mean size, null where every rate is ``most`` or nothing is to take.

    A source's words under a tilt are the sum of ``size * min(most, exp(tilt * size / mean))``, which grows with it. Newton steps that
    leave the bracket of tilts known to be too low and too high are halved into it, so that the loop ends for any sizes;
    if it has not after ``NEWTON_STEPS`` steps, that is an error.
    """
    mean = F.col("source_size") / F.col("n_words")
    full = F.col("target") >= F.col("source_size") * F.lit(float(most)) * (1 - 1e-12)
    live = (F.col("source_size") > 0) & (F.col("target") > 0) & ~full
    worded = histogram.where("size > 0").groupBy("source").agg(F.sum("n").alias("n_words"))
    on = targets["source"].eqNullSafe(worded["source"])
    state = targets.join(worded, on, "left").drop(worded["source"]).withColumn("mean", mean)
    # one word at least is in a text: at the upper end all rates are at the bound, at the lower one the words fall short
    low, high = F.log(F.col("target") / F.col("source_size")) * F.col("mean"), F.lit(math.log(most)) * F.col("mean")
    state = state.withColumns({"tilt": F.when(live, F.lit(0.0)), "low": F.when(live, F.least(low, F.lit(0.0))), "high": F.when(live, high), "off": F.lit(None).cast("double")})
    names = state.columns
    state = ws.put(state, "tilt")
    for rounds in range(1, NEWTON_STEPS + 1):
        open_ = state.where("tilt is not null").select(F.col("source").alias("s"), "tilt", "mean")
        met = histogram.join(open_, histogram["source"].eqNullSafe(open_["s"]))
        power = F.col("tilt") * F.col("size") / F.col("mean")
        capped = power >= math.log(most)
        words = F.col("n") * F.col("size") * F.when(capped, F.lit(float(most))).otherwise(F.exp(power))
        bend = F.when(capped, 0.0).otherwise(F.col("n") * F.col("size") * F.col("size") / F.col("mean") * F.exp(power))
        sums = met.groupBy(F.col("s")).agg(F.sum(words).alias("words"), F.sum(bend).alias("bend"))
        joined = state.join(sums, state["source"].eqNullSafe(sums["s"]), "left").drop("s")
        over = F.col("words") - F.col("target")
        joined = joined.withColumns({"low": F.when(over <= 0, F.col("tilt")).otherwise(F.col("low")), "high": F.when(over >= 0, F.col("tilt")).otherwise(F.col("high"))})
        step = F.col("tilt") - over / F.when(F.col("bend") > 0, F.col("bend"))
        inside = (step > F.col("low")) & (step < F.col("high"))
        moved = F.when(over == 0, F.col("tilt")).when(inside, step).otherwise((F.col("low") + F.col("high")) / 2)
        joined = joined.withColumn("off", F.abs(over) / F.col("target")).withColumn("tilt", F.when(F.col("off") <= CLOSE, F.col("tilt")).otherwise(moved))
        state, seen = ws.cut(joined.select(*names), "tilt", {"off": F.max("off")})
        if seen["off"] is None or seen["off"] <= CLOSE:
            return state, rounds
    raise ArithmeticError(f"no balance after {NEWTON_STEPS} steps: a source is off by {seen['off']:.1e} of its target")


def carry(size: np.ndarray, rate: np.ndarray, most: int) -> np.ndarray:
    """Copies whose words follow ``rate * size`` summed up: longest first, the error carried on; then the best single changes."""
    copies = np.zeros(len(size), dtype=np.int64)
    error = 0.0
    for i, (s, r) in enumerate(zip(size.tolist(), rate.tolist(), strict=True)):
        if s:
            want = r * s + error
            copies[i] = min(most, max(0, math.floor(want / s + 0.5)))
            error = want - copies[i] * s
    for _ in range(8):
        change = 1 if error > 0 else -1
        free = (size > 0) & (copies + change >= 0) & (copies + change <= most)
        gain = np.where(free, np.abs(error) - np.abs(error - change * size), 0)
        i = int(np.argmax(gain)) if len(gain) else 0
        if not len(gain) or gain[i] <= 0:
            break
        copies[i] += change
        error -= change * size[i]
    return copies


def mix(docs: DataFrame, weights: tuple[float, ...] = (5.0, 2.0, 1.0), most: int = MOST, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """``doc_id, source, size, source_size, target, copies, taken`` for every row; reruns agree.

    A null text has size 0 and is not taken; a null source is a source of its own, last in order; null ids and
    repeated rows are rows like others; an empty table gives an empty result. Other columns are not read, whatever their names.
    """
    ws = Workspace(docs.sparkSession, "mixing")
    return _mixed(ws, docs.select(id_col, text_col, source_col, F.lit(0).cast("bigint").alias("_row")), weights, most, id_col, text_col, source_col).drop("row")


def mix_rows(docs: DataFrame, weights: tuple[float, ...] = (5.0, 2.0, 1.0), most: int = MOST, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """All columns of ``docs``, each row as often as the mix takes it.

    Copies go by whole rows and not by ids: null ids are mixed like others, rows that share an id have copies of their own,
    and rows that are equal in all columns have the sum of theirs.
    """
    ws = Workspace(docs.sparkSession, "mixing")
    plain, (at, text, source) = numbered(docs, id_col, text_col, source_col)
    keyed = plain.withColumn("_row", row_key(plain))
    taken = _mixed(ws, keyed, weights, most, at, text, source).groupBy(F.col("doc_id").alias("_id"), F.col("row").alias("_key"))
    taken = taken.agg(F.sum("copies").cast("int").alias("_copies"), F.count(F.lit(1)).alias("_same"))
    taken = ws.put(taken.where("_copies > 0"), "taken")
    same = F.col(at).cast("bigint").eqNullSafe(F.col("_id")) & (F.col("_row") == F.col("_key"))
    out = keyed.join(taken.where("_same = 1"), same)
    again = taken.where("_same > 1")
    if not again.isEmpty():
        out = out.unionByName(keyed.join(again, same, "left_semi").dropDuplicates([at, "_row"]).join(again, same))
    return out.withColumn("_copy", F.explode(F.sequence(F.lit(1), F.col("_copies")))).select(*plain.columns).toDF(*docs.columns)


def _mixed(ws: Workspace, docs: DataFrame, weights: tuple[float, ...], most: int, id_col: str, text_col: str, source_col: str) -> DataFrame:
    """The mix with ``row``, the rows' ``_row``, behind its columns."""
    text = F.col(text_col).cast("string")
    words = F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("bigint")
    rows = docs.select(F.col(id_col).cast("bigint").alias("doc_id"), F.col(source_col).cast("string").alias("source"), words.alias("size"), F.col("_row").alias("row"))
    rows = ws.put(rows, "sizes")
    histogram = ws.put(rows.groupBy("source", "size").agg(F.count(F.lit(1)).alias("n")), "histogram")
    targets, _ = tilted_rates(ws, source_targets(ws, histogram, weights, most), histogram, most)
    ws.keep(rows, targets)
    rated = targets.withColumn("none", F.col("tilt").isNull() & ((F.col("source_size") == 0) | (F.col("target") <= 0))).select("source", "source_size", "n_docs", "target", "tilt", "mean", "none")
    # rows that are alike are dealt in lots of bounded size, so that no group grows with them
    alike = rows.groupBy("doc_id", "source", "size", "row").agg(F.count(F.lit(1)).alias("n"))
    lots = alike.withColumn("lot", F.explode(F.sequence(F.lit(0), F.floor((F.col("n") - 1) / F.lit(GROUP)).cast("int"))))
    lots = lots.withColumn("n", F.least(F.lit(GROUP), F.col("n") - F.col("lot") * F.lit(GROUP)).cast("int"))
    lots = lots.join(rated, lots["source"].eqNullSafe(rated["source"])).drop(rated["source"])
    tilted = F.exp(F.least(F.col("tilt") * F.col("size") / F.col("mean"), F.lit(math.log(most))))
    lots = lots.withColumn("rate", F.when(F.col("none"), F.lit(0.0)).otherwise(F.coalesce(tilted, F.lit(float(most)))))
    lots = lots.withColumn("grp", F.pmod(F.xxhash64("doc_id", "size", "row", "lot"), F.ceil(F.col("n_docs") / F.lit(GROUP)).cast("bigint")))

    def rounded(f: pd.DataFrame) -> pd.DataFrame:
        f = f.sort_values(["size", "doc_id", "row", "lot"], ascending=[False, True, True, True], kind="stable")
        f = f.loc[f.index.repeat(f["n"])]
        copies = carry(f["size"].to_numpy(np.int64), f["rate"].to_numpy(), most)
        return f.assign(copies=copies, taken=copies * f["size"].to_numpy(np.int64))[["doc_id", "source", "size", "source_size", "target", "copies", "taken", "row"]]

    lots = lots.select("doc_id", "source", "size", "row", "lot", "n", "rate", "source_size", "target", "grp")
    return lots.groupBy("source", "grp").applyInPandas(rounded, "doc_id bigint, source string, size bigint, source_size bigint, target double, copies bigint, taken bigint, row bigint")
