"""Near duplicates by bottom-k sketches from one hash function.

1. Every text becomes its set of shingle hashes; the ``k`` smallest are its sketch. Texts with equal
   sets form a class at once; from here on only one document of a class is compared.
2. Inverted lists of retained values. Values that a single class retains generate nothing. Of the others
   each class keeps those that come first in the order (how many retain it, value), up to ``PREFIX`` of
   its sketch: two sets with the wanted similarity agree on most of their sketches, hence on one of
   these, while passages that many different texts share come last in the order and build no list.
3. Star pass: each list pairs its class of most copies with the others. The sketch of the union estimates
   the similarity and drops what is far off; the whole sets decide the rest.
4. Rest pass: members of a list that are still in different components are paired with each other and go
   through the same filters, so that the star pass loses no component. Within a component nothing more
   needs comparing.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from tributary.llm.common import in_ids, link_components, over_batches, texts
from tributary.llm.shingles import jaccard, shingle_set
from tributary.plans.snapshot import Workspace

#: Values that a sketch retains for estimates, and how many of them, the smallest, may open lists.
SKETCH, LISTED = 128, 64
#: The part of the listed values whose first ones do open lists. At a similarity of 0.8 at most a fifth of them
#: is expected not to be shared; 0.45 is more than five deviations above that at 64 values.
PREFIX = 0.45
#: Deviations below the wanted similarity at which an estimate drops a pair.
DEVIATIONS = 4.5
#: Values that a product of sketches takes at once; only values that more rows hold are worth one.
SLICE, COMMON = 2048, 16
#: Values that are merged with a sketch at once.
LOOKUPS = 1 << 18


@dataclass(frozen=True)
class Sketching:
    """How much of a set is kept and compared before the whole sets are: values, those that may open lists, the share that does, and slack."""

    k: int = SKETCH
    listed: int = LISTED
    prefix: float = PREFIX
    deviations: float = DEVIATIONS


def whole(least: int) -> Sketching:
    """Sketches that are the sets themselves, with the prefix that two sets of the similarity cannot both miss: nothing is estimated."""
    return Sketching(WHOLE, WHOLE, 1 - least / 100, 0.0)


#: More values than a set has.
WHOLE = (1 << 31) - 1


def sketches(docs: DataFrame, width: int, k: int = SKETCH) -> DataFrame:
    """``doc_id, n_shingles, digest, sketch``: set size, a 128-bit digest of the set and its smallest values."""

    def run(b: pa.RecordBatch) -> pa.RecordBatch:
        n, digest, low = [], [], []
        for t in b.column(1).to_pylist():
            s = shingle_set(t, width)
            n.append(len(s))
            digest.append(hashlib.blake2b(s.tobytes(), digest_size=16).digest() if len(s) else None)
            low.append(s[:k])
        return pa.RecordBatch.from_arrays(
            [b.column(0), pa.array(n, pa.int64()), pa.array(digest, pa.binary()), pa.array(low, pa.list_(pa.int64()))],
            ["doc_id", "n_shingles", "digest", "sketch"],
        )

    return over_batches(docs, "doc_id bigint, n_shingles bigint, digest binary, sketch array<bigint>", run)


def whole_sets(docs: DataFrame, width: int) -> DataFrame:
    """``digest, members``: the sets themselves, as packed longs."""

    def run(b: pa.RecordBatch) -> pa.RecordBatch:
        sets = [shingle_set(t, width) for t in b.column(1).to_pylist()]
        digest = [hashlib.blake2b(s.tobytes(), digest_size=16).digest() for s in sets]
        return pa.RecordBatch.from_arrays([pa.array(digest, pa.binary()), pa.array([s.tobytes() for s in sets], pa.binary())], ["digest", "members"])

    return over_batches(docs, "digest binary, members binary", run)


def inverted(classes: DataFrame, ws: Workspace, how: Sketching = Sketching()) -> DataFrame:
    """``value, node, n, copies``: the lists, without those of one entry."""
    held = classes.select("node", "copies", F.col("n_shingles").alias("n"), F.least(F.size("sketch"), F.lit(how.listed)).alias("size"), F.explode(F.slice("sketch", 1, how.listed)).alias("value"))
    often = held.groupBy("value").agg(F.count(F.lit(1)).alias("df")).where("df > 1")
    shared = held.join(often, "value")
    order = W.partitionBy("node").orderBy("df", "value")
    placed = shared.withColumn("at", F.row_number().over(order)).withColumn("many", F.count(F.lit(1)).over(W.partitionBy("node")))
    # values that only this class retains come before all shared ones
    first = F.ceil(F.col("size") * F.lit(how.prefix)) + 1 - (F.col("size") - F.col("many"))
    return ws.put(placed.where(F.col("at") <= first).select("value", "node", "n", "copies"), "lists")


def _near_sizes(a: str, b: str, least: int):
    return F.least(a, b) * 100 >= F.greatest(a, b) * least


def _close(x: str, y: str, n: str, m: str, least: int, deviations: float):
    """Whether the sketch of the union lets a pair still reach the similarity.

    The smallest values of both sketches together sample the union without replacement; the share of
    them that both sets hold estimates the similarity, with the deviation of such a sample. Sets that fit into their
    sketches are compared exactly by it.
    """
    known = (F.size(x) == F.col(n)) & (F.size(y) == F.col(m))
    union = F.slice(F.sort_array(F.array_union(x, y)), 1, F.when(known, F.size(x) + F.size(y)).otherwise(F.greatest(F.size(x), F.size(y))))
    common = F.size(F.array_intersect(union, F.array_intersect(x, y)))
    wanted, taken = least / 100, F.size(union)
    whole = (F.col(n) + F.col(m)) / (1 + wanted)
    deviation = F.sqrt(F.lit(wanted * (1 - wanted)) / taken * F.greatest(F.lit(0.02), 1 - taken / whole))
    return common >= taken * (F.lit(wanted - 1e-9) - F.lit(deviations) * deviation)


def confirm(ws: Workspace, pairs: DataFrame, classes: DataFrame, docs: DataFrame, width: int, least: int, how: Sketching = Sketching()) -> DataFrame:
    """The pairs ``a, b`` whose whole sets reach the similarity, after the estimate from their sketches."""
    side = lambda x: classes.select(F.col("node").alias(x), F.col("n_shingles").alias(f"n{x}"), F.col("sketch").alias(f"s{x}"), F.col("digest").alias(f"d{x}"))
    seen = pairs.join(side("a"), "a").join(side("b"), "b").where(_close("sa", "sb", "na", "nb", least, how.deviations))
    close, found = ws.cut(seen.select("a", "b", "da", "db"), "close", {"n": F.count(F.lit(1))})
    if not found["n"]:
        return close.select("a", "b")
    wanted, held = ws.cut(close.select(F.col("a").alias("doc_id")).union(close.select("b")).distinct(), "wanted", {"n": F.count(F.lit(1))})
    sets = whole_sets(in_ids(docs, wanted, held["n"]), width).dropDuplicates(["digest"])
    both = close.join(sets.select(F.col("digest").alias("da"), F.col("members").alias("ma")), "da")
    both = both.join(sets.select(F.col("digest").alias("db"), F.col("members").alias("mb")), "db")

    def run(b: pa.RecordBatch) -> pa.RecordBatch:
        keep = []
        for x, y in zip(b.column(2), b.column(3), strict=True):
            inter, union = jaccard(np.frombuffer(x.as_buffer(), np.int64), np.frombuffer(y.as_buffer(), np.int64))
            keep.append(100 * inter >= least * union)
        return b.select([0, 1]).filter(pa.array(keep, pa.bool_()))

    return ws.put(over_batches(both.select("a", "b", "ma", "mb"), "a bigint, b bigint", run), "links")


#: Fills sketches up to equal lengths.
PAD = np.iinfo(np.int64).max


def padded(rows: list, width: int) -> np.ndarray:
    """Sketches as rows of equal length."""
    out = np.full((len(rows), width), PAD, dtype=np.int64)
    for i, v in enumerate(rows):
        out[i, : len(v)] = v
    return out


def union_estimates(a: np.ndarray, others: np.ndarray, sizes: np.ndarray, whole: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """How many of the smallest values of its union with each other sketch both hold, and how many those are; of ``whole`` sets all values.

    ``a`` is sorted; ``others`` are padded rows, ``sizes`` their lengths.
    """
    both = np.full((len(others), len(a) + others.shape[1]), PAD, dtype=np.int64)
    both[:, : len(a)], both[:, len(a) :] = a, others
    both.sort(axis=1, kind="stable")
    real = both != PAD
    twice = (both[:, 1:] == both[:, :-1]) & real[:, 1:]
    # the taken smallest different values end where that many first occurrences are passed
    firsts = real.astype(np.int32)
    firsts[:, 1:] -= twice
    np.cumsum(firsts, axis=1, out=firsts)
    taken = np.where(whole, firsts[:, -1], np.minimum(np.maximum(len(a), sizes), firsts[:, -1]))
    return (twice & (firsts[:, 1:] <= taken[:, None])).sum(axis=1), taken


def _hits(left: list, right: list) -> np.ndarray:
    """Sizes of the intersections of all left sets with all right ones.

    Values that many of the rows hold are counted by matrix products, a bounded slice of them at a time; the rest pair by pair.
    """
    sizes = [len(v) for v in (*left, *right)]
    values, place, n = np.unique(np.concatenate([*left, *right]), return_inverse=True, return_counts=True)
    row, out = np.repeat(np.arange(len(sizes)), sizes), np.zeros((len(left), len(right)), dtype=np.float32)
    # only values that both sides hold count
    sides = np.zeros((2, len(values)), dtype=bool)
    sides[0, place[row < len(left)]] = sides[1, place[row >= len(left)]] = True
    shared, common = sides.all(axis=0), n > COMMON
    column = np.cumsum(shared & common) - 1
    held = (shared & common)[place]
    at, rows = column[place[held]], row[held]
    for low in range(0, int((shared & common).sum()), SLICE):
        mine = (at >= low) & (at < low + SLICE)
        m = np.zeros((len(sizes), SLICE), dtype=np.float32)
        m[rows[mine], at[mine] - low] = 1
        out += m[: len(left)] @ m[len(left) :].T
    # rare values: each of its left rows with each of its right rows
    rare = (shared & ~common)[place]
    lv, lr = place[rare & (row < len(left))], row[rare & (row < len(left))]
    rv, rr = place[rare & (row >= len(left))], row[rare & (row >= len(left))] - len(left)
    order = np.argsort(rv, kind="stable")
    rv, rr = rv[order], rr[order]
    start = np.searchsorted(rv, lv, side="left")
    many = np.searchsorted(rv, lv, side="right") - start
    if many.sum():
        i = np.repeat(lr, many)
        j = rr[np.arange(many.sum()) - np.repeat(np.cumsum(many) - many, many) + np.repeat(start, many)]
        out += np.bincount(i * len(right) + j, minlength=out.size).reshape(out.shape).astype(np.float32)
    return out


def close_pairs(f: pd.DataFrame, g: pd.DataFrame, value: int, least: int, how: Sketching = Sketching()) -> list[tuple[int, int]]:
    """Pairs (f row, g row) of one list that are apart, meet here first and can reach the similarity."""
    n, m, want = f["n"].to_numpy(), g["n"].to_numpy(), least / 100
    ok = 100 * np.minimum.outer(n, m) >= least * np.maximum.outer(n, m)
    ok &= f["part"].to_numpy()[:, None] != g["part"].to_numpy()[None, :]
    if not ok.any():
        return []
    ok &= _hits([k[k < value] for k in f["keys"]], [k[k < value] for k in g["keys"]]) == 0
    rows, cols = np.flatnonzero(ok.any(axis=1)), np.flatnonzero(ok.any(axis=0))
    if not len(rows):
        return []
    ok, n, m = ok[np.ix_(rows, cols)], n[rows], m[cols]
    sketch, against = [f["sketch"].iat[i] for i in rows], [g["sketch"].iat[j] for j in cols]
    few = np.minimum(np.minimum.outer(n, m), how.k)
    # the least overlap of two sketches at the similarity: one set may hold the other, and samples deviate
    ok &= _hits(sketch, against) >= np.floor(want * few - how.deviations * np.sqrt(want * (1 - want) * few))
    out, lengths = [], np.array([len(v) for v in against])
    table = padded(against, int(lengths.max()))
    some = max(1, LOOKUPS // table.shape[1])
    for i in np.flatnonzero(ok.any(axis=1)):
        every = np.flatnonzero(ok[i])
        for low in range(0, len(every), some):
            js = every[low : low + some]
            known = (len(sketch[i]) == n[i]) & (lengths[js] == m[js])
            common, taken = union_estimates(np.asarray(sketch[i]), table[js], lengths[js], known)
            deviation = np.sqrt(want * (1 - want) / taken * np.maximum(0.02, 1 - taken * (1 + want) / (n[i] + m[js])))
            near = common >= taken * (want - 1e-9 - how.deviations * deviation)
            out += [(int(f["node"].iat[rows[i]]), int(g["node"].iat[cols[j]])) for j in js[near]]
    return out


#: Lists up to this size are paired by a join; longer ones in blocks of so many rows.
SHORT, BLOCK = 32, 1024


def rest_pairs(ws: Workspace, torn: DataFrame, classes: DataFrame, least: int, how: Sketching = Sketching()) -> DataFrame:
    """``a, b``: members of torn lists in different components that can be near, each pair met once.

    A pair is met in the smallest of the torn lists it shares, and only there. Long lists are cut into blocks and
    every pair of blocks is a group of bounded size, whose sketches are compared by matrix products; what leaves
    a group are the pairs that pass the estimate, not all pairs.
    """
    keys = torn.groupBy("node").agg(F.collect_list("value").alias("keys"))
    sizes = torn.groupBy("value").agg(F.count(F.lit(1)).alias("members"))
    torn = ws.put(torn.join(sizes, "value").join(keys, "node"), "torn-keys")
    side = lambda x: torn.where(F.col("members") <= SHORT).select("value", *[F.col(c).alias(f"{x}_{c}") for c in ("node", "n", "part", "keys")])
    apart = (F.col("x_node") < F.col("y_node")) & (F.col("x_part") != F.col("y_part")) & _near_sizes("x_n", "y_n", least)
    here = F.array_min(F.array_intersect("x_keys", "y_keys")) == F.col("x.value")
    short = side("x").alias("x").join(side("y").alias("y"), (F.col("x.value") == F.col("y.value")) & apart & here)
    short = short.select(F.col("x_node").alias("a"), F.col("y_node").alias("b"))

    many = F.ceil(F.col("members") / F.lit(BLOCK)).cast("int")
    long = torn.where(F.col("members") > SHORT).join(classes.select("node", "sketch"), "node").withColumn("mine", F.pmod(F.xxhash64("node"), many).cast("int"))
    long = long.withColumn("theirs", F.explode(F.sequence(F.lit(0), many - 1)))
    long = long.withColumn("i", F.least("mine", "theirs")).withColumn("j", F.greatest("mine", "theirs"))

    def meet(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        value, i, j = key
        f, g = rows[rows["mine"] == i], rows[rows["mine"] == j]
        pairs = close_pairs(f, g, value, least, how) if len(f) and len(g) else []
        pairs = {(min(p), max(p)) for p in pairs if p[0] != p[1]}
        return pd.DataFrame(sorted(pairs), columns=["a", "b"]).astype("int64")

    fed = long.select("value", "i", "j", "mine", "node", "n", "part", "keys", "sketch")
    return short.unionByName(fed.groupBy("value", "i", "j").applyInPandas(meet, "a bigint, b bigint"))


def near_duplicates(docs: DataFrame, width: int = 5, least: int = 80, how: Sketching | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, n_shingles, component_id, kept`` for every row.

    Texts of fewer words than ``width`` are one shingle; texts without words (null, empty, blank)
    have none and are linked with nothing. Equal sets are linked whatever their size. A null id keeps
    its row with a null component and ``kept`` true. Repeated rows count as one document. Component
    ids are the smallest doc_id reachable over links of at least ``least`` per cent. ``how`` sets the sketches;
    ``how=whole(least)`` sketches nothing and misses no link whatever, at the price of lists over all shingles. A very long text is
    hashed by pieces and held as one set. Other columns are not read.
    """
    spark = docs.sparkSession
    ws = Workspace(spark, "minhash")
    docs = texts(docs, id_col, text_col)
    how = how or Sketching()
    rows = ws.put(sketches(docs, width, how.k), "sketches")
    live = rows.where("digest is not null and doc_id is not null")
    heads = live.groupBy("digest").agg(F.min("doc_id").alias("node"), F.count(F.lit(1)).alias("copies"))
    first = heads.withColumnRenamed("node", "doc_id")
    classes = ws.put(rows.join(first, ["digest", "doc_id"]).dropDuplicates(["digest"]).withColumnRenamed("doc_id", "node"), "classes")

    lists = inverted(classes, ws, how)
    hubs = lists.groupBy("value").agg(F.min(F.struct((-F.col("copies")).alias("rare"), "node", "n")).alias("hub"))
    star = lists.join(hubs, "value").where(F.col("hub.node") != F.col("node")).where(_near_sizes("hub.n", "n", least))
    star = ws.put(star.select(F.least("hub.node", "node").alias("a"), F.greatest("hub.node", "node").alias("b")).distinct(), "star")
    links = confirm(ws, star, classes, docs, width, least, how)
    parts = link_components(ws, links)

    labelled = lists.join(parts, "node", "left").select("value", "node", "n", F.coalesce("component", "node").alias("part"))
    torn = labelled.groupBy("value").agg(F.min("part").alias("lo"), F.max("part").alias("hi")).where("lo < hi").select("value")
    torn = ws.put(labelled.join(torn, "value"), "torn")
    more = rest_pairs(ws, torn, classes, least, how).join(star, ["a", "b"], "left_anti")
    rest = confirm(ws, more, classes, docs, width, least, how)
    label = F.coalesce("component", "node")
    member = heads.join(parts, "node", "left").select("digest", label.alias("component_id"))
    if not rest.isEmpty():
        # only components that the second pass joins are solved again, as the nodes of a smaller graph
        at = lambda side: parts.select(F.col("node").alias(side), F.col("component").alias(f"{side}_c"))
        through = rest.join(at("a"), "a", "left").join(at("b"), "b", "left").select(F.coalesce("a_c", "a").alias("a"), F.coalesce("b_c", "b").alias("b"))
        top = link_components(ws, through).select(F.col("node").alias("component_id"), F.col("component").alias("top"))
        member = member.join(top, "component_id", "left").select("digest", F.coalesce("top", "component_id").alias("component_id"))
    # written, so that the join's two sides are plain shuffles, of which a set with very many copies can be split
    member = ws.put(member, "members")
    ws.keep(rows, member)
    out = rows.select("doc_id", "n_shingles", "digest").join(member, "digest", "left")
    component = F.coalesce("component_id", "doc_id")
    component = F.when(F.col("doc_id").isNotNull(), component)
    return out.select("doc_id", "n_shingles", component.alias("component_id"), F.coalesce(F.col("doc_id") == component, F.lit(True)).alias("kept"))


#: DuckDB SQL for the same result with shingles of ``width`` words: all links by counting common shingles.
def near_duplicate_sql(width: int, least: int = 80) -> str:
    return f"""
    with recursive w as (
      select doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') as l from documents),
    s as (
      select distinct doc_id, array_to_string(l[i:i+{width - 1}], ' ') as g
      from (select doc_id, l, unnest(range(1, greatest(len(l) - {width - 2}, 2))) as i from w where len(l) > 0)),
    n as (select doc_id, count(*) as n from s group by doc_id),
    p as (select a.doc_id as u, b.doc_id as v, count(*) as c from s a join s b on a.g = b.g and a.doc_id < b.doc_id group by all),
    e as (select u, v from p join n a on a.doc_id = u join n b on b.doc_id = v where 100 * c >= {least} * (a.n + b.n - c)),
    ee as (select u, v from e union select v, u from e),
    cc(node, label) using key (node) as (
      select distinct u, u from ee
      union select ee.v, min(r.label) from cc r join ee on ee.u = r.node join recurring.cc c on c.node = ee.v
      where r.label < c.label group by ee.v)
    select w.doc_id, coalesce(n.n, 0)::bigint as n_shingles, coalesce(label, w.doc_id) as component_id, coalesce(label, w.doc_id) = w.doc_id as kept
    from w left join n using (doc_id) left join cc on node = w.doc_id"""
