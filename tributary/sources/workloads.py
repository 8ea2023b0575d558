"""Graphs over the given tables: for each an edge plan and DuckDB SQL for the same edges."""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from tributary.functions.columns import host_of
from tributary.plans.snapshot import Workspace
from tributary.session import shuffle_partitions, table
from tributary.sources.model import EdgeGraph, dense_ranks

c = F.col

#: Items too short to be looked up by words, at most: each is searched for in every document.
SHORT_ITEMS = 10_000
#: Vectors in a block of the product of the embeddings with themselves.
EMBED_BLOCK = 1024


@dataclass(frozen=True)
class Workload:
    """How a graph is built. ``nodes`` adds nodes without edges; ``closed`` is SQL for the labels by a grouping key."""

    edges: Callable[[SparkSession, str], DataFrame]
    sql: str
    nodes: Callable[[SparkSession, str], DataFrame] | None = None
    nodes_sql: str | None = None
    closed: str | None = None


def _pair(df: DataFrame, a, b) -> DataFrame:
    return df.select(a.cast("bigint").alias("src"), b.cast("bigint").alias("dst"))


def _lineitem(where: str | None, b: str):
    def build(spark, d):
        df = table(spark, d, "lineitem")
        df = df.where(where) if where else df
        return _pair(df, c("l_orderkey" if b == "part" else "l_partkey") * 2, c("l_partkey" if b == "part" else "l_suppkey") * 2 + 1)

    return build


def _lineitem_sql(where: str | None, b: str) -> str:
    a, z = ("l_orderkey", "l_partkey") if b == "part" else ("l_partkey", "l_suppkey")
    return f"select 2*{a} as u, 2*{z}+1 as v from lineitem" + (f" where {where}" if where else "")


def _chain(name: str, key: str, group: str, order: list[str], within: str | None = None):
    def build(spark, d):
        nxt = W.partitionBy(group).orderBy(*order)
        df = table(spark, d, name).withColumn("after", F.lead(key).over(nxt)).withColumn("after_ts", F.lead(order[0]).over(nxt))
        df = df.where("after is not null")
        return _pair(df.where(within) if within else df, c(key), c("after"))

    return build


def _conv(spark, d):
    nxt = W.partitionBy("conv_id").orderBy("turn")
    df = table(spark, d, "conversations").withColumn("after", F.lead("turn").over(nxt)).where("after is not null")
    return _pair(df, c("conv_id") * 1000 + c("turn"), c("conv_id") * 1000 + c("after"))


def _geo(spark, d):
    n = _pair(table(spark, d, "nation"), c("n_regionkey").cast("bigint") * 4, c("n_nationkey").cast("bigint") * 4 + 1)
    k = _pair(table(spark, d, "customer"), c("c_nationkey").cast("bigint") * 4 + 1, c("c_custkey") * 4 + 2)
    return n.union(k).union(_pair(table(spark, d, "supplier"), c("s_nationkey").cast("bigint") * 4 + 1, c("s_suppkey") * 4 + 3))


def _user_prop(spark, d):
    ev = table(spark, d, "events").where("event_type = 'error' and value > 60")
    return _pair(ev, c("user_id") * 2, F.get_json_object("props", "$.k").cast("bigint") * 2 + 1)


def _doc_dup(spark, d):
    """Stars of equal texts: each document to the first of its text, so that a group of copies stays linear."""
    docs = table(spark, d, "documents").select("doc_id", F.sha2("text", 256).alias("h"), "text")
    first = docs.groupBy("h").agg(F.min("doc_id").alias("head"))
    return _pair(docs.join(first, "h").where("head < doc_id"), c("head"), c("doc_id"))


def doc_lines(spark: SparkSession, d: str) -> DataFrame:
    """Distinct trimmed lines of 20 characters or more of each document."""
    split = table(spark, d, "documents").select("doc_id", F.explode(F.split("text", "\n")).alias("raw"))
    return split.select("doc_id", F.trim("raw").alias("line")).where(F.length("line") >= 20).distinct()


def _ranked(spark, pairs: DataFrame, key: str, value: str) -> DataFrame:
    ranks = dense_ranks(Workspace(spark, "ranks"), pairs, value)
    return _pair(pairs.join(ranks, value), c(key) * 2, c("rank") * 2 + 1)


def _doc_line(spark, d):
    return _ranked(spark, doc_lines(spark, d), "doc_id", "line")


def _page_link(spark, d):
    found = table(spark, d, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("target"))
    return _ranked(spark, found.distinct(), "page_id", "target")


def _page_host(spark, d):
    return _ranked(spark, table(spark, d, "pages").select("page_id", host_of("url").alias("host")), "page_id", "host")


def _near(x: np.ndarray, y: np.ndarray, least: float) -> tuple[np.ndarray, np.ndarray]:
    """Rows of ``x`` and ``y`` with a cosine of ``least``: a product of all, and sums in order where its rounding could decide.

    As in the plans and in SQL, what is not a number is above any bound, and nothing is like a zero vector.
    """
    with np.errstate(all="ignore"):
        norms = [np.sqrt(np.cumsum(v * v, axis=1)[:, -1]) for v in (x, y)]
        dots, lengths = x @ y.T, norms[0][:, None] * norms[1][None, :]
        i, j = np.nonzero(~(dots < (least - 1e-9) * lengths))
        close = np.flatnonzero(~(dots[i, j] > (least + 1e-9) * lengths[i, j]))
        keep = np.ones(len(i), bool)
        for at in range(0, len(close), 4096):
            some = close[at : at + 4096]
            exact, length = np.cumsum(x[i[some]] * y[j[some]], axis=1)[:, -1], lengths[i[some], j[some]]
            keep[some] = ~(length <= 0) & ~(exact / length < least)
    return i[keep], j[keep]


def _embed(spark, d, least: float = 0.4):
    """Pairs of a similarity of ``least``, which is too low for any index to help: a block product of the table with itself.

    Every two blocks meet once, as two rows of a product that is read where it was dealt, so that no task sees more than two
    blocks at a time and nothing is copied to the disk.
    """
    v = table(spark, d, "embeddings").select("vec_id", "embedding")
    v = v.where(c("vec_id").isNotNull() & (F.size("embedding") > 0) & ~F.exists("embedding", lambda x: x.isNull()))
    n_blocks = max(1, -(-v.count() // EMBED_BLOCK))
    parts = min(n_blocks, max(math.ceil(math.sqrt(8 * shuffle_partitions(spark))), -(-n_blocks // 8)))
    v = v.withColumn("blk", F.pmod(F.xxhash64("vec_id", "embedding"), F.lit(n_blocks)).cast("int")).withColumn("len", F.size("embedding"))
    rows = v.repartition(parts, "blk", "len").groupBy("blk", "len").agg(F.collect_list(F.struct("vec_id", "embedding")).alias("rows"))
    rows = rows.select("blk", "len", c("rows.vec_id").alias("ids"), F.flatten("rows.embedding").alias("xs"))
    met = rows.toDF("p", "n", "a", "x").join(rows.toDF("q", "m", "b", "y"), c("p") <= c("q"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for k in range(batch.num_rows):
                p, n, q, m = (batch.column(name)[k].as_py() for name in "pnqm")
                if n != m:
                    continue
                a, x, b, y = (batch.column(name)[k].values.to_numpy(zero_copy_only=False) for name in "axby")
                i, j = _near(x.astype(np.float64).reshape(-1, n), y.astype(np.float64).reshape(-1, n), least)
                one = a[i] < b[j] if p == q else a[i] != b[j]
                i, j = a[i[one]], b[j[one]]
                yield pa.RecordBatch.from_arrays([pa.array(np.minimum(i, j)), pa.array(np.maximum(i, j))], ["a", "b"])

    return _pair(met.mapInArrow(run, "a bigint, b bigint"), c("a"), c("b"))


def _doc_bench(spark, d):
    """Documents that hold a whole benchmark text. Items are found by a shared shingle of their rarest words first."""
    bench = table(spark, d, "benchmark").select("item_id", c("text").alias("item"))
    grams = lambda x: F.transform(F.sequence(F.lit(0), F.size(x) - 4), lambda i: F.array_join(F.slice(x, i + 1, 4), " "))
    # an item's inner words: its first and last may be glued to what surrounds it in a document
    inner = F.split("item", r"\s+")
    inner = F.slice(inner, 2, F.greatest(F.size(inner) - 2, F.lit(0)))
    keyed = bench.withColumn("w", inner)
    long = keyed.where(F.size("w") >= 4).select("item_id", "item", F.element_at(grams(c("w")), F.floor((F.size("w") - 3) / 2).cast("int") + 1).alias("key"))
    docs = table(spark, d, "documents").select("doc_id", "text")
    words = docs.withColumn("w", F.split("text", r"\s+")).where(F.size("w") >= 4)
    at = words.select("doc_id", F.explode(F.array_distinct(grams(c("w")))).alias("key"))
    hit = at.join(long, "key").select("doc_id", "item_id", "item").distinct()
    found = hit.join(docs, "doc_id").where(F.contains("text", "item"))
    # items too short for a key meet every document, so there may be only so many of them
    short = keyed.where(F.size("w") < 4).select("item_id", "item")
    if short.limit(SHORT_ITEMS + 1).count() > SHORT_ITEMS:
        raise ValueError(f"more than {SHORT_ITEMS} items of fewer than six words")
    also = docs.join(F.broadcast(short), F.contains("text", "item"))
    both = found.select("doc_id", "item_id").union(also.select("doc_id", "item_id")).distinct()
    return _pair(both, c("doc_id") * 2, c("item_id") * 2 + 1)


def _keys(name: str, expr: str):
    return lambda spark, d: table(spark, d, name).select(F.expr(expr).cast("bigint").alias("node"))


_LINES = "(select distinct doc_id, line from (select doc_id, trim(unnest(string_split(text, chr(10)))) as line from documents) where length(line) >= 20)"
_LINKS = "(select distinct page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) as target from pages)"
_NEXT_ORDER = "select o_orderkey as u, lead(o_orderkey) over (partition by o_custkey order by o_orderdate, o_orderkey) as v from orders"
_NEXT_EVENT = "select event_id as u, lead(event_id) over w as v, ts, lead(ts) over w as ts2 from events window w as (partition by user_id order by ts, event_id)"

WORKLOADS: dict[str, Workload] = {
    "order_part": Workload(_lineitem(None, "part"), _lineitem_sql(None, "part")),
    "order_part_bulk": Workload(_lineitem("l_quantity >= 48", "part"), _lineitem_sql("l_quantity >= 48", "part")),
    "part_supp": Workload(_lineitem(None, "supp"), _lineitem_sql(None, "supp")),
    "part_supp_rare": Workload(_lineitem("l_quantity = 50 and l_returnflag = 'R'", "supp"), _lineitem_sql("l_quantity = 50 and l_returnflag = 'R'", "supp")),
    "cust_star": Workload(
        lambda s, d: _pair(table(s, d, "orders"), c("o_custkey") * 2, c("o_orderkey") * 2 + 1), "select 2*o_custkey as u, 2*o_orderkey+1 as v from orders",
        closed="select node, min(node) over (partition by k) as component from (select distinct 2*o_custkey as node, o_custkey as k from orders union select 2*o_orderkey+1, o_custkey from orders)",
    ),
    "order_chain": Workload(
        _chain("orders", "o_orderkey", "o_custkey", ["o_orderdate", "o_orderkey"]), f"select u, v from ({_NEXT_ORDER}) where v is not null",
        _keys("orders", "o_orderkey"), "select o_orderkey from orders",
        "select o_orderkey as node, min(o_orderkey) over (partition by o_custkey) as component from orders",
    ),
    "event_chain": Workload(
        _chain("events", "event_id", "user_id", ["ts", "event_id"]), f"select u, v from ({_NEXT_EVENT}) where v is not null",
        _keys("events", "event_id"), "select event_id from events",
        "select event_id as node, min(event_id) over (partition by user_id) as component from events",
    ),
    "event_gap": Workload(
        _chain("events", "event_id", "user_id", ["ts", "event_id"], "unix_micros(after_ts) - unix_micros(ts) <= 7200000000"),
        f"select u, v from ({_NEXT_EVENT}) where v is not null and epoch_us(ts2) - epoch_us(ts) <= 7200000000",
        _keys("events", "event_id"), "select event_id from events",
        """select event_id as node, min(event_id) over (partition by user_id, run) as component from (
             select *, sum(far) over (partition by user_id order by ts, event_id) as run from (
               select *, case when epoch_us(ts) - epoch_us(lag(ts) over (partition by user_id order by ts, event_id)) <= 7200000000 then 0 else 1 end as far from events))""",
    ),
    "user_prop": Workload(_user_prop, "select 2*user_id as u, 2*cast(json_extract_string(props, '$.k') as bigint)+1 as v from events where event_type = 'error' and value > 60"),
    "geo_tree": Workload(
        _geo, "select 4*n_regionkey::bigint as u, 4*n_nationkey::bigint+1 as v from nation union all select 4*c_nationkey::bigint+1, 4*c_custkey+2 from customer union all select 4*s_nationkey::bigint+1, 4*s_suppkey+3 from supplier",
        closed="""select node, min(node) over (partition by r) as component from (
             select 4*n_regionkey::bigint as node, n_regionkey as r from nation union select 4*n_nationkey::bigint+1, n_regionkey from nation
             union select 4*c_custkey+2, n_regionkey from customer join nation on c_nationkey = n_nationkey
             union select 4*s_suppkey+3, n_regionkey from supplier join nation on s_nationkey = n_nationkey)""",
    ),
    "doc_dup": Workload(
        _doc_dup, "select min(doc_id) over (partition by text) as u, doc_id as v from documents where text is not null",
        _keys("documents", "doc_id"), "select doc_id from documents",
        "select doc_id as node, min(doc_id) over (partition by text) as component from documents",
    ),
    "doc_line": Workload(
        _doc_line, f"select 2*doc_id as u, 2*rk+1 as v from {_LINES} join (select line, row_number() over (order by line) - 1 as rk from (select distinct line from {_LINES})) using (line)",
        _keys("documents", "2 * doc_id"), "select 2*doc_id from documents",
    ),
    "page_link": Workload(
        _page_link, f"select 2*page_id as u, 2*rk+1 as v from {_LINKS} join (select target, row_number() over (order by target) - 1 as rk from (select distinct target from {_LINKS})) using (target)",
    ),
    "page_host": Workload(
        _page_host, "select 2*page_id as u, 2*(dense_rank() over (order by regexp_extract(url, '://([^/]+)', 1)) - 1) + 1 as v from pages",
        closed="""select node, min(node) over (partition by h) as component from (
             select 2*page_id as node, regexp_extract(url, '://([^/]+)', 1) as h from pages
             union select 2*(dense_rank() over (order by regexp_extract(url, '://([^/]+)', 1)) - 1) + 1, regexp_extract(url, '://([^/]+)', 1) from pages)""",
    ),
    "embed_sim": Workload(
        _embed, "select a.vec_id as u, b.vec_id as v from embeddings a join embeddings b on a.vec_id < b.vec_id where list_cosine_similarity(a.embedding::double[], b.embedding::double[]) >= 0.4",
        _keys("embeddings", "vec_id"), "select vec_id from embeddings",
    ),
    "conv_chain": Workload(
        _conv, "select conv_id*1000+turn as u, conv_id*1000+nxt as v from (select *, lead(turn) over (partition by conv_id order by turn) as nxt from conversations) where nxt is not null",
        lambda s, d: table(s, d, "conversations").select((c("conv_id") * 1000 + c("turn")).alias("node")), "select conv_id*1000+turn from conversations",
        "select conv_id*1000+turn as node, min(conv_id*1000+turn) over (partition by conv_id) as component from conversations",
    ),
    "doc_bench": Workload(_doc_bench, "select 2*doc_id as u, 2*item_id+1 as v from documents d join benchmark b on contains(d.text, b.text)"),
}


def workload(spark: SparkSession, sf_dir: str, name: str, layout: str = "cached") -> EdgeGraph:
    """One of the graphs, normalised."""
    w = WORKLOADS[name]
    return EdgeGraph.from_edges(w.edges(spark, sf_dir), nodes=w.nodes(spark, sf_dir) if w.nodes else None, layout=layout)


def workload_sql(name: str) -> str:
    """``u, v`` rows of a graph's edges, in one direction, before normalisation."""
    return WORKLOADS[name].sql


def cc_ctes(edges: str, nodes: str | None = None) -> str:
    """Common table expressions that end in ``cc(node, label)``: labels by a keyed recursion."""
    base = "select distinct u, u from ee" + (f" union select node, node from ({nodes}) t(node)" if nodes else "")
    return f"""raw(u, v) as ({edges}),
      ee as (select u, v from raw where u <> v union select v, u from raw where u <> v),
      cc(node, label) using key (node) as ({base}
        union select ee.v, min(r.label) from cc r join ee on ee.u = r.node join recurring.cc c on c.node = ee.v where r.label < c.label group by ee.v)"""


def cc_sql(name: str, closed: bool = True) -> str:
    """DuckDB SQL for the labels of a workload: by its grouping key where there is one, else by recursion."""
    w = WORKLOADS[name]
    if closed and w.closed:
        return w.closed
    return f"with recursive {cc_ctes(w.sql, w.nodes_sql)} select node, label as component from cc"
