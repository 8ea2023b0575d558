"""DuckDB SQL that plays the supersteps round by round, so that an independent engine recounts every counter."""

from __future__ import annotations

#: Fixed values of the arithmetic draws, shared by the generator and its SQL: a prime and two multipliers below it.
PRIME, FIRST, SECOND = 2_147_483_647, 16_807, 48_271


def rounds_cte(name: str, edges: str, nodes: str | None = None, *, suppress: bool = True, bucket: float | None = None, order: str = "id", jump: bool = True) -> str:
    """Common table expressions that end in ``name(i, phase, node, old, mid, label, sent, deg)``: one row a node and round.

    Labels that follow degrees are ranks in the order of falling degree; they only rename nodes. ``bucket`` plays the
    restricted phase to its fixed point first. Without ``jump`` only the first superstep is played.
    """
    p = f"{name}_"
    lone = f" union select node, 0 from ({nodes}) t(node) where node is not null and node not in (select u from {p}ee)" if nodes else ""
    rank = "row_number() over (order by deg desc, node)" if order == "degree" else "node"
    # zero as a cut says that there is none: labels of a bucket are compared by their place in order
    cut = f"(select max(r) from (select r from {p}d order by r limit greatest(1, ceil({bucket}::double * (select count(*) from {p}d)))::bigint))" if bucket is not None else "null"
    going = ("(s.ann is null or s.label < s.ann)" if suppress else "true") + (f" and (f.phase = 2 or s.label <= (select c from {p}cut))" if bucket is not None else "")
    start = 1
    again = "case when f.i = 0 then 1 when f.phase = 1 and f.moved then 1 else 2 end" if bucket is not None else "1"
    stop = "f.i = 0 or f.phase = 1 or f.moved" if bucket is not None else "f.i = 0 or f.moved"
    hop = f"""heard as (select node, min(w) as w from (
            select m.node, q.old as w from m join m q on q.node = m.mid union all select old, mid from m where mid < old) group by node)
          select m.i, m.phase, m.node, m.old, m.mid, least(m.mid, coalesce(h.w, m.mid)) as label, m.ann, m.sent, m.deg from m left join heard h on h.node = m.node"""
    flat = "select i, phase, node, old, mid, mid as label, ann, sent, deg from m"
    return f"""{p}raw(u, v) as ({edges}),
      {p}ee as materialized (select u, v from {p}raw where u <> v union select v, u from {p}raw where u <> v),
      {p}deg as (select u as node, count(*) as deg from {p}ee group by u{lone}),
      {p}d as materialized (select node, deg, ({rank})::bigint as r from {p}deg),
      {p}e as materialized (select x.r as u, y.r as v from {p}ee join {p}d x on x.node = u join {p}d y on y.node = v),
      {p}cut as materialized (select {cut} as c),
      {name}(i, phase, node, old, mid, label, ann, sent, deg) as (
        select 0::bigint, {start}::bigint, r, r, r, r, null::bigint, 0::bigint, deg::bigint from {p}d
        union all
        (with f as (select any_value(i) as i, any_value(phase) as phase, bool_or(label < old) as moved from {name}),
          g as materialized (select s.*, f.i + 1 as now, {again} as later, ({going.replace('f.phase', '(' + again + ')')}) as going from {name} s, f where {stop}),
          o as (select e.v as node, min(g.label) as offer from g join {p}e e on e.u = g.node where g.going group by e.v),
          m as materialized (select g.now as i, g.later as phase, g.node, g.label as old, least(g.label, coalesce(o.offer, g.label)) as mid,
              case when g.going then g.label else g.ann end as ann, case when g.going then g.deg else 0 end as sent, g.deg from g left join o on o.node = g.node){", " + hop if jump else " " + flat}))"""


def trace_sql(name: str) -> str:
    """One row a round from such expressions: the counters as the engine defines them."""
    return f"""select i as iteration, phase, sum(sent)::bigint as offers, count(*) filter (where mid < old) as notices, count(*) as requests,
      count(*) filter (where label < old) as updates, count(*) filter (where mid < old) as spread_updates from {name} where i > 0 group by i, phase"""


def rmat_sql(scale: int, edge_factor: int = 16, seed: int = 1, probs: tuple = (0.57, 0.19, 0.19, 0.05)) -> str:
    """``u, v`` of the recursive-matrix edges with arithmetic draws."""
    a, b, c, _ = (f"{x!r}::double" for x in probs)
    draws = ", ".join(f"{draw_text('id', seed * 1000 + k)} as u{k}" for k in range(scale))
    src = " + ".join(f"(case when u{k} >= {a} + {b} then {1 << (scale - 1 - k)} else 0 end)" for k in range(scale))
    dst = " + ".join(f"(case when u{k} >= {a} and u{k} < {a} + {b} or u{k} >= {a} + {b} + {c} then {1 << (scale - 1 - k)} else 0 end)" for k in range(scale))
    return f"select ({src})::bigint as u, ({dst})::bigint as v from (select id, {draws} from (select x::bigint as id from range({edge_factor << scale}) t(x)))"


def draw_text(name: str, seed: int) -> str:
    """A number in [0, 1) from a whole number by modular squares; both engines read it alike."""
    once = f"(({name} + {seed + 1}) * {FIRST} + {seed} * 65537) % {PRIME}"
    twice = f"((({once}) * ({once})) % {PRIME} * {SECOND} + ({once}) * {seed % 97 + 3}) % {PRIME}"
    return f"((({twice}) * ({twice}) + {name}) % {PRIME}) / {PRIME}.0::double"
