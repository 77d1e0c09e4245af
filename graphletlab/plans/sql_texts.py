"""DuckDB texts of the graphs and of what queries derive from them, as common table expressions."""

from __future__ import annotations

from graphletlab.functions.draws import below_sql, h48_sql

SHIFT = 1_000_000_000


def _shared(key: str, vertex: str, where: str = "true") -> str:
    return f"held as (select distinct {key} as k, {vertex} as x from lineitem where {where}), edges as (select distinct a.x as src, b.x as dst from held a join held b on a.k = b.k and a.x < b.x)"


GRAPHS = {
    "copart": _shared("l_orderkey", "l_partkey"),
    "copart_r": _shared("l_orderkey", "l_partkey", "l_returnflag = 'R'"),
    "copart_a": _shared("l_orderkey", "l_partkey", "l_returnflag = 'A'"),
    "cosupp": _shared("l_orderkey", "l_suppkey"),
    "cosupp_rf": _shared("l_orderkey", "l_suppkey", "l_returnflag = 'R' and l_linestatus = 'F'"),
    "dense08": f"edges as (select a.s_suppkey as src, b.s_suppkey as dst from supplier a join supplier b on a.s_suppkey < b.s_suppkey where {h48_sql(repr('dense'), 'a.s_suppkey', 'b.s_suppkey')} < {int(0.8 * (1 << 48))})",
    "cust_supp": f"edges as (select distinct o_custkey as src, l_suppkey + {SHIFT} as dst from orders join lineitem on o_orderkey = l_orderkey)",
    "order_part": f"edges as (select distinct l_orderkey as src, l_partkey + {SHIFT} as dst from lineitem)",
    "part_supp": f"edges as (select distinct l_partkey as src, l_suppkey + {SHIFT} as dst from lineitem)",
    "user_next": "follow as (select user_id as a, lead(user_id) over (order by ts, event_id) as b from events), edges as (select distinct least(a, b) as src, greatest(a, b) as dst from follow where a <> b)",
    "geo_tree": f"edges as (select c_nationkey::bigint + 2 * {SHIFT}::bigint as src, c_custkey + 4 * {SHIFT}::bigint as dst from customer union select s_nationkey::bigint + 2 * {SHIFT}::bigint, s_suppkey + 3 * {SHIFT}::bigint from supplier union select n_regionkey::bigint + {SHIFT}, n_nationkey::bigint + 2 * {SHIFT}::bigint from nation)",
}

ARCS = "arcs as (select src, dst from edges union all select dst, src from edges)"
DEG = "deg as (select src as v, count(*)::bigint as deg from arcs group by src)"
ORDER = "ord as (select v, (row_number() over (order by deg desc, v) - 1)::bigint as rank from deg)"
RANKED = "ranked as (select a.src, s.rank as src_rank, a.dst, d.rank as dst_rank from arcs a join ord s on s.v = a.src join ord d on d.v = a.dst)"
FORWARD = "fwd as (select o.v, o.rank, count(r.dst)::bigint as d from ord o left join ranked r on r.src = o.v and r.dst_rank > o.rank group by o.v, o.rank)"
#: Connected sets of three, once each, with their type.
TRIPLES = "triples as (select distinct list_sort([a.src, a.dst, b.dst]) as s, case when e.src is null then 'wedge' else 'triangle' end as type from arcs a join arcs b on a.src = b.src and a.dst < b.dst left join edges e on e.src = a.dst and e.dst = b.dst)"
TRI = "tri as (select x.src as a, x.dst as b, y.dst as c from edges x join edges y on x.dst = y.src join edges z on z.src = x.src and z.dst = y.dst)"
#: What a vertex reaches in up to three steps among those at or after it.
REACH = """s1 as (select src as v, src_rank as r, dst as w from ranked where dst_rank > src_rank),
s2 as (select s1.v, s1.r, x.dst as w from s1 join ranked x on x.src = s1.w and x.dst_rank >= s1.r),
s3 as (select s2.v, s2.r, x.dst as w from (select distinct v, r, w from s2) s2 join ranked x on x.src = s2.w and x.dst_rank >= s2.r)"""


def reached(k: int) -> str:
    parts = " union ".join(["select v, v as w from ord", *(f"select v, w from s{i}" for i in range(1, k))])
    return f"{REACH}, got as (select v, count(distinct w)::bigint as n from ({parts}) group by v)"


def buckets(k: int) -> str:
    return f"{reached(k)}, buckets as (select f.v, f.rank, f.d, g.n >= {k} as nonempty, case when g.n >= {k} then f.d ** {k - 1} else 0 end::hugeint as b from fwd f join got g on g.v = f.v), total as (select sum(b) as z from buckets)"


def graph(name: str, *more: str) -> str:
    return "with " + ", ".join([GRAPHS[name], ARCS, *more])


def static(name: str, *more: str) -> str:
    """A graph with its static degree order."""
    return graph(name, DEG, ORDER, RANKED, FORWARD, *more)


def starts(k: int, trials: int, seed: int) -> str:
    """Start draws over buckets."""
    return f"{buckets(k)}, low as (select *, coalesce(sum(b) over (order by rank rows between unbounded preceding and 1 preceding), 0)::hugeint as lo from buckets where b > 0), draws as (select i as trial, {below_sql('(select z from total)', str(seed), repr('start'), 'i')} as x from range({trials}) t(i)), starts as (select trial, v, rank as vrank, d from draws join low on x >= lo and x < lo + b)"


CLOSED4 = f"""{TRI},
te as (select src, dst, count(*) as t from (select a as src, b as dst from tri union all select a, c from tri union all select b, c from tri) group by src, dst),
tv as (select v, count(*) as t from (select a as v from tri union all select b from tri union all select c from tri) group by v),
common as (select a.dst as a, b.dst as b, count(*) as c from arcs a join arcs b on a.src = b.src and a.dst < b.dst group by 1, 2),
raw0 as (select (select count(*) from tri) as t, (select sum(deg * (deg - 1) * (deg - 2)) // 6 from deg) as s, (select sum((x.deg - 1) * (y.deg - 1)) from edges join deg x on x.v = src join deg y on y.v = dst) as p, (select sum(t * (deg - 2)) from tv join deg using (v)) as w, (select sum(c * (c - 1)) // 4 from common) as c, (select sum(t * (t - 1)) // 2 from te) as d,
  (select count(*) from tri x join tri y on x.a = y.a and x.b = y.b and x.c < y.c join edges e on e.src = x.c and e.dst = y.c) as k),
raw as (select t, coalesce(s, 0) as s, coalesce(p, 0) as p, coalesce(w, 0) as w, coalesce(c, 0) as c, coalesce(d, 0) as d, k from raw0),
dia as (select *, d - 6 * k as diamond from raw), cyc as (select *, c - diamond - 3 * k as cycle from dia), pw as (select *, w - 4 * diamond - 12 * k as paw from cyc),
types as (select s - paw - 2 * diamond - 4 * k as claw, p - 3 * t - 2 * paw - 4 * cycle - 6 * diamond - 12 * k as path, paw, cycle, diamond, k as clique from pw)"""
