"""DuckDB SQL of the graphs and of breadth-first search, written apart from the Spark code."""

from __future__ import annotations

_RANKED = "select d.u, {off} + r.r as v from d join (select key, row_number() over (order by key) - 1 as r from (select distinct key from d)) r using (key)"
_MESH = (
    "select event_id as u, lead(event_id) over (partition by user_id order by event_id) as v from events union all "
    "select event_id, lead(event_id) over (partition by cast(json_extract(props, '$.k') as bigint) order by event_id) from events"
)

RAW = {
    "part_supp": "select l_partkey as u, (select max(p_partkey) + 1 from part) + l_suppkey as v from lineitem",
    "cust_supp": "select o_custkey as u, (select max(c_custkey) + 1 from customer) + l_suppkey as v from orders join lineitem on o_orderkey = l_orderkey",
    "cust_part": "select o_custkey as u, (select max(c_custkey) + 1 from customer) + l_partkey as v from orders join lineitem on o_orderkey = l_orderkey",
    "order_part": "select l_orderkey as u, (select max(o_orderkey) + 1 from orders) + l_partkey as v from lineitem",
    "geo_tree": """
        with o as (select (select max(r_regionkey) + 1 from region) as n0, (select max(n_nationkey) + 1 from nation) as n1,
                          (select max(c_custkey) + 1 from customer) as n2, (select max(s_suppkey) + 1 from supplier) as n3)
        select n_regionkey as u, n0 + n_nationkey as v from nation, o
        union all select n0 + c_nationkey, n0 + n1 + c_custkey from customer, o
        union all select n0 + s_nationkey, n0 + n1 + n2 + s_suppkey from supplier, o
        union all select n0 + n1 + o_custkey, n0 + n1 + n2 + n3 + o_orderkey from orders, o""",
    "user_prop": "select user_id as u, (select max(user_id) + 1 from events) + cast(json_extract(props, '$.k') as bigint) as v from events",
    "event_mesh": f"select u, v from ({_MESH}) where v is not null",
    "event_chain": """
        select u, v from (
          select event_id as u, lead(event_id) over (partition by user_id order by event_id) as v from events
          union all select e, lead(e) over (order by user_id) from (select user_id, min(event_id) as e from events group by user_id)
        ) where v is not null""",
    "doc_word": "with d as (select doc_id as u, key from (select doc_id, unnest(string_split(lower(text), ' ')) as key from documents) where key <> '') "
    + _RANKED.format(off="(select max(doc_id) + 1 from documents)"),
    "doc_line": "with d as (select doc_id as u, key from (select doc_id, unnest(string_split(text, chr(10))) as key from documents) where length(key) > 10) "
    + _RANKED.format(off="(select max(doc_id) + 1 from documents)"),
    "page_link": """with d as (select page_id as u, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) as key from pages) """
    + _RANKED.format(off="(select max(page_id) + 1 from pages)"),
    "vec_knn": """
        with x as (select vec_id, embedding::double[] as e from embeddings),
        s as (select a.vec_id as u, b.vec_id as v, round(list_cosine_similarity(a.e, b.e), 9) as s from x a join x b on a.vec_id <> b.vec_id where a.vec_id % 100 = 0)
        select u, v from (select *, row_number() over (partition by u order by s desc, v) as r from s) where r <= 5""",
    "conv_chain": """
        select u, v from (
          select vid as u, lead(vid) over (partition by conv_id order by turn) as v from (
            select conv_id, turn, row_number() over (order by conv_id, turn) - 1 as vid from (select distinct conv_id, turn from conversations)
          )
        ) where v is not null""",
}


def kron(scale: int = 10, edgefactor: int = 16, seed: int = 42) -> str:
    n = edgefactor << scale
    return f"""
      select sum(case when q >= 2 then 1 << b else 0 end)::bigint as u, sum(case when q % 2 = 1 then 1 << b else 0 end)::bigint as v from (
        select e, b, case when s < 5700 then 0 when s < 7600 then 1 when s < 9500 then 2 else 3 end as q from (
          select e, b, ('0x' || substr(md5('{seed}:' || e || ':' || b), 1, 8))::bigint * 10000 // 4294967296 as s
          from range(0, {n}) t(e), range(0, {scale}) c(b)
        )
      ) group by e"""


def raw(graph: str) -> str:
    """``kron``, or ``kron`` with a scale, or a graph of the tables."""
    return kron(int(graph[4:] or 10)) if graph.startswith("kron") else RAW[graph]


#: Bounds above the depth of a search from the vertex of largest degree, at the scales the driver uses.
BOUND = {"event_mesh": 60, "doc_line": 20, "page_link": 16, "order_part": 10}


def ctes(graph: str, search: bool = True, bound: int | None = None, raw_sql: str | None = None, root: str = "select v from deg order by degree desc, v limit 1") -> str:
    """``with recursive`` list: raw, adj, deg, and for searches root, lev and state."""
    out = f"""with recursive raw as materialized (select u::bigint as u, v::bigint as v from ({raw_sql or raw(graph)})),
    adj as materialized (select u as src, v as dst from raw where u <> v union select v, u from raw where u <> v),
    deg as materialized (select src as v, count(*)::bigint as degree from adj group by src)"""
    if search:
        out += f""",
    root as materialized ({root}),
    walk(v, level) as (select v, 0 from root union select a.dst, w.level + 1 from walk w join adj a on a.src = w.v where w.level < {bound or BOUND.get(graph, 9)}),
    lev as materialized (select v, min(level)::int as level from walk group by v),
    up as (select a.dst as v, min(a.src) as parent from adj a join lev x on x.v = a.dst join lev p on p.v = a.src and p.level = x.level - 1 group by a.dst),
    state as materialized (select lev.v, coalesce(up.parent, lev.v) as parent, lev.level from lev left join up on up.v = lev.v)"""
    return out


def place(r: int, c: int) -> dict[str, str]:
    p = r * c
    return {"row": f"(({{}} % {p}) % {r})::int", "col": f"(({{}} % {p}) // {r})::int", "owner": f"({{}} % {p})::int", "local": f"({{}} // {p})::bigint"}


def vlq(x: str) -> str:
    steps = " ".join(f"when {x} < {1 << 7 * k} then {k}" for k in range(1, 9))
    return f"(case {steps} else 9 end)::bigint"


def bitmap_bytes(n: str, p: int) -> str:
    return f"(select sum((greatest(0, ({n} - q + {p} - 1) // {p}) + 7) // 8) from range(0, {p}) t(q))"


def level_stats(graph: str, r: int, c: int) -> str:
    """Body behind ctes(): the logical counts of each level."""
    g = place(r, c)
    n = "(select max(v) + 1 from deg)"
    return ctes(graph) + f""",
    tup as materialized (select s.level, a.src as u, a.dst as v from state s join adj a on a.src = s.v),
    sent as (select level, {g['row'].format('v')} as si, {g['col'].format('u')} as sj, {g['col'].format('v')} as rj, u, {g['local'].format('v')} as loc from tup
             where {g['col'].format('u')} <> {g['col'].format('v')}),
    du as (select level, u - coalesce(lag(u) over (partition by level, si, sj, rj order by u, loc), 0) as d from sent),
    fold as (select level, count(*)::bigint as tuples, (16 * count(*))::bigint as raw, (4 * count(*) + sum({vlq('d')}))::bigint as coded from du group by level),
    scan as (select level, count(*)::bigint as scanned from tup group by level),
    size as (select level, count(*)::bigint as frontier from state group by level),
    stats as materialized (
      select size.level, frontier, coalesce(scanned, 0)::bigint as scanned, coalesce(tuples, 0)::bigint as tuples,
        coalesce((select s2.frontier from size s2 where s2.level = size.level + 1), 0)::bigint as discovered,
        ({r - 1} * {bitmap_bytes(n, r * c)})::bigint as expand_bytes,
        coalesce(raw, 0)::bigint as fold_raw_bytes, coalesce(coded, 0)::bigint as fold_bytes
      from size left join scan using (level) left join fold using (level)
    )"""
