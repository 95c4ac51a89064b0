"""SQL of the graphs on the given tables and of iterated methods, for the oracle."""

from __future__ import annotations

EDGES = {
    "G_ps": "select 'P:' || l_partkey as src, 'S:' || l_suppkey as dst, sum(l_quantity) as weight from lineitem group by 1, 2",
    "G_cp": "select 'C:' || o_custkey as src, 'P:' || l_partkey as dst, sum(l_quantity) as weight from lineitem join orders on l_orderkey = o_orderkey group by 1, 2",
    "G_cs": "select 'C:' || o_custkey as src, 'S:' || l_suppkey as dst, sum(l_quantity) as weight from lineitem join orders on l_orderkey = o_orderkey group by 1, 2",
    "G_doc": "select 'D:' || doc_id as src, 'T:' || term as dst, count(*)::double as weight from (select doc_id, unnest(regexp_extract_all(lower(text), '[a-z]+')) as term from documents) group by 1, 2",
    "G_link": "select 'P:' || page_id as src, 'L:' || target as dst, count(*)::double as weight from (select page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]+)\"', 1)) as target from pages) group by 1, 2",
    "G_user": "select 'U:' || user_id as src, 'U:' || nxt as dst, min(value) as weight from (select user_id, value, lead(user_id) over (order by ts, event_id) as nxt from events) where nxt is not null and nxt <> user_id group by 1, 2",
    "G_star": "select 'U:' || user_id as src, 'E:' || event_type as dst, count(*)::double as weight from events group by 1, 2",
    "G_nation": "select 'N:' || c_nationkey as src, 'N:' || s_nationkey as dst, sum(l_extendedprice * (1 - l_discount)) as weight from lineitem join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey join supplier on l_suppkey = s_suppkey group by 1, 2",
    "G_conv": "select 'V:' || a.conv_id || ':' || a.turn as src, 'V:' || a.conv_id || ':' || (a.turn + 1) as dst, 1.0::double as weight from (select distinct conv_id, turn from conversations) a join (select distinct conv_id, turn from conversations) b on a.conv_id = b.conv_id and b.turn = a.turn + 1",
}
EDGES["G_trade"] = f"select * from ({EDGES['G_ps']}) union all select * from ({EDGES['G_cp']}) union all select * from ({EDGES['G_cs']})"


def md5_32(x: str) -> str:
    return f"('0x' || substr(md5({x}), 1, 8))::bigint"


def part_of(p: int) -> str:
    return f"({md5_32('src || chr(124) || dst')} % {p})"


def owner_of(p: int, column: str) -> str:
    return f"({md5_32(column)} % {p})"


def graph(name: str, p: int | None = None) -> str:
    """with e (edges), v (ids), dg (degrees); with p also placed, o (owners) and reps (replicas)."""
    out = f"""with recursive e as materialized ({EDGES[name]}),
    v as (select src as id from e union select dst from e),
    dg as (select id, count(*) as degree, sum(o)::bigint as out_degree, sum(i)::bigint as in_degree from (select src as id, 1 as o, 0 as i from e union all select dst, 0, 1 from e) group by id)"""
    if p is not None:
        out += f""",
    placed as materialized (select src, dst, weight, {part_of(p)} as part from e),
    o as materialized (select id, {owner_of(p, 'id')} as owner from v),
    eo as materialized (select e.src, e.dst, a.owner as so, b.owner as d_o from e join o a on a.id = e.src join o b on b.id = e.dst),
    reps as materialized (select src as id, part from placed union select dst, part from placed),
    gh as (select src as id, d_o as part from eo where so <> d_o union select dst, so from eo where so <> d_o)"""
    return out


def pagerank(name: str, k: int) -> str:
    """Chained steps r0 ... rk of ranks over graph(name)."""
    out = graph(name) + ",\n    od as (select src, count(*)::double as od from e group by src),\n    r0 as (select id, 1.0::double as rank from v)"
    for i in range(1, k + 1):
        out += f",\n    r{i} as materialized (select v.id, 0.15 + 0.85 * coalesce(sum(r.rank / od.od), 0) as rank from v left join e on e.dst = v.id left join od on od.src = e.src left join r{i - 1} r on r.id = e.src group by v.id)"
    return out


def zipf(ps: list[int], alphas: list[float], v: int) -> str:
    return f"""with p as (select unnest([{', '.join(map(str, ps))}]) as p), a as (select unnest([{', '.join(f'{x}::double' for x in alphas)}]) as alpha),
    d as (select range::double as d from range(1, {v})),
    g as (select alpha, p, sum(pow(d, -alpha)) as h, sum(pow(d, 1 - alpha)) as h1, sum(pow(1 - 1.0::double / p, d) * pow(d, -alpha)) as miss from d, a, p group by alpha, p)"""


def zipf_large(ps: list[int], alphas: list[float], v: int) -> str:
    """n (alpha, h, h1) summed over every degree below v, and g (alpha, p, miss) over those whose chances are not 0 in a double."""
    few = min(v, 745 * max(ps))
    return f"""with p as (select unnest([{', '.join(map(str, ps))}]) as p), a as (select unnest([{', '.join(f'{x}::double' for x in alphas)}]) as alpha),
    d as (select range::double as d from range(1, {v})),
    n as (select alpha, sum(pow(d, -alpha)) as h, sum(pow(d, 1 - alpha)) as h1 from d, a group by alpha),
    g as (select alpha, p, sum(pow(1 - 1.0::double / p, d) * pow(d, -alpha)) as miss from d, a, p where d < {few} group by alpha, p)"""
