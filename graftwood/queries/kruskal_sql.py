"""Forests of any graph in DuckDB, beside the engine's: edges in order by one recursive row of labels, or rounds of cheapest edges unrolled."""

FOREST = """
with recursive g as ({graph}),
ids as (select id, (row_number() over (order by id) - 1)::bigint as pos from (select u as id from g union select v from g)),
e as (select row_number() over (order by g.w, g.u, g.v)::bigint as r, a.pos as u, b.pos as v from g join ids a on a.id = g.u join ids b on b.id = g.v),
k(one, r, lab, picked) using key (one) as (
  select 1, 0::bigint, (select list(pos order by pos) from ids), []::bigint[]
  union
  select 1, m.r, list_transform(m.lab, lambda c: case when c = m.lab[m.v + 1] then m.lab[m.u + 1] else c end), list_append(m.picked, m.r)
  from (select min(e.r) as r, arg_min(e.u, e.r) as u, arg_min(e.v, e.r) as v, any_value(k.lab) as lab, any_value(k.picked) as picked
        from k, e where e.r > k.r and k.lab[e.u + 1] <> k.lab[e.v + 1]) m where m.r is not null),
taken as (select unnest(picked) as r from k),
named as (select row_number() over (order by w, u, v)::bigint as r, (row_number() over (order by u, v) - 1)::bigint as eid, u, v, w from g)
"""


def forest(graph: str) -> str:
    """eid, u, v, w of the forest of `graph`, SQL that gives u, v, w."""
    return FOREST.format(graph=graph) + "select eid, u, v, w from named join taken using (r)"


def totals(graph: str) -> str:
    return FOREST.format(graph=graph) + "select count(*)::bigint as n_edges, coalesce(sum(w), 0)::bigint as weight from named join taken using (r)"


def unrolled(graph: str, rounds: int = 18) -> str:
    """CTEs up to `taken` (eid) and `named` (eid, u, v, w), and of round i `e{i}` (its edges) and `p{i}` (its picks); for graphs of up to 2 ** rounds vertices.

    Each round numbers components by the root of their picks, found by walking the picks to the mutual pair's smaller end.
    """
    parts = [f"with recursive g as materialized ({graph})", "named as materialized (select (row_number() over (order by u, v) - 1)::bigint as eid, u, v, w from g)", "e0 as materialized (select eid, (row_number() over (order by w, u, v))::bigint as r, u, v from named)"]
    for i in range(rounds):
        parts += [
            f"p{i} as materialized (select id, min(r) as r, arg_min(eid, r) as eid, arg_min(far, r) as far from (select u as id, v as far, r, eid from e{i} union all select v, u, r, eid from e{i}) group by id)",
            f"h{i} as materialized (select p.id, case when q.far = p.id and p.id < p.far then p.id else p.far end as up from p{i} p join p{i} q on q.id = p.far)",
            f"w{i}(id, cur) as (select id, up from h{i} union select w{i}.id, h{i}.up from w{i} join h{i} on h{i}.id = w{i}.cur where h{i}.up <> w{i}.cur)",
            f"l{i} as materialized (select w{i}.id, w{i}.cur as root from w{i} join h{i} on h{i}.id = w{i}.cur where h{i}.up = h{i}.id)",
            f"e{i + 1} as materialized (select arg_min(eid, r) as eid, min(r) as r, u, v from (select eid, r, least(a.root, b.root) as u, greatest(a.root, b.root) as v from e{i} e join l{i} a on a.id = e.u join l{i} b on b.id = e.v where a.root <> b.root) group by u, v)",
        ]
    taken = " union ".join(f"select eid from p{i}" for i in range(rounds))
    return ",\n".join([*parts, f"taken as ({taken})"]) + "\n"


def forest_by_rounds(graph: str, rounds: int = 18) -> str:
    """The same as forest, for graphs that a row of all labels is too long for."""
    return unrolled(graph, rounds) + "select eid, u, v, w from named join taken using (eid)"


def shrink(graph: str, rounds: int = 18) -> str:
    """iteration, n_live, two_m, decrease, pct_dec, density of each round that has edges."""
    rows = " union all ".join(f"select {i + 1} as iteration, (select count(*) from p{i}) as n_live, (select 2 * count(*) from e{i}) as two_m" for i in range(rounds))
    return unrolled(graph, rounds) + f""", sizes as ({rows}), live as (select *, lag(two_m) over (order by iteration) as before from sizes where two_m > 0)
select iteration::int as iteration, n_live::bigint as n_live, two_m::bigint as two_m, (before - two_m)::bigint as decrease, round(100.0::double * (before - two_m) / before, 1) as pct_dec, round(two_m / 2.0::double / n_live, 1) as density from live"""
