"""Forests by every method and workload, the steps of a round, and measures."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..baselines import pruning
from ..measures import cost, traces
from ..operators import applications as apps
from ..operators import forests as ops
from ..operators import rounds
from ..operators.components import components
from ..operators.growth import growth_stats, msf_growth
from ..plans.planner import Limits, msf_auto
from ..schema import as_graph, directed, key_part, prefix_positions
from ..session import materialize
from ..sources import generated as gen
from ..sources import tables
from . import kruskal_sql
from .registry import query

METHODS = {
    "el_hash": ("part_supplier", lambda g: ops.msf_edge_list(g, "hash", base_n=0)),
    "el_sort": ("cust_supplier", lambda g: ops.msf_edge_list(g, "sort", base_n=0)),
    "el_jump": ("order_part", lambda g: ops.msf_edge_list(g, base_n=0, connect_by="jump")),
    "el_base": ("copurchase", lambda g: ops.msf_edge_list(g)),
    "el_struct_key": ("order_part", lambda g: ops.msf_edge_list(g, base_n=0, key="struct")),
    "el_rank_key": ("conversation_chain", lambda g: ops.msf_edge_list(g, base_n=0, key="rank")),
    "adjacency": ("order_part", ops.msf_adjacency),
    "buffers": ("order_part", ops.msf_adjacency_buffers),
    "lookup": ("part_supplier", ops.msf_lookup),
    "lookup_shuffle": ("order_part", lambda g: ops.msf_lookup(g, "shuffle", purge_ratio=None)),
    "lookup_purged": ("copurchase", lambda g: ops.msf_lookup(g, purge_ratio=0.2)),
    "lookup_linked": ("order_part", lambda g: ops.msf_lookup(g, physical="linked")),
    "growth_p1": ("order_part", lambda g: msf_growth(g, p=1, base_n=0)),
    "growth_p4": ("order_part", lambda g: msf_growth(g, p=4, base_n=0)),
    "growth_p4_lightest": ("order_part", lambda g: msf_growth(g, p=4, base_n=0, stop="lightest-foreign", hook_mature=True)),
    "growth_pn": ("conversation_chain", lambda g: msf_growth(g, p=1 << 40, base_n=0)),
    "growth_hash": ("order_part", lambda g: msf_growth(g, p=8, base_n=100, partitioner="hash")),
    "growth_balanced": ("copurchase", lambda g: msf_growth(g, base_n=0, arcs_a_part=10_000)),
    "prim": ("order_part", lambda g: pruning.msf_single(g, "prim")),
    "kruskal": ("order_part", lambda g: pruning.msf_single(g, "kruskal")),
    "contraction_seq": ("order_part", lambda g: pruning.msf_single(g, "contraction")),
    "dense": ("copurchase", pruning.msf_dense),
    "jump_balanced": ("part_supplier", lambda g: ops.msf_edge_list(g, base_n=0, connect_by="jump")),
    "sample_filter": ("order_part", pruning.msf_sample_filter),
    "local_filter": ("order_part", pruning.msf_local_filter),
    "auto": ("cust_supplier", msf_auto),
    "auto_lookup": ("order_part", lambda g: msf_auto(g, Limits(base_n=0, blocks=1 << 20))),
    "auto_rounds": ("copurchase", lambda g: msf_auto(g, Limits(base_n=100, broadcast=40_000))),
}


def forest_query(name: str, graph: str, method) -> None:
    query(f"msf_{name}", kruskal_sql.forest_by_rounds(tables.GRAPHS[graph][1]))(lambda spark, d: method(tables.graph(spark, d, graph)).forest)


for _name, (_graph, _method) in METHODS.items():
    forest_query(_name, _graph, _method)

FAMILY_METHODS = {
    "mesh2d": ops.msf_adjacency_buffers, "mesh60": ops.msf_adjacency, "cube40": ops.msf_adjacency_buffers,
    "random4": ops.msf_lookup, "random6": ops.msf_lookup, "random10": lambda g: ops.msf_edge_list(g, base_n=0), "random20": pruning.msf_local_filter,
    **{f"str{i}": lambda g: msf_growth(g, p=4, base_n=0) for i in range(4)},
    "stall_cycles": lambda g: msf_growth(g, p=20, base_n=0), "six_vertices": lambda g: ops.msf_edge_list(g, base_n=0), "dense_pairs": pruning.msf_dense,
}


def family_query(name: str, family: gen.Sized, method) -> None:
    sql = family.edges_sql()
    # a structured graph is a tree, so all of it is its forest
    tree = f"select (row_number() over (order by u, v) - 1)::bigint as eid, u, v, w from ({sql})"
    query(f"msf_{name}", tree if name.startswith("str") else kruskal_sql.forest_by_rounds(sql))(lambda spark, d: method(family.graph(spark, d)).forest)
    query(f"graph_{name}", sql)(lambda spark, d: family.edges(spark, d))


for _name, _method in FAMILY_METHODS.items():
    family_query(_name, gen.FAMILIES[_name], _method)

PRICED = f"""
with m as ({gen.FAMILIES["mesh2d"].edges_sql()})
select u, v, abs(round(a.o_totalprice * 100)::bigint - round(b.o_totalprice * 100)::bigint) as w from m join orders a on a.o_orderkey = u join orders b on b.o_orderkey = v"""


def priced_mesh(spark, d):
    """The mesh with weights of the data: the cents between two orders' prices."""
    price = tables.load(spark, d, "orders").select("o_orderkey", tables.cents("o_totalprice").alias("price"))
    ends = [price.select(F.col("o_orderkey").alias(x), F.col("price").alias(f"p{x}")) for x in ("u", "v")]
    return gen.FAMILIES["mesh2d"].edges(spark, d).join(ends[0], "u").join(ends[1], "v").select("u", "v", F.abs(F.col("pu") - F.col("pv")).alias("w"))


query("graph_mesh2d_priced", PRICED)(priced_mesh)
query("msf_mesh2d_priced", kruskal_sql.forest_by_rounds(PRICED))(lambda spark, d: msf_growth(as_graph(priced_mesh(spark, d)), p=4, base_n=0, stop="lightest-foreign", hook_mature=True).forest)

SWEEP = (1, 2, 4, 8)


@query("sweep_workers", kruskal_sql.unrolled(gen.FAMILIES["mesh2d"].edges_sql()) + f"select p::int as p, count(*)::bigint as n_edges, sum(w)::bigint as weight from named join taken using (eid), (values {', '.join(f'({p})' for p in SWEEP)}) x(p) group by p")
def sweep_workers(spark, d):
    """The mesh grown by 1 to 8 workers: the same forest. Seconds are in `bench.py --detail`."""
    g, out = gen.FAMILIES["mesh2d"].graph(spark, d), None
    for p in SWEEP:
        forest = msf_growth(g, p=p, base_n=0, part_arcs=None).forest.agg(F.count("*").alias("n_edges"), F.sum("w").alias("weight")).select(F.lit(p).alias("p"), "n_edges", "weight")
        out = forest if out is None else out.unionByName(forest)
    return out


def graph_query(name: str) -> None:
    sql = f"select (row_number() over (order by u, v) - 1)::bigint as eid, u, v, w from ({tables.GRAPHS[name][1]})"
    query(f"graph_{name}", sql)(lambda spark, d: tables.graph(spark, d, name).edges)


for _name in tables.GRAPHS:
    graph_query(_name)

query("msf_events", """
select (row_number() over (order by u, v) - 1)::bigint as eid, u, v, w from (""" + tables.GRAPHS["event_chain"][1] + ")")(lambda spark, d: ops.msf_edge_list(tables.graph(spark, d, "event_chain"), base_n=0).forest)
query("msf_geo6_total", kruskal_sql.unrolled(tables.GRAPHS["geo6"][1]) + "select count(*)::bigint as n_edges, round(sum(w), 6) as weight from named join taken using (eid)")(
    lambda spark, d: ops.msf_edge_list(tables.graph(spark, d, "geo6"), base_n=0, key="rank").forest.agg(F.count("*").alias("n_edges"), F.round(F.sum("w"), 6).alias("weight")))

# steps of one round

STEPS = """
with recursive g as ({graph}), e as (select (row_number() over (order by u, v) - 1)::bigint as eid, u, v, w from g),
arcs as (select u as src, v as dst, w, eid from e union all select v, u, w, eid from e),
picks as (select src as id, dst, w, eid from (select *, row_number() over (partition by src order by w, eid) as r from arcs) where r = 1),
ptr as (select p.id, case when q.dst = p.id and p.id < p.dst then p.id else p.dst end as ptr from picks p left join picks q on q.id = p.dst),
walk(id, cur) as (select id, ptr from ptr union select walk.id, ptr.ptr from walk join ptr on ptr.id = walk.cur),
label as (select id, min(id) over (partition by cur) as super from walk where cur in (select id from ptr where ptr = id)),
apart as (select eid, least(a.super, b.super) as u, greatest(a.super, b.super) as v, w from e join label a on a.id = e.u join label b on b.id = e.v where a.super <> b.super),
kept as (select eid, u, v, w from (select *, row_number() over (partition by u, v order by w, eid) as r from apart) where r = 1)
""".format(graph=tables.GRAPHS["order_part"][1])
STEP_GRAPH = USE_GRAPH = "order_part"


def first_picks(spark, d, graph):
    edges = ops.keyed(tables.graph(spark, d, graph))
    return edges, rounds.find_min(directed(edges))


def step(name: str, sql: str):
    def put(f):
        query(name, sql)(lambda spark, d: f(spark, d, STEP_GRAPH))
        return f

    return put


def weighed(df):
    return df.select("eid", "u", "v", key_part(F.col("key")).alias("w"))


@step("step_find_min", STEPS + "select id, dst, w, eid from picks")
def step_find_min(spark, d, graph):
    return first_picks(spark, d, graph)[1].select("id", "dst", key_part(F.col("key")).alias("w"), "eid")


@step("step_chosen", STEPS + "select distinct eid from picks")
def step_chosen(spark, d, graph):
    return rounds.chosen(first_picks(spark, d, graph)[1])


for _how in ("jump", "local"):
    step(f"step_connect_{_how}", STEPS + "select id, super from label")(lambda spark, d, graph, how=_how: rounds.connect(first_picks(spark, d, graph)[1], how))
for _how in ("hash", "sort"):
    step(f"step_compact_{_how}", STEPS + "select eid, u, v, w from kept")(lambda spark, d, graph, how=_how: weighed(rounds.compact(first_picks(spark, d, graph)[0], rounds.connect(first_picks(spark, d, graph)[1]), how)))


@step("step_relabel", STEPS + "select eid, u, v, w from apart")
def step_relabel(spark, d, graph):
    edges, picks = first_picks(spark, d, graph)
    apart = rounds.relabel(edges, rounds.connect(picks))
    return weighed(apart.select("eid", F.least("cu", "cv").alias("u"), F.greatest("cu", "cv").alias("v"), "key"))


@step("step_relabel_dense", STEPS + "select id, super, (dense_rank() over (order by super) - 1)::bigint as dense from label")
def step_relabel_dense(spark, d, graph):
    return rounds.relabel_dense(rounds.connect(first_picks(spark, d, graph)[1]))


@step("step_append_members", STEPS + "select super, string_agg(id::varchar, ',' order by id) as members from label group by super")
def step_append_members(spark, d, graph):
    return rounds.append_members(rounds.connect(first_picks(spark, d, graph)[1])).select("super", F.array_join("members", ",").alias("members"))


@query("step_prefix_positions", f"select u, v, w, (row_number() over (order by w, u, v) - 1)::bigint as place from ({tables.GRAPHS['part_supplier'][1]})")
def step_prefix_positions(spark, d):
    return prefix_positions(tables.graph(spark, d, "part_supplier").edges.select("u", "v", "w"), ["w", "u", "v"], "place")


@step("step_adjacency_compact", STEPS + "select count(*)::bigint as n, sum(w)::bigint as w, sum(eid)::bigint as eids from kept")
def step_adjacency_compact(spark, d, graph):
    edges, picks = first_picks(spark, d, graph)
    adj = ops.compact_adjacency(ops.adjacency_arrays(edges), rounds.connect(picks))
    flat = adj.select("id", F.explode("nbrs").alias("x")).filter(F.col("id") < F.col("x.dst"))
    return flat.agg(F.count("*").alias("n"), F.sum(key_part(F.col("x.key"))).alias("w"), F.sum("x.eid").alias("eids"))


@step("step_buffers_compact", STEPS + "select count(*)::bigint as n, sum(w)::bigint as w, sum(eid)::bigint as eids from kept")
def step_buffers_compact(spark, d, graph):
    edges, picks = first_picks(spark, d, graph)
    adj = ops.compact_buffers(ops.adjacency_arrays(edges), rounds.connect(picks))
    flat = adj.select("id", F.explode("nbrs").alias("x")).filter(F.col("id") < F.col("x.dst"))
    return flat.agg(F.count("*").alias("n"), F.sum(key_part(F.col("x.key"))).alias("w"), F.sum("x.eid").alias("eids"))


@step("step_sort_adjacency", "select u as id, string_agg(v::varchar, ',' order by v) as nbrs from (" + tables.GRAPHS["order_part"][1] + ") group by u")
def step_sort_adjacency(spark, d, graph):
    rows = tables.graph(spark, d, graph).edges.groupBy(F.col("u").alias("id")).agg(F.collect_list("v").alias("nbrs"))
    return ops.sort_adjacency(rows, short=4).select("id", F.array_join("nbrs", ",").alias("nbrs"))


@step("step_pick_unvisited", STEPS + "select id, dst, w, eid from picks where id % 3 <> 0")
def step_pick_unvisited(spark, d, graph):
    edges, _ = first_picks(spark, d, graph)
    visited = edges.select(F.explode(F.array("u", "v")).alias("src")).distinct().filter("src % 3 = 0")
    return rounds.find_min(directed(edges).join(visited, "src", "left_anti")).select("id", "dst", key_part(F.col("key")).alias("w"), "eid")


@step("step_drop_finished", STEPS + "select distinct super as id from label where super in (select u from kept union select v from kept)")
def step_drop_finished(spark, d, graph):
    edges, picks = first_picks(spark, d, graph)
    label = rounds.connect(picks)
    left = rounds.compact(edges, label)
    return label.select(F.col("super").alias("id")).distinct().join(left.select(F.explode(F.array("u", "v")).alias("id")).distinct(), "id", "left_semi")


@step("step_lookup_update", STEPS + "select id, super from label")
def step_lookup_update(spark, d, graph):
    edges, picks = first_picks(spark, d, graph)
    look = edges.select(F.explode(F.array("u", "v")).alias("id")).distinct().withColumn("super", F.col("id"))
    to = rounds.connect(picks).select(F.col("id").alias("old"), F.col("super").alias("new"))
    return look.join(to, F.col("super") == F.col("old"), "left").select("id", F.coalesce("new", "super").alias("super"))


@query("components", "select conv_id * 1000 + turn as id, min(conv_id * 1000 + turn) over (partition by conv_id) as comp from conversations where conv_id in (select conv_id from conversations group by 1 having count(distinct turn) > 1)")
def all_components(spark, d):
    return components(tables.graph(spark, d, "conversation_chain").edges.select("u", "v"))


# measures

CHAINS = "with v as (select distinct n_regionkey * 2 + 1 as comp_key, n_nationkey * 2 as id, n_nationkey::bigint as w from nation)"


@query("forest_summary", kruskal_sql.unrolled(tables.GRAPHS["cust_supplier"][1]) + "select count(*)::bigint as n_edges, coalesce(sum(w), 0)::bigint as weight from named join taken using (eid)")
def forest_summary(spark, d):
    return ops.msf_edge_list(tables.graph(spark, d, "cust_supplier")).forest.agg(F.count("*").alias("n_edges"), F.coalesce(F.sum("w"), F.lit(0)).alias("weight"))


@query("component_summary", CHAINS + " select least(min(id), comp_key)::bigint as comp, (count(*) + 1)::bigint as n_vertices, count(*)::bigint as n_edges, sum(w)::bigint as weight, max(w) as heaviest from v group by comp_key")
def component_summary(spark, d):
    g = tables.graph(spark, d, "nation_region")
    return apps.component_summary(g, ops.msf_edge_list(g))


@query("degree_profile", "with x as (select id, count(*) as d from (select u as id from g union all select v from g) group by id) select count(*)::bigint as lists, count(*) filter (d <= 100)::bigint as short_lists, round(count(*) filter (d <= 100) / count(*), 4) as share_short, max(d)::bigint as longest from x".replace("from g ", "from (" + tables.GRAPHS["part_supplier"][1] + ") ").replace("from g)", "from (" + tables.GRAPHS["part_supplier"][1] + "))"))
def degree_profile(spark, d):
    return apps.degree_profile(tables.graph(spark, d, "part_supplier").edges)


def cost_sql() -> str:
    """The table of costs, by formulas of its own in SQL."""
    return """
with sizes as (select year(l_shipdate)::int as y, (count(distinct l_partkey) + count(distinct l_suppkey))::double as n, count(*)::double as m from lineitem group by 1),
base as (select y, n, m, p::double as p from sizes, (values (1), (8)) c(p)),
x as (select *, log2(n) as ln, log2(m) as lm, log2(greatest(n / p, 1)) as lnp, log2(greatest(2 * m / p, 1)) as l2mp, log2(greatest(m / n, 1)) as lmn from base),
rows as (
  select 'el_round' as method, y, n, m, p, (n + n * ln) / p + 2 * m / p * (4 + 2 * l2mp) as me, m / p * lm as tc from x
  union all select 'el', y, n, m, p, ((n + n * ln) / p + 2 * m / p * (4 + 2 * l2mp)) * ln, m / p * lm * ln from x
  union all select 'aa_round', y, n, m, p, (8 * n + 5 * m + n * ln) / p + 2 * (n * lnp + m * lmn) / p, (n * lm + m * lmn) / p from x
  union all select 'lt_compact', y, n, m, p, 8 * n / p + 4 * n * lnp / p, n * ln / p from x
  union all select 'lt', y, n, m, p, (8 * n + (2 * n + m) * ln) / p + 4 * n * lnp / p, (m + n) / p * ln from x
  union all select 'cg', y, n, m, p, null, m * ln / p from x)
select method, y, n::bigint as n, m::bigint as m, p::int as p, round(me)::bigint as accesses, round(tc)::bigint as time from rows"""


@query("cost_table", cost_sql())
def cost_table(spark, d):
    """Costs of the part-supplier graphs of each year's lines, by their vertices and rows."""
    years = tables.load(spark, d, "lineitem").groupBy(F.year("l_shipdate").alias("y")).agg((F.countDistinct("l_partkey") + F.countDistinct("l_suppkey")).alias("n"), F.count(F.lit(1)).alias("m"))
    rows = [(name, r["y"], *more) for r in years.collect() for name, *more in cost.table_of([(r["n"], r["m"])])]  # one row a year
    return spark.createDataFrame(rows, "method string, y int, n long, m long, p int, accesses long, time long")


SHRINK = ("iteration", "n_live", "two_m", "decrease", "pct_dec", "density")


@query("shrink_table", kruskal_sql.shrink(gen.FAMILIES["shrink"].edges_sql()))
def shrink_table(spark, d):
    """Rounds of the random graph of 10,000 vertices and 30,024 edges."""
    return traces.shrink_table(spark, ops.msf_edge_list(gen.FAMILIES["shrink"].graph(spark, d), base_n=0).trace).select(*SHRINK)


SHRUNK = ("mesh2d", "random6", "str0", "str2", "cube40")


@query("shrink_all_families", " union all ".join(f"select *, '{name}' as family from ({kruskal_sql.shrink(gen.FAMILIES[name].edges_sql())})" for name in SHRUNK))
def shrink_all_families(spark, d):
    out = None
    for name in SHRUNK:
        rows = traces.shrink_table(spark, ops.msf_edge_list(gen.FAMILIES[name].graph(spark, d), base_n=0).trace).select(*SHRINK).withColumn("family", F.lit(name))
        out = rows if out is None else out.unionByName(rows)
    return out


STRUCTURES = {"edge list": lambda g: ops.msf_edge_list(g, base_n=0), "arrays": ops.msf_adjacency, "buffers": ops.msf_adjacency_buffers, "lookup": ops.msf_lookup}
DENSITIES = {k: gen.Sized(lambda n, k=k: gen.random_m(n, gen.scaled(n, k)), lambda c: c // 10, "{c} // 10") for k in (4, 6, 10)}


def breakdown(spark, d) -> list[tuple]:
    """method, edges a vertex, trace of each structure at three densities."""
    graphs = {k: f.graph(spark, d) for k, f in DENSITIES.items()}
    return [(name, k, f(g).trace) for k, g in graphs.items() for name, f in STRUCTURES.items()]


@query("step_breakdown")
def step_breakdown(spark, d):
    """Seconds in pick, connect and compact of four structures at three densities."""
    rows = [(name, k, *(float(traces.step_times(t)[x]) for x in ("pick", "connect", "compact"))) for name, k, t in breakdown(spark, d)]
    return spark.createDataFrame(rows, "method string, density int, pick double, connect double, compact double")


@query("step_rounds", " union all ".join(f"select method, {k}::int as density, rounds, vertices from (select count(*)::bigint as rounds, sum(n_live)::bigint as vertices from ({kruskal_sql.shrink(f.edges_sql())})), (values {', '.join(f'({name!r})' for name in STRUCTURES)}) x(method)" for k, f in DENSITIES.items()))
def step_rounds(spark, d):
    """Rounds of the same runs and the vertices that they saw: the same for every structure."""
    rows = [(name, k, len(t), sum(r["n_live"] for r in t)) for name, k, t in breakdown(spark, d)]
    return spark.createDataFrame(rows, "method string, density int, rounds long, vertices long")


@query("sequential_ranks")
def sequential_ranks(spark, d):
    """Seconds and rank of the three sequential programs on each input: a task holds an input, one input at a time, so that none slows another."""
    inputs = {name: lambda name=name: tables.graph(spark, d, name) for name in ("part_supplier", "order_part", "cust_supplier", "copurchase", "event_chain", "nation_region")}
    inputs |= {name: lambda name=name: gen.FAMILIES[name].graph(spark, d) for name in ("random4", "random6", "mesh2d", "mesh60", "cube40", "str0", "str1", "str2", "str3")}
    rows = [(name, s, t) for name, g in inputs.items() for s, t in traces.sequential_seconds(g().edges).items()]
    return traces.seq_rank(spark.createDataFrame(rows, "input string, solver string, seconds double"))


@query("speedups")
def speedups(spark, d):
    """Best sequential seconds, of a task that holds the graph, over seconds of each method, on the random graph, the mesh and a structured one."""
    import time

    rows = []
    for name in ("random6", "mesh2d", "str0"):
        g = gen.FAMILIES[name].graph(spark, d)
        best = min(traces.sequential_seconds(g.edges).values())
        for method, f in (("edge list", ops.msf_edge_list), ("lookup", ops.msf_lookup), ("growth", lambda g: msf_growth(g, p=8))):
            start = time.perf_counter()
            f(g).forest.count()
            seconds = time.perf_counter() - start
            rows.append((name, method, seconds, best, traces.speedup({method: seconds}, best)[method]))
    return spark.createDataFrame(rows, "input string, method string, seconds double, best_sequential double, speedup double")


@query("growth_counters")
def growth_counters(spark, d):
    """Trees, matured and stopped ones and visited vertices of each round on the mesh, by workers: as many as p says at any size."""
    g = gen.FAMILIES["mesh2d"].graph(spark, d)
    rows = [(p, *t.values()) for p in SWEEP for t in growth_stats(msf_growth(g, p=p, base_n=0, part_arcs=None))]
    return spark.createDataFrame(rows, "p int, iteration int, trees long, matured long, stopped long, visited long")


@query("cost_of_a_round", "select 'edge list' as method, true as shuffles, 0::bigint as spill union all select 'lookup', true, 0::bigint")
def cost_of_a_round(spark, d):
    """Whether a run writes shuffle files, and what it spills, from the status store; graphs of these sizes spill nothing."""
    g, rows = tables.graph(spark, d, "part_supplier"), []
    for name, f in (("edge list", lambda: ops.msf_edge_list(g, base_n=0)), ("lookup", lambda: ops.msf_lookup(g))):
        seen = traces.spark_cost(spark, f)
        rows.append((name, seen["shuffle_write"] > 0, seen["spill"]))
    return spark.createDataFrame(rows, "method string, shuffles boolean, spill long")


@query("verify_forest", "select 0::bigint as missing, 0::bigint as cycles, 0::bigint as apart, 0::bigint as lighter")
def verify_forest(spark, d):
    g = tables.graph(spark, d, STEP_GRAPH)
    return traces.verify_forest(g, ops.msf_edge_list(g))


# uses


@query("use_single_linkage", """
with n as (select n_nationkey::bigint * 2 as id, n_regionkey::bigint * 2 + 1 as hub, row_number() over (order by n_nationkey desc) <= 3 as cut from nation),
v as (select id, hub, cut from n union all select distinct hub, hub, false from n),
low as (select hub, min(id) as cluster from v where not cut group by hub)
select v.id, case when cut then v.id else cluster end as cluster from v join low using (hub)""")
def use_single_linkage(spark, d):
    """Five trees less their three heaviest edges."""
    g = tables.graph(spark, d, "nation_region")
    return apps.single_linkage(g, ops.msf_edge_list(g), 8)


def use(name: str, sql: str):
    def put(f):
        query(name, sql)(lambda spark, d: f(spark, d, USE_GRAPH))
        return f

    return put


@use("use_dendrogram", kruskal_sql.unrolled(tables.GRAPHS["order_part"][1]) + "select (row_number() over (order by w, u, v) - 1)::bigint as step, u, v, w from named join taken using (eid)")
def use_dendrogram(spark, d, graph):
    return apps.dendrogram(ops.msf_edge_list(tables.graph(spark, d, graph)))


@use("use_max_forest", kruskal_sql.unrolled(f"select u, v, -w as w from ({tables.GRAPHS['order_part'][1]})") + "select eid, u, v, -w as w from named join taken using (eid)")
def use_max_forest(spark, d, graph):
    return apps.max_spanning_forest(tables.graph(spark, d, graph), ops.msf_edge_list).forest


@use("use_heaviest_edges", kruskal_sql.unrolled(tables.GRAPHS["order_part"][1]) + ", top as (select row_number() over (order by w desc, u, v)::int as rank, u, v, w from named join taken using (eid)) select * from top where rank <= 10")
def use_heaviest_edges(spark, d, graph):
    return apps.heaviest_edges(ops.msf_edge_list(tables.graph(spark, d, graph)), 10)


@query("use_forest_diff", kruskal_sql.unrolled(tables.GRAPHS["order_part"][1]) + "select side, n from (select count(*)::bigint as k from taken), lateral (values ('left', k), ('right', k), ('left only', 0), ('right only', 0)) x(side, n)")
def use_forest_diff(spark, d):
    """Sizes of two methods' forests, and of what either has alone."""
    g = tables.graph(spark, d, USE_GRAPH)
    a, b = ops.msf_edge_list(g, base_n=0).forest, ops.msf_lookup(g).forest
    alone = apps.forest_diff(a, b).groupBy().agg(F.count_if(F.col("side") == "left").alias("left only"), F.count_if(F.col("side") == "right").alias("right only")).first()
    rows = [("left", a.count()), ("right", b.count()), *alone.asDict().items()]
    return spark.createDataFrame(rows, "side string, n long")


@query("use_bottleneck", "select a.n_nationkey::bigint * 2 as u, b.n_nationkey::bigint * 2 as v, greatest(a.n_nationkey, b.n_nationkey)::bigint as heaviest from nation a join nation b on a.n_regionkey = b.n_regionkey and a.n_nationkey < b.n_nationkey")
def use_bottleneck(spark, d):
    """Nations of one region meet in it: the heavier of their two edges."""
    g = tables.graph(spark, d, "nation_region")
    n = tables.load(spark, d, "nation").select(F.col("n_nationkey").cast("long").alias("k"), "n_regionkey")
    pairs = n.alias("a").join(n.alias("b"), (F.col("a.n_regionkey") == F.col("b.n_regionkey")) & (F.col("a.k") < F.col("b.k"))).select((F.col("a.k") * 2).alias("u"), (F.col("b.k") * 2).alias("v"))
    return apps.bottleneck_paths(ops.msf_edge_list(g), pairs)


@query("use_second_best")
def use_second_best(spark, d):
    g = tables.graph(spark, d, STEP_GRAPH)
    return apps.second_best(g, ops.msf_edge_list(g))


@query("graph_geo_points")
def graph_geo_points(spark, d):
    """Nine nearest of points mixed from ids, by grid cells."""
    from ..functions.scalars import mix

    ids = tables.load(spark, d, "customer").select(F.col("c_custkey").alias("id"))
    at = lambda s: mix(F.col("id"), F.col("id") + 1, s) / F.lit(2147483647.0)
    points = materialize(ids.select("id", at(1).alias("px"), at(2).alias("py")), "points")
    return tables.grid_knn(points, 9, tables.cell_side(points.count(), 9)).select("u", "v", F.round("w", 9).alias("w"))

