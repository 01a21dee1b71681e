import itertools
import random

import numpy as np
import pytest

from graftwood.baselines import pruning, solvers
from graftwood.measures import cost, traces
from graftwood.operators import applications as apps
from graftwood.operators import forests as ops
from graftwood.operators import growth, rounds
from graftwood.operators.components import components
from graftwood.operators.growth import msf_growth, sim_growth
from graftwood.plans.planner import Limits, plan_round
from graftwood.queries import forests as forest_queries
from graftwood.schema import as_graph
from graftwood.sources import generated as gen
from graftwood.sources import tables

METHODS = {
    "hash": lambda g: ops.msf_edge_list(g, base_n=0),
    "sort": lambda g: ops.msf_edge_list(g, "sort", base_n=0),
    "jump": lambda g: ops.msf_edge_list(g, base_n=0, connect_by="jump"),
    "adjacency": lambda g: ops.msf_adjacency(g, chunk=3),
    "buffers": ops.msf_adjacency_buffers,
    "lookup": ops.msf_lookup,
    "growth": lambda g: msf_growth(g, p=3, base_n=0),
    "growth, lightest": lambda g: msf_growth(g, p=3, base_n=0, stop="lightest-foreign", hook_mature=True, partitioner="hash"),
    "local filter": pruning.msf_local_filter,
    "base": ops.msf_edge_list,
}


def forest(rows):
    """Sorted edges with union-find; ties by ends."""
    root, out = {}, set()

    def find(x):
        while root.setdefault(x, x) != x:
            x = root[x]
        return x

    least = {}
    for u, v, w in rows:
        if u != v:
            k = (min(u, v), max(u, v))
            least[k] = min(w, least.get(k, w))
    for (u, v), w in sorted(least.items(), key=lambda e: (e[1], e[0])):
        a, b = find(u), find(v)
        if a != b:
            root[a] = b
            out.add((u, v, w))
    return out


def random_rows(seed, n=40, m=90):
    rng = random.Random(seed)
    return [(rng.randrange(n), rng.randrange(n), rng.choice([-3, 0, 1, 1, 2, rng.randrange(50)])) for _ in range(m)]


CASES = {
    "ties, loops, parallel edges, negative weights": random_rows(1),
    "all weights equal": [(u, v, 7) for u, v, _ in random_rows(2)],
    "falling chain": [(i, i + 1, 100 - i) for i in range(30)],
    "hub": [(0, i, (i * 37) % 101) for i in range(1, 60)] + [(i, i + 1, 500) for i in range(1, 40)],
    "loop only": [(3, 3, 1)],
    "large ids": [(2**61, 2**61 + 5, 3), (2**61, 7, 3), (7, 2**61 + 5, 1)],
}


@pytest.mark.parametrize("method", METHODS)
@pytest.mark.parametrize("case", ["ties, loops, parallel edges, negative weights", "hub"])
def test_methods_agree(spark, method, case):
    g = as_graph(spark.createDataFrame(CASES[case], "u long, v long, w long"))
    r = METHODS[method](g)
    assert {(x.u, x.v, x.w) for x in r.forest.collect()} == forest(CASES[case])


@pytest.mark.parametrize("case", CASES)
def test_cases(spark, case):
    g = as_graph(spark.createDataFrame(CASES[case], "u long, v long, w long"))
    r = ops.msf_edge_list(g, base_n=0)
    assert {(x.u, x.v, x.w) for x in r.forest.collect()} == forest(CASES[case])
    assert not traces.check_trace(r.trace)


def test_empty_and_isolated(spark):
    ids = spark.createDataFrame([(1,), (2,)], "id long")
    g = as_graph(spark.createDataFrame([], "u long, v long, w long"), vertices=ids)
    for f in METHODS.values():
        r = f(g)
        assert r.forest.count() == 0
        assert {(x.id, x.comp) for x in r.component.collect()} == {(1, 1), (2, 2)}


def test_null_and_nan_weights_are_refused(spark):
    with pytest.raises(Exception, match="null or NaN"):
        as_graph(spark.createDataFrame([(1, 2, None)], "u long, v long, w long"))
    with pytest.raises(Exception, match="null or NaN"):
        as_graph(spark.createDataFrame([(1, 2, float("nan"))], "u long, v long, w double"))


def test_sequential_programs():
    for seed in range(20):
        rows = [(u, v, w) for u, v, w in random_rows(seed) if u != v]
        u, v, w = (np.asarray(x) for x in zip(*rows, strict=True))
        key = np.lexsort((np.arange(len(w)), w)).argsort()
        found = [set(f(40, u, v, key).tolist()) for f in solvers.SOLVERS.values()]
        found += [set(solvers.kruskal(40, u, v, key, sort_kind=k).tolist()) for k in ("merge", "merge_recursive", "quicksort")]
        for p, s in itertools.product((1, 3, 40), (0, 1)):
            edges, trees, _ = sim_growth(40, u, v, key, p, seed=s)
            found.append(set(edges))
            seen = [x for t in trees for x in t]
            assert len(seen) == len(set(seen))  # trees touch nowhere
        assert all(f == found[0] for f in found)


def test_local_sorts():
    for n in (0, 1, 5, 100, 101, 300):
        keys = [random.Random(n + i).randrange(20) for i in range(n)]
        want = sorted(range(n), key=lambda i: (keys[i], i))
        assert solvers.local_sort(keys) == want == solvers.merge_sorted(keys) == solvers.insertion_sorted(keys) == solvers.merge_sorted(keys, bottom_up=False)


#: N and doubled m at the start of each round.
TRAJECTORIES = {
    "str0": (gen.str0(64), [(64, 126), (32, 62), (16, 30), (8, 14), (4, 6), (2, 2)]),
    "str1": (gen.str1(256), [(256, 510), (16, 30), (4, 6), (2, 2)]),
    "str2": (gen.str2(1024), [(1024, 2046), (257, 512), (65, 128), (17, 32), (5, 8), (2, 2)]),
    "str3": (gen.str3(256), [(256, 510), (16, 30), (4, 6), (2, 2)]),
    "six": (gen.six_vertices(), [(6, 16), (2, 2)]),
}


@pytest.mark.parametrize("name", TRAJECTORIES)
def test_trajectories(spark, sf, name):
    family, want = TRAJECTORIES[name]
    r = ops.msf_edge_list(gen.build(spark, sf, family), base_n=0)
    assert [(t["n_all"], t["two_m"]) for t in r.trace] == want


def test_part_supplier_trajectory_and_weight(spark, sf):
    r = ops.msf_edge_list(tables.graph(spark, sf, "part_supplier"), base_n=0)
    assert [(t["n_all"], t["two_m"]) for t in r.trace] == [(210, 3810), (10, 90), (3, 6)]
    assert r.forest.agg({"w": "sum"}).first()[0] == 86_141_008


def test_tenths_round_as_sql():
    import duckdb

    pairs = [(a, b) for b in (8, 16, 40, 80, 2000, 14884) for a in range(0, 3 * b, max(1, b // 80))]
    rows = ", ".join(f"({a}, {b})" for a, b in pairs)
    want = duckdb.sql(f"select round(100.0::double * a / b, 1) from (values {rows}) x(a, b)").fetchall()
    assert [ops.tenths(100 * a / b) for a, b in pairs] == [w for (w,) in want]
    assert ops.tenths(6.25) == 6.3 and ops.tenths(-6.25) == -6.3


def test_grid_neighbours_follow_the_number_of_points(spark):
    """Cells hold the same number of points at any size, and few points have fewer neighbours."""
    rng = random.Random(8)
    for n, k in ((400, 9), (5, 9)):
        points = [(i, rng.random(), rng.random()) for i in range(n)]
        df = spark.createDataFrame(points, "id long, px double, py double")
        got = {(r.u, r.v) for r in tables.grid_knn(df, k, tables.cell_side(n, k)).collect()}
        near = lambda p: sorted((((p[1] - q[1]) ** 2 + (p[2] - q[2]) ** 2, q[0]) for q in points if q[0] != p[0]))[:k]  # noqa: B023, E731
        assert got == {(p[0], v) for p in points for _, v in near(p)}
    assert all(7 < n * tables.cell_side(n, 9) ** 2 * 9 < 60 for n in (100, 10**6))


def test_large_graphs_grow_in_more_parts(spark):
    rows = random_rows(3)
    g = as_graph(spark.createDataFrame(rows, "u long, v long, w long"))
    r = msf_growth(g, p=1, base_n=0, part_arcs=50)
    assert {tuple(x) for x in r.forest.select("u", "v", "w").collect()} == forest(rows)
    assert not r.trace[0]["step"].startswith("growth, 1 parts") and r.trace[-1]["step"].startswith("growth, 1 parts")


def test_lists_beyond_the_lookup_are_scanned(spark):
    rows = random_rows(4)
    r = ops.msf_lookup(as_graph(spark.createDataFrame(rows, "u long, v long, w long")), physical="linked", lookup_bytes=0)
    assert {tuple(x) for x in r.forest.select("u", "v", "w").collect()} == forest(rows)


def test_dense_and_single_go_on_beyond_one_task(spark):
    """Rounds shrink a graph of more vertices than the matrix takes, or more edges than one task takes."""
    rows = random_rows(6, n=80, m=200)
    g = as_graph(spark.createDataFrame(rows, "u long, v long, w long"))
    runs = [pruning.msf_dense(g, most=12), *(pruning.msf_single(g, s, most=30) for s in solvers.SOLVERS)]
    for r, step in zip(runs, ("dense", *solvers.SOLVERS), strict=True):
        assert {tuple(x) for x in r.forest.select("u", "v", "w").collect()} == forest(rows)
        assert r.trace[0]["step"].startswith("edge list") and r.trace[-1]["step"] == step
        assert r.component.select("comp").distinct().count() == g.vertices.count() - r.forest.count()


def test_sequential_seconds_come_from_a_task(spark):
    """The driver holds no edges, and an input without edges has seconds too."""
    g = as_graph(spark.createDataFrame(random_rows(7), "u long, v long, w long"))
    g.edges.toPandas = None
    assert set(traces.sequential_seconds(g.edges)) == set(traces.sequential_seconds(g.edges.filter("false"))) == set(solvers.SOLVERS)


def test_paths_by_rounds(spark, monkeypatch):
    """The heaviest edge of each path equals a plain walk's, on two trees, without a merge tree in one task; rows keep what else they hold."""
    monkeypatch.setattr(apps, "merge_tree", None, raising=False)
    rng = random.Random(12)
    tree = [(i, rng.randrange(i // 20 * 20, i), rng.randrange(9)) for i in range(40) if i % 20]
    g = as_graph(spark.createDataFrame(tree, "u long, v long, w long"))
    result = ops.msf_edge_list(g)

    def walk(a, b, seen=()):
        if a == b:
            return -1
        ways = [max(w, walk(y, b, (*seen, a))) for p, q, w in tree for x, y in ((p, q), (q, p)) if x == a and y not in seen and walk(y, b, (*seen, a)) is not None]
        return ways[0] if ways else None

    pairs = [(a, b, f"{a} {b}") for a, b in ((rng.randrange(40), rng.randrange(40)) for _ in range(60)) if a != b] + [(1, 99, "no vertex"), (5, 7, "twice"), (5, 7, "twice")]
    got = apps.bottleneck_paths(result, spark.createDataFrame(pairs, "u long, v long, note string"))
    assert sorted((r.u, r.v, r.note, r.heaviest) for r in got.collect()) == sorted((a, b, note, walk(a, b) if b < 40 else None) for a, b, note in pairs)


def test_flat_neighbours_with_copies(spark):
    """Places with many points and points outside of a unit square: the nearest as all pairs give them."""
    rng = random.Random(4)
    points = [(i, *rng.choice([(0.5, 0.5), (-3.0, 7.0), (-0.0, 2.0), (rng.random() * 9, rng.random())])) for i in range(150)]
    square = lambda x: x * x
    near = lambda p: sorted((square(p[1] - q[1]) + square(p[2] - q[2]), q[0]) for q in points if q[0] != p[0])[:6]
    got = [tuple(r) for r in tables.flat_knn(spark.createDataFrame(points, "id long, px double, py double"), 6).collect()]
    assert sorted(got) == sorted((p[0], v, w) for p in points for w, v in near(p))


def test_first_in_order_by_a_cut(spark, monkeypatch):
    """Many rows are cut by bins, without a limit over all of them: the same rows."""
    from pyspark.sql import functions as F

    rows, turn = spark.range(3000).selectExpr("id as u", "id + 1 as v"), F.expr("u * 7919 * 99991 % 2147483647")
    want = {tuple(r) for r in rows.orderBy(turn, "u", "v").limit(1234).collect()}
    monkeypatch.setattr(gen, "HEAP_ROWS", 10)
    got = [tuple(r) for r in gen.first_in_order(rows, turn, 1234).collect()]
    assert len(got) == 1234 and set(got) == want
    assert gen.first_in_order(rows, turn, 4000).count() == 3000


def test_growth_limits(spark, sf):
    g = gen.build(spark, sf, gen.mesh2d(8))
    one, all_ = msf_growth(g, p=1, base_n=0), msf_growth(g, p=64, base_n=0)
    assert one.trace[0]["matured"] == 1 and len(one.trace) == 1  # one worker grows the whole tree
    assert all_.trace[0].get("visited", 0) == 0  # as many workers as vertices: the plain round
    assert one.forest.exceptAll(all_.forest).isEmpty()


def test_stalling_cycles_end(spark, sf):
    g = gen.build(spark, sf, gen.stall_cycles(70, 7))
    for stop in ("any-foreign", "lightest-foreign"):
        r = msf_growth(g, p=10, base_n=0, stop=stop)
        assert r.forest.count() == 60 and len(r.trace) <= 7


def test_verify_and_uses(spark, sf):
    g = tables.graph(spark, sf, "nation_region")
    r = ops.msf_edge_list(g, base_n=0)
    assert tuple(traces.verify_forest(g, r).first()) == (0, 0, 0, 0)
    g = gen.build(spark, sf, gen.six_vertices())
    r = ops.msf_edge_list(g, base_n=0)
    assert tuple(traces.verify_forest(g, r).first()) == (0, 0, 0, 0)
    wrong = ops.ForestResult(g.edges.filter("eid < 5"), r.component)
    assert tuple(traces.verify_forest(g, wrong).first()) != (0, 0, 0, 0)
    paths = apps.bottleneck_paths(r, spark.createDataFrame([(0, 5), (3, 5), (0, 99)], "u long, v long"))
    assert {(x.u, x.v, x.heaviest) for x in paths.collect()} == {(0, 5, 9), (3, 5, 4), (0, 99, None)}
    assert apps.second_best(g, r).first().extra == 1
    assert {tuple(x) for x in apps.single_linkage(g, r, 2).collect()} == {(i, 0 if i < 3 else 3) for i in range(6)}


def test_connect_strategies_and_plans(spark):
    picks = spark.createDataFrame([(i, max(0, i - 1) if i else 1) for i in range(50)], "id long, dst long")
    a, b = (sorted(map(tuple, rounds.connect(picks, s).collect())) for s in ("jump", "local"))
    assert a == b == [(i, 0) for i in range(50)]
    plan = spark.range(4).selectExpr("id as src", "id as dst", "cast(id as decimal(38,0)) as key", "id as eid")
    text = rounds.find_min(plan)._jdf.queryExecution().toString()
    assert "SortAggregate" not in text and "HashAggregate" in text


def test_components(spark):
    rng = random.Random(5)
    rows = [(rng.randrange(300), rng.randrange(300)) for _ in range(200)] + [(0, i) for i in range(1000, 1200)] + [(i, i + 1) for i in range(2000, 2100)]
    sets = solvers.UnionFind(2200)
    for u, v in rows:
        sets.join(u, v)
    want = {(x, sets.find(x)) for r in rows if r[0] != r[1] for x in r}
    assert {tuple(r) for r in components(spark.createDataFrame(rows, "u long, v long")).collect()} == want
    assert components(spark.createDataFrame([], "u long, v long")).count() == 0


def test_planner_and_costs():
    small = Limits(base_n=10, base_m=10, broadcast=2500, blocks=2)
    assert [plan_round(*x, small) for x in ((5, 0, 5, True), (5, 5, 5, True), (50, 500, 50, True), (50, 500, 50, False), (5000, 9000, 5000, True))] == ["done", "base", "prune", "lookup", "edge list"]
    for n, k, p in itertools.product((10**4, 10**6), (4, 10, 20), (1, 8)):
        m = n * k
        assert cost.aa_round(n, m, p).tc < cost.el_round(n, m, p).tc
        assert cost.lt_compact(n, p).me < cost.el_compact(m, p).me
    assert cost.el(10**6, 10**7, 8).tc > cost.el(10**6, 4 * 10**6, 8).tc
    assert traces.speedup({"a": 2.0}, 4.0) == {"a": 2.0}


def test_growth_counters_are_of_the_workers_asked_for(spark, tmp_path):
    # 261,120 arcs, more than a part holds where more parts than asked for would do
    spark.range(256 * 256).withColumnRenamed("id", "o_orderkey").write.parquet(str(tmp_path / "orders.parquet"))
    rows = [tuple(r) for r in forest_queries.growth_counters(spark, str(tmp_path)).collect()]
    assert [r for r in rows if r[0] == 1] == [(1, 1, 1, 1, 0, 256 * 256)]
    for p in (2, 4, 8):
        last = [r for r in rows if r[0] == p]
        assert [r[1] for r in last] == list(range(1, len(last) + 1)) and all(r[2] == r[3] + r[4] for r in last)


def test_parts_grow_as_one_would_alone():
    """Trees of a part against Prim's, stopped by hand, on a mesh whose last row is of another part."""
    side, rng = 6, random.Random(4)
    edges = [(i, j, rng.randrange(30)) for i in range(side * side) for j in (i + 1, i + side) if (j == i + side or j % side) and j < side * side]
    u, v, w = (np.array(c) for c in zip(*edges, strict=True))
    inside = side * (side - 1)
    own = ((u < inside) + 2 * (v < inside)).astype(np.int8)
    kept = own > 0
    rows = [(kind, *np.broadcast_arrays(*cols)) for kind, *cols in growth.grow_part(u[kept] * 1000, v[kept] * 1000, w[kept], np.flatnonzero(kept), own[kept], "any-foreign", False)]
    near = {x: sorted((c, e, a + b - x) for e, (a, b, c) in enumerate(edges) if x in (a, b)) for x in range(side * side)}
    colour, trees, taken = {x: -1 for x in range(inside, side * side)}, [], set()
    for start in range(inside):
        if start in colour:
            continue
        colour[start], tree, front = start, [], [(-1, -1, start)]
        while front:
            c, e, x = least = min(front)
            front.remove(least)
            if x in tree:
                continue
            if any(colour.get(y, start) != start for _, _, y in near[x]):
                break
            tree.append(x)
            taken |= {e} - {-1}
            for arc in near[x]:
                colour[arc[2]] = start
                front.append(arc)
        trees.append(tree)
    grown = {x: min(t) for t in trees if len(t) > 1 for x in t}
    by = {kind: list(zip(*(c.tolist() for c in cols), strict=True)) for kind, *cols in rows}
    assert {e for e, *_ in by["edge"]} == taken and {x // 1000: r // 1000 for _, x, r, _ in by["vertex"]} == grown
    assert {x // 1000: (e, y // 1000, c) for e, x, y, c in by["arc"]} == {x: (near[x][0][1], near[x][0][2], near[x][0][0]) for x in range(inside) if x not in grown}
    assert by["trees"][0][3] == len(trees) and by["visited"][0][3] == len(grown) > 0


def test_many_links_of_grown_trees_are_joined_by_paths(spark, monkeypatch):
    rows = random_rows(8, 60, 130)
    g = as_graph(spark.createDataFrame(rows, "u long, v long, w long"))
    few = msf_growth(g, p=3, base_n=0)
    monkeypatch.setattr(growth, "LOCAL_PICKS", 0)
    used, jump = [], growth.connect_jump
    monkeypatch.setattr(growth, "connect_jump", lambda picks: used.append(1) or jump(picks))
    many = msf_growth(g, p=3, base_n=0)
    assert used and many.forest.exceptAll(few.forest).isEmpty() and {tuple(x) for x in many.forest.select("u", "v", "w").collect()} == forest(rows)
    assert sorted(map(tuple, many.component.collect())) == sorted(map(tuple, few.component.collect())) and growth.growth_stats(many) == growth.growth_stats(few)
