"""Baselines that drop edges early, and the dense form: sampled forest, forests of blocks, matrix rows."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.scalars import mix
from ..operators.forests import Rounds, counted, edge_list_round, finish_base, keyed, msf_edge_list, vertex_count, vertices_of
from ..operators.rounds import find_min, joined, least_labels, relabel
from ..schema import ForestResult, Graph, directed, key_part
from ..session import materialize, ship_package
from .solvers import solve


def filter_local(edges: DataFrame, k: int = 4) -> DataFrame:
    """edges (eid, u, v, key) less those that are heaviest on a cycle of their block.

    A block holds the edges between two classes of vertices, hash u mod k and hash v mod k; an edge out of the forest of its block is out of
    the whole one. A block touches 2 n / k vertices, so fewer edges than that stay of it.
    """
    ship_package(edges.sparkSession)
    rows = edges.select("eid", "u", "v", key_part(F.col("key")).alias("w"), F.pmod(F.xxhash64("u"), F.lit(k)).alias("a"), F.pmod(F.xxhash64("v"), F.lit(k)).alias("b"))

    def work(frame):
        import pandas as pd

        return pd.DataFrame({"eid": solve(frame, "kruskal")})

    kept = rows.groupBy(F.least("a", "b").alias("i"), F.greatest("a", "b").alias("j")).applyInPandas(work, "eid long")
    return edges.join(kept, "eid", "left_semi")


#: Edges of a block of the local filter that one task sorts.
BLOCK_EDGES = 4_000_000


def blocks_for(m: int, least: int = 4) -> int:
    """Classes of vertices such that none of their k (k + 1) / 2 blocks has more than about BLOCK_EDGES edges."""
    return max(least, int((2 * m / BLOCK_EDGES) ** 0.5) + 1)


def msf_local_filter(g: Graph, k: int | None = None, **options) -> ForestResult:
    """Prune by blocks, then edge-list rounds. k: classes of vertices; by default as many as keep blocks small."""
    k = blocks_for(g.edges.count()) if k is None else k
    kept = materialize(filter_local(keyed(g), k).select("eid"), "kept")
    pruned = Graph(g.vertices, g.edges.join(kept, "eid", "left_semi"))
    result = msf_edge_list(pruned, **options)
    result.trace.insert(0, {"iteration": 0, "step": f"local filter, {k} x {k} blocks", "kept": kept.count(), "of": g.edges.count()})
    return result


def path_heaviest(forest: DataFrame, pairs: DataFrame) -> DataFrame:
    """pairs with heaviest (key), of the forest's path between their ends u and v, null across trees or where the ends are one. forest: u, v, key.

    Rounds of picks over the forest alone join its vertices to ever larger components. Until the components of both ends are one, each takes
    its pick on the way, and the heaviest of these picks is the heaviest key of the path. Pairs leave when they have met, so few are joined
    in late rounds, of which there are at most lg n.
    """
    others = [c for c in pairs.columns if c not in ("u", "v")]
    edges, m = counted(forest.select(F.col("key").alias("eid"), "u", "v", "key"), "tree")
    live, found = pairs.select("u", "v", *others, F.col("u").alias("x"), F.col("v").alias("y"), F.lit(None).cast(dict(forest.dtypes)["key"]).alias("heaviest")), []
    apart = F.col("x") != F.col("y")
    while m:
        picks, n = counted(find_min(directed(edges)), "picks")
        label, _ = joined(picks, n, "id", "dst")
        step = materialize(label.join(picks.select("id", "key"), "id"), "step")
        near, far = (step.select(F.col("id").alias(c), F.col("super").alias(f"s{c}"), F.col("key").alias(f"k{c}")) for c in ("x", "y"))
        # an end without a pick is in a tree that is whole: its pair never meets
        climbed = live.filter(apart).join(near, "x", "left").join(far, "y", "left").select(
            "u", "v", *others, F.col("sx").alias("x"), F.col("sy").alias("y"), F.when(F.col("sx").isNotNull() & F.col("sy").isNotNull(), F.greatest("heaviest", "kx", "ky")).alias("heaviest"))
        found.append(live.filter(~F.coalesce(apart, F.lit(False))).select("u", "v", *others, "heaviest"))
        live = materialize(climbed, "climb")
        edges, m = counted(relabel(edges, label).select("eid", F.col("cu").alias("u"), F.col("cv").alias("v"), "key"), "tree")
    # what hasn't met by now lies in two trees
    out = live.select("u", "v", *others, F.when(~apart, F.col("heaviest")).alias("heaviest"))
    for part in found:
        out = out.unionByName(part)
    return out


def msf_sample_filter(g: Graph, percent: int = 50, seed: int = 11, **options) -> ForestResult:
    """The forest of a sample of edges; edges heavier than its path between their ends go; the forest of the rest."""
    part = mix(F.col("u"), F.col("v"), seed) % 100 < percent
    sample = msf_edge_list(Graph(g.vertices, g.edges.filter(part)), **options)
    edges = materialize(keyed(g), "edges")
    tree = materialize(edges.join(sample.forest.select("eid"), "eid", "left_semi"), "tree")
    bound = path_heaviest(tree.select("u", "v", "key"), edges.select("u", "v").join(tree_ends(tree), "u", "left_semi").join(tree_ends(tree).withColumnRenamed("u", "v"), "v", "left_semi"))
    light = materialize(edges.join(bound, ["u", "v"], "left").filter("heaviest is null or key <= heaviest").select("eid"), "light")
    result = msf_edge_list(Graph(g.vertices, g.edges.join(light, "eid", "left_semi")), **options)
    result.trace.insert(0, {"iteration": 0, "step": f"sample filter, {percent} %", "kept": light.count(), "of": edges.count()})
    return result


def tree_ends(tree: DataFrame) -> DataFrame:
    return tree.select(F.explode(F.array("u", "v")).alias("u")).distinct()


#: The weight of a cell without an edge.
NO_EDGE = np.iinfo(np.int64).max
ROW = "id long, w binary, eid binary"


def least_by_group(w: np.ndarray, eid: np.ndarray, group: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Of the cells of each group, by number below n, the least (w, eid)."""
    order = np.lexsort((eid, w, group))
    first = order[np.r_[True, group[order][1:] != group[order][:-1]]] if len(order) else order
    out_w, out_e = np.full(n, NO_EDGE), np.full(n, NO_EDGE)
    out_w[group[first]], out_e[group[first]] = w[first], eid[first]
    return out_w, out_e


def matrix_rows(edges: DataFrame, ids: np.ndarray) -> DataFrame:
    """id, w, eid: a row of the matrix as arrays over all ids, in order, for each end of edges (eid, u, v, key)."""

    def work(key: tuple, table: pa.Table) -> pa.Table:
        place = np.searchsorted(ids, table.column("dst").to_numpy())
        w, eid = least_by_group(table.column("w").to_numpy(), table.column("eid").to_numpy(), place, len(ids))
        return pa.table({"id": pa.array([key[0].as_py()], pa.int64()), "w": pa.array([w.tobytes()], pa.binary()), "eid": pa.array([eid.tobytes()], pa.binary())})

    arcs = directed(edges).select("src", "dst", key_part(F.col("key")).alias("w"), "eid")
    return arcs.groupBy("src").applyInArrow(work, ROW)


def least_cells(batches: Iterator[pa.RecordBatch], ids: np.ndarray) -> Iterator[pa.RecordBatch]:
    """id, dst, eid: the least cell of each row that has one."""
    for b in batches:
        out: list[tuple[int, int, int]] = []
        for i, w, e in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True):
            w, e = np.frombuffer(w, np.int64), np.frombuffer(e, np.int64)
            at = np.flatnonzero(w == w.min())
            at = at[np.argmin(e[at])]
            if e[at] != NO_EDGE:
                out.append((i, int(ids[at]), int(e[at])))
        yield pa.RecordBatch.from_arrays([pa.array([x[c] for x in out], pa.int64()) for c in range(3)], names=["id", "dst", "eid"])


def compact_dense(rows: DataFrame, ids: np.ndarray, label: np.ndarray, supers: np.ndarray) -> DataFrame:
    """Rows over supers: a task folds the columns of its rows, and rows of one super into one, before they move; then the tasks' rows meet by super."""
    column = np.searchsorted(supers, label)
    n = len(supers)

    def pair(w: bytes, e: bytes) -> tuple[np.ndarray, np.ndarray]:
        return np.frombuffer(w, np.int64), np.frombuffer(e, np.int64)

    def lesser(a: tuple[np.ndarray, np.ndarray], b: tuple[np.ndarray, np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
        second = (b[0] < a[0]) | (b[0] == a[0]) & (b[1] < a[1])
        return np.where(second, b[0], a[0]), np.where(second, b[1], a[1])

    def packed(held: dict[int, tuple[np.ndarray, np.ndarray]]) -> pa.Table:
        return pa.table({"id": pa.array(list(held), pa.int64()), "w": pa.array([w.tobytes() for w, _ in held.values()], pa.binary()), "eid": pa.array([e.tobytes() for _, e in held.values()], pa.binary())})

    def fold(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, tuple[np.ndarray, np.ndarray]] = {}
        for b in batches:
            for i, w, e in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True):
                own = int(label[np.searchsorted(ids, i)])
                row = least_by_group(*pair(w, e), column, n)
                held[own] = lesser(held[own], row) if own in held else row
        yield from packed(held).to_batches()

    def meet(key: tuple, table: pa.Table) -> pa.Table:
        own, row = key[0].as_py(), None
        for w, e in zip(table.column("w").to_pylist(), table.column("eid").to_pylist(), strict=True):
            row = pair(w, e) if row is None else lesser(row, pair(w, e))
        w, e = row[0].copy(), row[1].copy()
        w[np.searchsorted(supers, own)] = e[np.searchsorted(supers, own)] = NO_EDGE  # no diagonal
        return packed({own: (w, e)})

    return rows.mapInArrow(fold, ROW).groupBy("id").applyInArrow(meet, ROW)


def msf_dense(g: Graph, most: int = 4096) -> ForestResult:
    """Rounds over a matrix of 16 bytes a cell, whatever the number of edges. Beyond `most` vertices edge-list rounds come first, until so many are left."""
    state, edges = Rounds(g), keyed(g)
    n = n_all = g.vertices.count()
    vertices = g.vertices
    if n > most:
        edges, m, n_all = rounds_until(state, edges, lambda left, m: vertex_count(left) <= most)
        vertices = vertices_of(edges)
        n = vertices.count() if m else 0
    if not n:
        return state.result()
    ship_package(state.spark)
    ids = np.sort(vertices.toArrow().column("id").to_numpy())
    rows, live = counted(matrix_rows(edges, ids), "matrix")
    while live:
        picks, live = counted(rows.mapInArrow(lambda b, ids=ids: least_cells(b, ids), "id long, dst long, eid long"), "picks")
        if not live:
            break
        state.take(picks)
        found, label = least_labels(*(picks.toArrow().column(c).to_numpy() for c in ("id", "dst")))
        whole = ids.copy()
        whole[np.searchsorted(ids, found)] = label
        supers = np.unique(whole)
        state.note(live, n_all, live * (live - 1) // 2, step="dense", cells=len(ids) ** 2)
        n_all -= len(found) - len(np.unique(label))
        state.joined(state.spark.createDataFrame(pa.table({"id": ids, "super": whole}), "id long, super long"))
        rows = materialize(compact_dense(rows, ids, whole, supers), "matrix")
        ids = supers
    return state.result()


#: Edges that one task gives to a sequential program.
SINGLE_M = 4_000_000


def msf_single(g: Graph, solver: str = "prim", most: int = SINGLE_M) -> ForestResult:
    """A sequential program in one task: on the whole graph of up to `most` edges; of a larger one on what edge-list rounds leave when so many are left."""
    state = Rounds(g)
    edges, m, n_all = rounds_until(state, keyed(g), lambda left, m: m <= most)
    if m:
        state.note(vertex_count(edges), n_all, m, step=solver)
        finish_base(state, edges, solver)
    return state.result()


def rounds_until(state: Rounds, edges: DataFrame, enough: Callable[[DataFrame, int], bool]) -> tuple[DataFrame, int, int]:
    """Edge-list rounds until `enough` of the edges and their number, or none is left: the edges left, how many, and the vertices left, finished ones too."""
    edges, m = counted(edges, "edges")
    n_all = state.g.vertices.count()
    while m and not enough(edges, m):
        edges, m, n_all = edge_list_round(state, edges, m, n_all, "hash", "auto")
    return edges, m, n_all
