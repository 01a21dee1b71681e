"""Exact minimum spanning forests by rounds: edge lists, adjacency arrays, task-private buffers, and lookup over untouched arcs."""

from __future__ import annotations

import math
import time
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..baselines.solvers import solve
from ..schema import ForestResult, Graph, directed, key_part, order_key, packed_key
from ..session import materialize, materialize_counted, ship_package
from .rounds import append_members, find_min, joined, relabel, relabelled_components, squeeze_hash, squeeze_sort

#: A graph of at most so many vertices and edges is solved by one task.
BASE_N, BASE_M = 100_000, 2_000_000


def tenths(x: float) -> float:
    """x to one decimal as SQL rounds: ten times x as a double, its halves away from zero."""
    y = abs(x) * 10
    whole = math.floor(y)
    return math.copysign((whole + (y - whole >= 0.5)) / 10, x)


class Rounds:
    """What all methods share: the forest so far, components, and the trace."""

    #: Labels that wait to be joined to the components.
    PENDING = 6

    def __init__(self, g: Graph):
        self.g = g
        self.spark = g.edges.sparkSession
        self.parts: list[DataFrame] = []
        self.named = g.vertices.select("id", F.col("id").alias("comp"))
        self.pending: list[DataFrame] = []
        self.trace: list[dict] = []
        self.last_m: int | None = None
        self.clock = time.perf_counter()

    def lap(self) -> float:
        """Seconds since the last lap."""
        before, self.clock = self.clock, time.perf_counter()
        return self.clock - before

    def note(self, n_live: int, n_all: int, m: int, **more) -> None:
        two_m = 2 * m
        drop = None if self.last_m is None else self.last_m - two_m
        self.trace.append({"iteration": len(self.trace) + 1, "n_live": n_live, "n_all": n_all, "two_m": two_m, "decrease": drop, "pct_dec": None if drop is None else tenths(100 * drop / self.last_m), "density": tenths(m / n_live) if n_live else 0.0} | more)
        self.last_m = two_m

    def take(self, eids: DataFrame) -> None:
        """Keep a round's edges. eids: written rows; an edge may stand there twice."""
        self.parts.append(eids.select("eid"))

    def joined(self, label: DataFrame) -> None:
        """label: id, super, of the components that this round joined. Labels shrink, so they are joined in a few at a time."""
        self.pending.append(label)
        if len(self.pending) == self.PENDING:
            self.named, self.pending = materialize(self.component, "component"), []

    @property
    def component(self) -> DataFrame:
        out = self.named
        for label in self.pending:
            out = relabelled_components(out, label)
        return out

    def result(self) -> ForestResult:
        if not self.parts:
            return ForestResult(self.g.edges.filter("false"), self.component, self.trace)
        eids = self.parts[0]
        for p in self.parts[1:]:
            eids = eids.union(p)
        return ForestResult(self.g.edges.join(eids.distinct(), "eid", "left_semi").select("eid", "u", "v", "w"), self.component, self.trace)


def counted(df: DataFrame, what: str) -> tuple[DataFrame, int]:
    """The rows written, and how many they are."""
    out, seen = materialize_counted(df, what, rows=F.count(F.lit(1)))
    return out, seen["rows"]


def keyed(g: Graph, mode: str = "packed") -> DataFrame:
    return order_key(g.edges, mode).select("eid", "u", "v", "key")


def vertices_of(edges: DataFrame) -> DataFrame:
    return edges.select(F.explode(F.array("u", "v")).alias("id")).distinct()


def vertex_count(edges: DataFrame) -> int:
    return vertices_of(edges).count()


def key_weight(mode: str):
    """What a sequential program sorts by, before eid: the packed weight, or the rank itself."""
    if mode == "rank":
        return F.col("key").cast("long")
    if mode == "struct":
        return F.col("key.w")
    return key_part(F.col("key"))


def solve_base(edges: DataFrame, solver: str = "kruskal", key: str = "packed") -> DataFrame:
    """eid of the forest of a checked, small graph (eid, u, v, key), by one task with a sequential program."""
    ship_package(edges.sparkSession)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import pandas as pd

        frames = [b.to_pandas() for b in batches]
        if not frames:
            return
        whole = pd.concat(frames, ignore_index=True)
        yield pa.RecordBatch.from_arrays([pa.array(solve(whole, solver), pa.int64())], names=["eid"])

    rows = edges.select("eid", "u", "v", key_weight(key).alias("w"))
    return rows.coalesce(1).mapInArrow(work, "eid long")


def finish_base(state: Rounds, edges: DataFrame, solver: str = "kruskal", key: str = "packed") -> None:
    """The forest of what is left, and its components, joined by the components step on forest edges alone."""
    from .components import components

    eids = materialize(solve_base(edges, solver, key), "forest")
    state.parts.append(eids)
    tree = edges.join(eids, "eid", "left_semi")
    label = components(tree.select("u", "v")).select("id", F.col("comp").alias("super"))
    state.joined(label)


def edge_list_round(state: Rounds, edges: DataFrame, m: int, n_all: int, squeeze: str, connect_by: str) -> tuple[DataFrame, int, int]:
    """Pick, connect, squeeze: three jobs and the driver's read of the picks. The edges left, how many, and the vertices left, finished ones too."""
    state.lap()
    picks, n = counted(find_min(directed(edges)), "picks")
    state.take(picks)
    pick_s = state.lap()
    label, supers = joined(picks, n, "id", "dst", connect_by)
    state.joined(label)
    state.note(n, n_all, m, step=f"edge list, {squeeze}", pick_s=pick_s, connect_s=state.lap())
    edges, m = counted((squeeze_hash if squeeze == "hash" else squeeze_sort)(relabel(edges, label)), "edges")
    state.trace[-1]["compact_s"] = state.lap()
    return edges, m, n_all - (n - supers)  # each edge of the forest joins two components


def msf_edge_list(g: Graph, squeeze: str = "hash", connect_by: str = "auto", base_n: int = BASE_N, base_m: int = BASE_M, key: str = "packed", solver: str = "kruskal") -> ForestResult:
    """Pick, connect, and squeeze the edge list, until no edge is left or what is left fits one task. base_n=0 never does that."""
    state = Rounds(g)
    edges, m = counted(keyed(g, key), "edges")
    n_all = g.vertices.count()
    while m:
        if base_n and m <= base_m and (n_all <= base_n or vertex_count(edges) <= base_n):
            state.note(vertex_count(edges), n_all, m, step="base")
            finish_base(state, edges, solver, key)
            break
        edges, m, n_all = edge_list_round(state, edges, m, n_all, squeeze, connect_by)
    return state.result()


# adjacency arrays

ENTRY = "struct<dst:bigint,key:decimal(38,0),eid:bigint>"


def adjacency_arrays(edges: DataFrame, chunk: int = 10_000) -> DataFrame:
    """id, chunk, nbrs: arrays of (dst, key, eid) in order of dst. A vertex of more than about chunk arcs owns several arrays, by its arcs' far ends."""
    arcs = directed(edges)
    counts = arcs.groupBy("src").agg(F.ceil(F.count("*") / chunk).cast("int").alias("pieces"))
    placed = arcs.join(counts, "src").withColumn("chunk", F.pmod(F.xxhash64("dst"), F.col("pieces")).cast("int"))
    return placed.groupBy(F.col("src").alias("id"), "chunk").agg(F.sort_array(F.collect_list(F.struct("dst", "key", "eid"))).alias("nbrs"))


def least_of_arrays(adj: DataFrame) -> DataFrame:
    """id, key, dst, eid: the least of each vertex's arrays, in the row first."""
    best = F.array_min(F.transform("nbrs", lambda x: F.struct(x["key"].alias("key"), x["dst"].alias("dst"), x["eid"].alias("eid"))))
    rows = adj.filter(F.size("nbrs") > 0).select("id", best.alias("b")).select("id", "b.key", "b.dst", "b.eid")
    return rows.groupBy("id").agg(F.min("key").alias("key"), F.min_by("dst", "key").alias("dst"), F.min_by("eid", "key").alias("eid"))


def first_of_runs(nbrs):
    """Entries in order of (dst, key): the first of each far end."""
    return F.filter(nbrs, lambda x, i: (i == 0) | (x["dst"] != F.get(nbrs, i - 1)["dst"]))


def far_ends(adj: DataFrame, label: DataFrame) -> DataFrame:
    """id, chunk, own, x: the entries of arrays (id, chunk, nbrs) with supers for far ends, loops gone; own: the super of id."""
    near, far = label.select("id", F.col("super").alias("own")), label.select(F.col("id").alias("dst"), F.col("super").alias("other"))
    flat = adj.join(near, "id").select("id", "chunk", "own", F.explode("nbrs").alias("x")).select("id", "chunk", "own", F.col("x.dst").alias("dst"), F.col("x.key").alias("key"), F.col("x.eid").alias("eid"))
    return flat.join(far, "dst").filter("own <> other").select("id", "chunk", "own", F.struct(F.col("other").alias("dst"), "key", "eid").alias("x"))


def compact_adjacency(adj: DataFrame, label: DataFrame, chunk: int = 10_000, short: int = 100) -> DataFrame:
    """Arrays of supers. Each vertex's array is sorted by (super of far end, key), short and long ones their own way; then the sorted arrays of a super are merged.

    Sorting an array of sorted runs end to end is their merge: Spark sorts arrays by finding runs. Loops and repeats drop out. The arrays of a super
    of more than about chunk arcs are cut by far end.
    """
    lists = sort_adjacency(far_ends(adj, label).groupBy("id", "chunk", "own").agg(F.collect_list("x").alias("nbrs")), short)
    lists = lists.select("own", "nbrs")
    total = lists.groupBy("own").agg(F.ceil(F.sum(F.size("nbrs")) / chunk).cast("int").alias("pieces"))
    cut = lists.join(total, "own").withColumn("chunk", F.explode(F.sequence(F.lit(0), F.col("pieces") - 1)))
    mine = F.filter("nbrs", lambda x: F.pmod(F.xxhash64(x["dst"]), F.col("pieces")) == F.col("chunk"))
    cut = cut.select("own", "chunk", F.when(F.col("pieces") == 1, F.col("nbrs")).otherwise(mine).alias("nbrs"))
    merged = cut.groupBy(F.col("own").alias("id"), "chunk").agg(F.sort_array(F.flatten(F.collect_list("nbrs"))).alias("nbrs"))
    return merged.select("id", "chunk", first_of_runs(F.col("nbrs")).alias("nbrs"))


def sort_adjacency(rows: DataFrame, short: int = 100) -> DataFrame:
    """rows with nbrs in order, one row for each id (and what else stands beside): lists of up to short entries are sorted in the row, longer ones as rows of sorted partitions."""
    keys = [c for c in rows.columns if c != "nbrs"]
    brief = rows.filter(F.size("nbrs") <= short).select(*keys, F.sort_array("nbrs").alias("nbrs"))
    long = rows.filter(F.size("nbrs") > short).select(*keys, F.explode("nbrs").alias("x")).repartition(*keys).sortWithinPartitions(*keys, "x")
    return brief.unionByName(long.groupBy(*keys).agg(F.sort_array(F.collect_list("x")).alias("nbrs")))


def arrays_rounds(g: Graph, compact: Callable[[DataFrame, DataFrame], DataFrame], step: str, chunk: int, connect_by: str) -> ForestResult:
    state = Rounds(g)
    arcs = {"two_m": F.sum(F.size("nbrs"))}
    adj, seen = materialize_counted(adjacency_arrays(keyed(g), chunk), "arrays", **arcs)
    n_all = g.vertices.count()
    while seen["two_m"]:
        state.lap()
        picks, n = counted(least_of_arrays(adj), "picks")
        state.take(picks)
        pick_s = state.lap()
        label, supers = joined(picks, n, "id", "dst", connect_by)
        state.joined(label)
        state.note(n, n_all, seen["two_m"] // 2, step=step, pick_s=pick_s, connect_s=state.lap())
        n_all -= n - supers
        adj, seen = materialize_counted(compact(adj, label), "arrays", **arcs)
        state.trace[-1]["compact_s"] = state.lap()
    return state.result()


def msf_adjacency(g: Graph, chunk: int = 10_000, connect_by: str = "auto", short: int = 100) -> ForestResult:
    """Rounds over adjacency arrays, sorted each and merged by super each round."""
    return arrays_rounds(g, lambda adj, label: compact_adjacency(adj, label, chunk, short), "arrays", chunk, connect_by)


def compact_buffers(adj: DataFrame, label: DataFrame, chunk: int = 10_000) -> DataFrame:
    """The same merge in task-private NumPy buffers that grow, one partition at a time, which emit whole arrays: entries move once."""
    ship_package(adj.sparkSession)
    named = far_ends(adj, label).select("own", F.col("x.dst").alias("other"), key_part(F.col("x.key")).alias("w"), F.col("x.eid").alias("eid"))
    total = named.groupBy("own").agg(F.ceil(F.count("*") / chunk).cast("int").alias("pieces"))
    dealt = named.join(total, "own").withColumn("piece", F.pmod(F.xxhash64("other"), F.col("pieces")).cast("int")).drop("pieces")

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        room = [np.empty(1 << 16, np.int64) for _ in range(5)]
        used = 0
        for b in batches:
            need = used + b.num_rows
            if need > len(room[0]):
                room = [np.concatenate([x, np.empty(max(need, 2 * len(x)) - len(x), np.int64)]) for x in room]
            for x, c in zip(room, (b.column(n) for n in ("own", "piece", "other", "w", "eid")), strict=True):
                x[used:need] = c.to_numpy(zero_copy_only=False)
            used = need
        own, piece, other, w, eid = (x[:used] for x in room)
        order = np.lexsort((eid, w, other, piece, own))
        own, piece, other, w, eid = (x[order] for x in (own, piece, other, w, eid))
        if used:
            keep = np.r_[True, (own[1:] != own[:-1]) | (other[1:] != other[:-1])]
            own, piece, other, w, eid = (x[keep] for x in (own, piece, other, w, eid))
        cut = np.flatnonzero(np.r_[True, (own[1:] != own[:-1]) | (piece[1:] != piece[:-1])]) if used else np.zeros(0, np.int64)
        for i in range(0, len(cut), 1 << 12):
            at = cut[i : i + (1 << 12)]
            end = cut[i + (1 << 12)] if i + (1 << 12) < len(cut) else len(own)
            ends = pa.array(np.r_[at, end] - at[0], pa.int32())
            lists = [pa.ListArray.from_arrays(ends, pa.array(x[at[0] : end])) for x in (other, w, eid)]
            yield pa.RecordBatch.from_arrays([pa.array(own[at]), pa.array(piece[at].astype(np.int32)), *lists], names=["id", "chunk", "dst", "w", "eid"])

    parts = max(1, int(adj.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    kept = dealt.repartition(parts, "own", "piece").mapInArrow(work, "id long, chunk int, dst array<long>, w array<long>, eid array<long>")
    entry = lambda x: F.struct(x["dst"].alias("dst"), packed_key(x["w"], x["eid"]).alias("key"), x["eid"].alias("eid"))
    return kept.select("id", "chunk", F.transform(F.arrays_zip("dst", "w", "eid"), entry).alias("nbrs"))


def msf_adjacency_buffers(g: Graph, chunk: int = 10_000, connect_by: str = "auto") -> ForestResult:
    """The rounds of msf_adjacency with each task's merge in its own growing buffers. Integer weights."""
    return arrays_rounds(g, lambda adj, label: compact_buffers(adj, label, chunk), "buffers", chunk, connect_by)


# lookup over untouched arcs

#: Bytes of a vertex in a lookup that Spark broadcasts: two longs, a slot of the hashed relation, and its reference.
LOOKUP_ROW = 40
#: A broadcast is built at the driver, so it takes a small part of the heap there.
LOOKUP_BYTES = 32 << 20


def msf_lookup(g: Graph, lookup: str = "auto", lookup_bytes: int = LOOKUP_BYTES, purge_ratio: float | None = 0.5, physical: str = "chunked", connect_by: str = "auto") -> ForestResult:
    """Arcs are stored once and never relabelled; each round only a table vertex -> super changes, and picks drop loops through it.

    lookup: 'broadcast' up to lookup_bytes (one relation serves both ends), 'shuffle' beyond, 'auto' by size. purge_ratio: arcs
    that have become loops are physically dropped, once, when they are more than this share; None never. physical: 'chunked'
    scans arcs as rows; 'linked' keeps one list of arcs in order of key for each first vertex, and a task walks each list from
    where the last round left it to the first arc that is no loop. A walk needs the whole lookup in its task, so beyond lookup_bytes
    linked arcs are scanned as rows too, by shuffle.
    """
    n = g.vertices.count()
    fits = n * LOOKUP_ROW <= lookup_bytes
    held = ("broadcast" if fits else "shuffle") if lookup == "auto" else lookup
    if not fits and physical == "linked":
        held, physical = "shuffle", "chunked"
    if not fits and held == "broadcast":
        raise ValueError(f"a lookup of {n} vertices is beyond {lookup_bytes} bytes")
    state = Rounds(g)
    lookup_rounds(state, keyed(g), g.vertices, n, held, physical, purge_ratio, connect_by)
    return state.result()


def lookup_rounds(state: Rounds, edges: DataFrame, vertices: DataFrame, n_all: int, held: str, physical: str, purge_ratio: float | None, connect_by: str) -> None:
    """Rounds of msf_lookup over edges (eid, u, v, key), to the end. vertices: id, the ends of edges among them."""
    arcs, at_first = Arcs(edges, physical), None
    look = vertices.select("id", F.col("id").alias("super"))
    try:
        while True:
            state.lap()
            picks, seen = materialize_counted(arcs.picks(look, held), "picks", n=F.count(F.lit(1)), two_m=F.sum("arcs"))
            n, m = seen["n"], (seen["two_m"] or 0) // 2
            at_first = m if at_first is None else at_first
            if n == 0:
                return
            state.take(picks)
            pick_s = state.lap()
            label, supers = joined(picks, n, "id", "dst", connect_by)
            state.joined(label)
            state.note(n, n_all, m, step=f"lookup, {held}, {physical}", pick_s=pick_s, connect_s=state.lap(), purged=arcs.purged)
            n_all -= n - supers
            to = label.select(F.col("id").alias("old"), F.col("super").alias("new"))
            look = materialize(look.join(to, F.col("super") == F.col("old"), "left").select("id", F.coalesce("new", "super").alias("super")), "lookup")
            state.trace[-1]["compact_s"] = state.lap()
            if purge_ratio is not None and not arcs.purged and m < (1 - purge_ratio) * at_first:
                arcs.purge(look, held)
    finally:
        arcs.close()


class Arcs:
    """The stored arcs of msf_lookup: rows by first vertex, or lists in order of key."""

    def __init__(self, edges: DataFrame, physical: str):
        self.spark, self.physical, self.purged = edges.sparkSession, physical, 0
        self.parts = max(1, int(self.spark.conf.get("spark.sql.shuffle.partitions")))
        ship_package(self.spark)
        if physical == "linked":
            entry = F.struct(key_part(F.col("key")).alias("w"), "eid", "dst")
            lists = directed(edges).groupBy("src").agg(F.sort_array(F.collect_list(entry)).alias("x"))
            self.rows = materialize(lists.select("src", F.col("x.dst").alias("dst"), F.col("x.w").alias("w"), F.col("x.eid").alias("eid")), "lists")
            self.at = None
        else:
            self.rows = directed(edges).repartition(self.parts, "src").persist(StorageLevel.MEMORY_AND_DISK)

    def named(self, look: DataFrame, held: str) -> DataFrame:
        """src, dst, key, eid, cu, cv of the arcs that are no loops. Both joins read the same columns of look, so that one broadcast serves them."""
        near, far = ((F.broadcast(look) if held == "broadcast" else look).alias(x) for x in ("near", "far"))
        both = self.rows.join(near, F.col("src") == F.col("near.id")).join(far, F.col("dst") == F.col("far.id")).filter("near.super <> far.super")
        return both.select("src", "dst", "key", "eid", F.col("near.super").alias("cu"), F.col("far.super").alias("cv"))

    def picks(self, look: DataFrame, held: str) -> DataFrame:
        """id, key, dst, eid of each super's least arc, and arcs, how many it has (of lists: how many aren't walked past)."""
        if self.physical != "linked":
            return self.named(look, held).groupBy(F.col("cu").alias("id")).agg(F.min("key").alias("key"), F.min_by("cv", "key").alias("dst"), F.min_by("eid", "key").alias("eid"), F.count(F.lit(1)).alias("arcs"))
        table = look.toPandas()  # its size is checked
        order = np.argsort(table["id"].to_numpy())
        held_here = self.spark.sparkContext.broadcast((table["id"].to_numpy()[order], table["super"].to_numpy()[order]))

        def walk(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            ids, supers = held_here.value
            name = lambda x: supers[np.searchsorted(ids, x)]
            for b in batches:
                out: list[list] = [[], [], [], [], [], [], []]
                for src, start, dst, w, eid in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2), b.column(3), b.column(4), strict=True):
                    ends, own, at = dst.values.to_numpy(), int(name(src)), start
                    while at < len(ends) and name(ends[at]) == own:
                        at += 1
                    ok = at < len(ends)
                    for column, x in zip(out, (src, at, own, int(name(ends[at])) if ok else None, w.values[at].as_py() if ok else None, eid.values[at].as_py() if ok else None, len(ends) - at), strict=True):
                        column.append(x)
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in out], names=["src", "at", "own", "dst", "w", "eid", "left"])

        placed = self.rows.withColumn("at", F.lit(0).cast("long")) if self.at is None else self.rows.join(F.broadcast(self.at), "src")
        walked = materialize(placed.select("src", "at", "dst", "w", "eid").mapInArrow(walk, "src long, at long, own long, dst long, w long, eid long, left long"), "walked")
        self.at = walked.select("src", "at").filter("at is not null")
        rows = walked.filter("dst is not null").withColumn("key", packed_key())
        return rows.groupBy(F.col("own").alias("id")).agg(F.min("key").alias("key"), F.min_by("dst", "key").alias("dst"), F.min_by("eid", "key").alias("eid"), F.sum("left").alias("arcs"))

    def purge(self, look: DataFrame, held: str) -> None:
        """Write only the arcs that are no loops."""
        if self.physical == "linked":
            return  # walked past already
        kept = self.named(look, held).select("src", "dst", "key", "eid").repartition(self.parts, "src").persist(StorageLevel.MEMORY_AND_DISK)
        self.purged = kept.count()
        self.rows.unpersist()
        self.rows = kept

    def close(self) -> None:
        if self.physical != "linked":
            self.rows.unpersist()


def owner(result: ForestResult) -> DataFrame:
    """super, members: the arrays a super has been given, by the vertices that brought them."""
    return append_members(result.component.select("id", F.col("comp").alias("super")))
