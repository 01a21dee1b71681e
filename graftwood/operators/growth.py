"""Many trees grown at once: each task grows trees over the vertices it owns, and rounds take what is left.

Tasks share nothing, so the colour of a vertex is the task that owns it, and foreign vertices count as coloured by somebody else. A tree only
takes the lightest edge that leaves it, and stops otherwise, so every edge is in the one forest; trees of two owners can't
share a vertex. One part is a single heap-grown tree at a time; as many parts as vertices is the plain round.
"""

from __future__ import annotations

import heapq
import random
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..schema import ForestResult, Graph, directed, key_part, order_key, packed_key
from ..session import materialize_counted, ship_package
from .forests import BASE_M, BASE_N, Rounds, counted, finish_base, vertex_count
from .rounds import LOCAL_PICKS, connect_jump, find_min, joined_local, relabel, squeeze_hash

#: Arcs of a part on average, where more parts than asked for give the same result.
PART_ARCS = 250_000
#: Tasks of a round at most; a task holds whole parts, one after the other.
TASKS = 2_000
GROWN = "kind string, eid long, id long, other long, n long"
COUNTERS = ("trees", "matured", "stopped", "visited")


def numbered(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Ids ascending, and both ends as places in them. Close ids are numbered by a table of their range, others by search."""
    lo, hi = min(int(u.min()), int(v.min())), max(int(u.max()), int(v.max()))
    if hi - lo < 8 * len(u):
        seen = np.zeros(hi - lo + 1, bool)
        seen[u - lo] = seen[v - lo] = True
        place = np.cumsum(seen, dtype=np.int32) - np.int32(1)
        return np.flatnonzero(seen) + lo, place[u - lo], place[v - lo]
    ids = np.unique(np.concatenate([np.unique(u), np.unique(v)]))
    return ids, np.searchsorted(ids, u).astype(np.int32), np.searchsorted(ids, v).astype(np.int32)


def arcs_of(n: int, a: np.ndarray, b: np.ndarray, own: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Offsets and ranks of the edges at each owned vertex, lightest first. Edges stand in order of rank."""
    one, two = np.flatnonzero(own & 1), np.flatnonzero(own & 2)
    both = np.empty(len(one) + len(two), np.int64)
    both[: len(one)], both[len(one) :] = a[one], b[two]
    both <<= 32
    both[: len(one)] |= one
    both[len(one) :] |= two
    del one, two
    both.sort()
    offsets = np.searchsorted(both, np.arange(n + 1) << 32)
    both &= (1 << 32) - 1
    return offsets, both.astype(np.int32)


def grow(n: int, a: np.ndarray, b: np.ndarray, own: np.ndarray, offsets: np.ndarray, near: np.ndarray, stop: str, hook_mature: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray, dict[str, int]]:
    """Edges taken (ranks), edges hooked to what a tree doesn't own (rank, origin), tree of each vertex (0: not visited), counters.

    a, b: numbers of vertices, by rank; own: 1 for a, 2 for b. Arrays are read in place, and a heap holds ranks, so that a part takes
    some 40 bytes an edge.
    """
    colour, grown, border = np.zeros(n, np.int32), np.zeros(n, np.int32), np.zeros(n, bool)
    owned = offsets[1:] > offsets[:-1]
    colour[~owned] = -1
    border[a[own == 1]] = border[b[own == 2]] = True
    tree_of, starts = grown, np.flatnonzero(owned)
    first, across, offsets, near, colour, grown, border = (memoryview(np.ascontiguousarray(x)) for x in (a, a ^ b, offsets, near, colour, grown, border))
    push, pop, strict = heapq.heappush, heapq.heappop, stop == "any-foreign"
    taken, hooked, count = array("i"), array("i"), {"trees": 0, "matured": 0, "stopped": 0, "visited": 0}
    for start in memoryview(starts):
        if colour[start]:
            continue
        mine = colour[start] = start + 1
        heap, size, blocked, touched = [], 0, False, [start]
        x, r, origin = start, -1, -1
        while x >= 0:
            around = near[offsets[x] : offsets[x + 1]]
            if strict:
                blocked = border[x]
                if not blocked:
                    for i in around:
                        c = colour[across[i] ^ x]
                        if c and c != mine:
                            blocked = True
                            break
            else:
                blocked = colour[x] != mine  # the lightest edge that leaves the tree leaves the part, or leads to another tree
            if blocked:
                if hook_mature and r >= 0:
                    hooked.extend((r, origin))
                break
            grown[x] = mine
            size += 1
            if r >= 0:
                taken.append(r)
            for i in around:
                y = across[i] ^ x
                if not colour[y]:
                    colour[y] = mine
                    if not strict:
                        touched.append(y)
                if grown[y] != mine:
                    push(heap, i)
            x = -1
            while heap:
                r = pop(heap)
                y = first[r]
                z = across[r] ^ y
                if grown[y] != mine:
                    x, origin = y, z
                    break
                if grown[z] != mine:
                    x, origin = z, y
                    break
        count["trees"] += 1
        count["stopped" if blocked else "matured"] += 1
        if size == 1:  # a tree of one has taken no edge: the leftover step serves it
            grown[start] = 0
        if not strict:
            for y in touched:  # what the tree has only seen may start a tree of its own
                if not grown[y]:
                    colour[y] = 0
            colour[start] = mine
    count["visited"] = int(np.count_nonzero(tree_of))
    return np.frombuffer(taken, np.int32), np.frombuffer(hooked, np.int32).reshape(-1, 2), tree_of, count


def grow_part(u: np.ndarray, v: np.ndarray, w: np.ndarray, eid: np.ndarray, own: np.ndarray, stop: str, hook_mature: bool) -> Iterator[tuple]:
    """Columns of GROWN: edges of trees, hooked edges with their ends, visited vertices with the least of their tree, the lightest arc of each other vertex, counters."""
    ids, a, b = numbered(u, v)
    del u, v
    order = np.lexsort((eid, w))
    a, b, w, eid, own = (x[order] for x in (a, b, w, eid, own))
    del order
    offsets, near = arcs_of(len(ids), a, b, own)
    taken, hooked, tree, count = grow(len(ids), a, b, own, offsets, near, stop, hook_mature)
    yield "edge", eid[taken], 0, 0, 0
    r, origin = hooked[:, 0], hooked[:, 1]
    yield "hook", eid[r], ids[origin], ids[a[r] ^ b[r] ^ origin], 0
    visited = np.flatnonzero(tree)
    least = np.zeros(len(ids) + 1, np.int64)
    least[tree[visited][::-1]] = visited[::-1]  # the first of each stays
    yield "vertex", 0, ids[visited], ids[least[tree[visited]]], 0
    del visited, least
    free = np.flatnonzero((tree == 0) & (offsets[1:] > offsets[:-1]))
    r = near[offsets[free]]
    yield "arc", eid[r], ids[free], ids[a[r] ^ b[r] ^ free], w[r]
    for k, x in count.items():
        yield k, 0, 0, 0, np.array([x])


def grow_partition(stop: str = "any-foreign", hook_mature: bool = False, rows: int = 1 << 18):
    """Task over the edges of its parts (part, own, u, v, w, eid; own: 1 where the part owns u, 2 where v, 3 both): rows of GROWN."""
    kinds = (np.int32, np.int32, *[np.int64] * 4)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [bytearray() for _ in kinds]
        for batch in batches:
            for h, c in zip(held, batch.columns, strict=True):
                h += c.to_numpy().data
        part, own, *columns = (np.frombuffer(h, k) for h, k in zip(held, kinds, strict=True))
        del held
        own = own.astype(np.int8)
        here = np.unique(part).tolist()
        for p in here:
            at = slice(None) if len(here) == 1 else np.flatnonzero(part == p)
            u, v, w, eid = (x[at] for x in columns)
            if len(here) == 1:
                del part, columns
            for kind, *found in grow_part(u, v, w, eid, own[at], stop, hook_mature):
                size = max(len(x) for x in found if np.ndim(x))
                for i in range(0, size, rows):
                    k = min(rows, size - i)
                    yield pa.RecordBatch.from_arrays([pa.repeat(kind, k), *(pa.array(x[i : i + k] if np.ndim(x) else np.zeros(k, np.int64), pa.int64()) for x in found)], names=["kind", "eid", "id", "other", "n"])

    return work


def part_of(column, p: int, partitioner: str, seed: int, turn: int, bounds: tuple[int, int]):
    """The part of a vertex: blocks of its id range keep neighbours together, hashes break symmetric inputs."""
    if partitioner == "hash" or turn > 0 and partitioner == "auto":
        return F.pmod(F.xxhash64(column, F.lit(seed), F.lit(turn)), F.lit(p)).cast("int")
    lo, hi = bounds
    return F.least(F.floor((column - lo) * p / F.lit(float(hi - lo + 1))), F.lit(p - 1)).cast("int")


def part_edges(edges: DataFrame, part) -> DataFrame:
    """part, own, u, v, w, eid: each edge once for each part that owns an end of it, and which ends that are."""
    at = lambda p, own: F.struct(F.col(p).alias("part"), F.lit(own).alias("own"))
    placed = edges.select(part(F.col("u")).alias("pu"), part(F.col("v")).alias("pv"), "u", "v", "w", "eid")
    owners = F.when(F.col("pu") == F.col("pv"), F.array(at("pu", 3))).otherwise(F.array(at("pu", 1), at("pv", 2)))
    return placed.select(F.explode(owners).alias("at"), "u", "v", "w", "eid").select("at.part", "at.own", "u", "v", "w", "eid")


def join_trees(grown: DataFrame, hooks: bool = True) -> tuple[DataFrame, int, DataFrame, dict]:
    """Edges between trees and vertices that picked (eid, a, b: the least ids of what they join), how many; id, super of all vertices, and how many ids and supers.

    Without hooks each vertex outside the trees has one link and a tree has none, so many links are followed by halving paths.
    """
    from .components import components

    picks = find_min(grown.filter("kind = 'arc'").select(F.col("id").alias("src"), F.col("other").alias("dst"), packed_key("n", "eid").alias("key"), "eid"))
    across = grown.filter("kind = 'hook'").select("eid", F.col("id").alias("x"), F.col("other").alias("y")).union(picks.select("eid", F.col("id").alias("x"), F.col("dst").alias("y")))
    tree = grown.filter("kind in ('vertex', 'arc')").select("id", F.when(F.col("kind") == "vertex", F.col("other")).otherwise(F.col("id")).alias("root"))
    ends = [tree.select(F.col("id").alias(x), F.col("root").alias(r)) for x, r in (("x", "a"), ("y", "b"))]
    links, n = counted(across.join(ends[0], "x").join(ends[1], "y").select("eid", "a", "b"), "links")
    if n <= LOCAL_PICKS // 10:
        found = F.broadcast(joined_local(links, "a", "b")[0])
    elif not hooks:
        trees = grown.filter("kind = 'vertex' and id = other").select("id", F.col("id").alias("dst"))
        found = connect_jump(links.select(F.col("a").alias("id"), F.col("b").alias("dst")).union(trees))
    else:
        found = components(links.select(F.col("a").alias("u"), F.col("b").alias("v"))).select("id", F.col("comp").alias("super"))
    label = tree.join(found.select(F.col("id").alias("root"), "super"), "root", "left").select("id", F.coalesce("super", "root").alias("super"))
    label, sizes = materialize_counted(label, "label", ids=F.count(F.lit(1)), supers=F.count_if(F.col("id") == F.col("super")))
    return links, n, label, sizes


def msf_growth(g: Graph, p: int | None = None, base_n: int = BASE_N, base_m: int = BASE_M, partitioner: str = "block", stop: str = "any-foreign", hook_mature: bool = False, seed: int = 42, overpartition: int = 4, arcs_a_part: int = 4_000_000, part_arcs: int | None = PART_ARCS) -> ForestResult:
    """Grow, pick for the unvisited, contract, until what is left fits one task.

    p: parts; by default one for arcs_a_part edges, times overpartition so that the scheduler evens out the load; more where a part would hold over
    part_arcs arcs, which gives the same forest but other counters. part_arcs=None: p parts whatever the size. stop: 'any-foreign' stops
    a tree at a vertex with any foreign neighbour; 'lightest-foreign' only when the lightest edge itself leaves. hook_mature: keep
    that edge too. A round that grows nothing is reseeded by hash.
    """
    state = Rounds(g)
    ship_package(state.spark)
    shape = {"m": F.count(F.lit(1)), "lo": F.min("u"), "hi": F.max("v")}
    edges = order_key(g.edges).select("eid", "u", "v", "w", "key")
    seen = g.edges.agg(*[c.alias(k) for k, c in shape.items()]).first().asDict()
    n_all, turn = g.vertices.count(), 0
    while m := seen["m"]:
        if base_n and m <= base_m and (n_all <= base_n or vertex_count(edges) <= base_n):
            state.note(vertex_count(edges), n_all, m, step="base")
            finish_base(state, edges, "prim")
            break
        state.lap()
        parts = p if p is not None else max(1, m // arcs_a_part) * overpartition
        if part_arcs is not None:
            parts = max(parts, -(-2 * m // part_arcs))
        parts = min(parts, n_all)
        if parts < n_all:
            fed = part_edges(edges, lambda c: part_of(c, parts, partitioner, seed, turn, (seen["lo"], seen["hi"])))  # noqa: B023
            of = lambda kind: F.sum(F.when(F.col("kind") == kind, F.col("n")).otherwise(0))
            grown, stats = materialize_counted(fed.repartitionById(min(parts, TASKS), "part").mapInArrow(grow_partition(stop, hook_mature), GROWN), "grown", **{k: of(k) for k in COUNTERS})
            state.take(grown.filter("kind = 'edge'"))
            pick_s = state.lap()
            links, _, label, sizes = join_trees(grown, hook_mature)
            state.take(links)
            ids, supers = sizes["ids"], sizes["supers"]
        else:  # a part for each vertex: every neighbour is foreign, so no tree grows and all vertices pick
            grown, stats = None, dict.fromkeys(COUNTERS, 0)
            links, n_links = counted(find_min(directed(edges)).select("eid", F.col("id").alias("a"), F.col("dst").alias("b")), "links")
            state.take(links)
            pick_s = state.lap()
            if n_links <= LOCAL_PICKS // 10:
                label, ids, supers = joined_local(links, "a", "b")
            else:
                from .components import components

                found = components(links.select(F.col("a").alias("u"), F.col("b").alias("v"))).select("id", F.col("comp").alias("super"))
                label, sizes = materialize_counted(found, "label", ids=F.count(F.lit(1)), supers=F.count_if(F.col("id") == F.col("super")))
                ids, supers = sizes["ids"], sizes["supers"]
        # every vertex with an edge has a link: it was visited in a tree of two or more, or picks
        state.note(ids, n_all, m, step=f"growth, {parts} parts, {stop}" + ("" if grown is not None else ", nothing grows"), pick_s=pick_s, connect_s=state.lap(), **stats)
        n_all -= ids - supers
        state.joined(label)
        if supers == 1:  # all edges have become loops
            break
        edges, seen = materialize_counted(squeeze_hash(relabel(edges, label)).withColumn("w", key_part(F.col("key"))), "edges", **shape)
        state.trace[-1]["compact_s"] = state.lap()
        if not stats["visited"]:
            turn += 1
            partitioner = "auto" if partitioner == "block" else partitioner
    return state.result()


def growth_stats(result: ForestResult) -> list[dict]:
    """Trees, matured and stopped ones and visited vertices of each round."""
    return [{k: t.get(k, 0) for k in ("iteration", "trees", "matured", "stopped", "visited")} for t in result.trace]


def sim_growth(n: int, u: np.ndarray, v: np.ndarray, key: np.ndarray, p: int, seed: int = 0, steal: bool = True) -> tuple[list[int], list[list[int]], dict[str, int]]:
    """Shared colours, for small graphs: p workers in a seeded order of steps, with stealing from the tail of unfinished ranges.

    Edge places of all rounds, the trees of the first round, and how many vertices each worker visited there and how many were stolen.
    """
    rng = random.Random(seed)
    label, taken, first_trees, stats = np.arange(n), [], None, {}
    order = np.empty(len(u), np.int64)
    order[np.argsort(key, kind="stable")] = np.arange(len(u))
    while True:
        a, b = label[u], label[v]
        live = np.flatnonzero(a != b)
        if not len(live):
            return taken, first_trees or [], stats
        near: dict[int, list[tuple[int, int, int]]] = {}
        for i in live.tolist():
            near.setdefault(int(a[i]), []).append((int(order[i]), int(b[i]), i))
            near.setdefault(int(b[i]), []).append((int(order[i]), int(a[i]), i))
        vertices = sorted(near)
        workers = min(p, len(vertices))
        cuts = [len(vertices) * i // workers for i in range(workers + 1)]
        head, tail = [cuts[i] for i in range(workers)], [cuts[i + 1] for i in range(workers)]
        colour: dict[int, int] = {}
        visited: dict[int, int] = {}
        picked: list[int] = []
        trees: list[list[int]] = []
        busy: list[dict | None] = [None] * workers
        alive, visits, stolen = set(range(workers)), [0] * workers, 0
        while alive:
            w = rng.choice(sorted(alive))
            job = busy[w]
            if job is None:
                if head[w] < tail[w]:
                    start, head[w] = vertices[head[w]], head[w] + 1
                else:
                    others = [x for x in range(workers) if steal and head[x] < tail[x]]
                    if not others:
                        alive.discard(w)
                        continue
                    x = rng.choice(others)
                    tail[x] -= 1
                    start, stolen = vertices[tail[x]], stolen + 1
                if start not in colour:
                    colour[start] = start + 1
                    busy[w] = {"colour": start + 1, "heap": [(-1, start, -1)], "tree": []}
                continue
            if not job["heap"]:
                if job["tree"]:
                    trees.append(job["tree"])
                busy[w] = None
                continue
            _, x, e = heapq.heappop(job["heap"])
            if colour.get(x) != job["colour"] or any(colour.get(y) not in (None, job["colour"]) for _, y, _ in near[x]):
                if job["tree"]:
                    trees.append(job["tree"])
                busy[w] = None
                continue
            if x in visited:
                continue
            visited[x] = w
            visits[w] += 1
            job["tree"].append(x)
            if e >= 0:
                picked.append(e)
            for r, y, i in near[x]:
                colour.setdefault(y, job["colour"])
                heapq.heappush(job["heap"], (r, y, i))
        for tree in trees:
            if len(tree) == 1:
                visited.pop(tree[0], None)
        for x in vertices:
            if x not in visited:
                picked.append(min(near[x])[2])
        if first_trees is None:
            first_trees, stats = trees, {"stolen": stolen, **{f"worker_{i}": c for i, c in enumerate(visits)}}
        taken += sorted(set(picked))
        parent = {x: x for x in vertices}

        def find(x: int, parent=parent) -> int:
            while parent[x] != x:
                x = parent[x]
            return x

        for i in set(picked):
            x, y = find(int(a[i])), find(int(b[i]))
            if x != y:
                parent[max(x, y)] = min(x, y)
        label = np.asarray([find(int(c)) if int(c) in parent else int(c) for c in label])
