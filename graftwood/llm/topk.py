"""Exact top-k by inner product: exhaustive term-at-a-time accumulation.

A vector is a sparse row of (dimension, integer weight). Candidates are dealt into blocks, packed, and stay there, inverted once:
for each dimension a posting list of (place, weight). Queries travel: every block of queries goes to every block of candidates, as
one packed row. A query walks its own non-zero dimensions and scatters weight * posting into one dense array of scores;
np.partition finds the k-th score, and the block's best k go on. The blocks' lists meet by query and the best k of
them stay. Nothing is broadcast, and a task holds one block of candidates and one batch of queries.

Products are made in the narrowest integers that hold the sum of the largest products; where that is beyond 64 bits, in integers without bound.

Cases: a vector that is null, or has a null or non-finite component, takes no part. Vectors may differ in length: absent
components are 0. A null vec_id takes no part. A query's own row is every row with its vec_id; other rows that repeat a vec_id
are candidates each. Ranks are by exact scores; a score beyond a long is given as the nearest long. An empty table gives an empty result;
columns beside vec_id and embedding, whatever their names, are read by is_query alone.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..session import ship_package

SCALE = 64
LONG = np.iinfo(np.int64)


def usable(vector: Column) -> Column:
    fine = lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x.cast("double")) != float("inf"))
    return vector.isNotNull() & F.forall(vector, lambda x: F.coalesce(fine(x), F.lit(False)))


def quantized(x: np.ndarray) -> np.ndarray:
    """floor(SCALE * x) of finite doubles, as int32 or, if some don't fit, as Python integers."""
    with np.errstate(over="ignore"):
        scaled = np.floor(x * SCALE)
    if not scaled.size or np.abs(scaled).max() < 1 << 31:
        return scaled.astype(np.int32)
    whole = np.zeros(x.shape, object)
    whole.ravel()[:] = [int(a) * SCALE if abs(a) >= 1 << 53 else int(b) for a, b in zip(x.ravel().tolist(), scaled.ravel().tolist(), strict=True)]
    return whole


def dense(lists: pa.Array) -> np.ndarray:
    """Rows of a list column as a matrix; short rows end in zeros."""
    if isinstance(lists, pa.ChunkedArray):
        lists = lists.combine_chunks()
    off = np.asarray(lists.offsets, dtype=np.int64)
    flat = np.asarray(lists.values, dtype=np.float64)
    lens = np.diff(off)
    out = np.zeros((len(lens), int(lens.max(initial=0))))
    rows = np.repeat(np.arange(len(lens)), lens)
    out[rows, np.arange(off[0], off[-1]) - np.repeat(off[:-1], lens)] = flat[off[0] : off[-1]]
    return out


class PostingBlock:
    """Candidates of one block, inverted. vec_ids ascend, so that a lower place is a smaller id."""

    def __init__(self, ids: np.ndarray, matrix: np.ndarray):
        order = np.argsort(ids, kind="stable")
        self.ids, self.n = ids[order], len(ids)
        columns = matrix[order].T
        self.most = [int(np.abs(c.astype(object)).max()) if c.dtype == object else int(np.abs(c.astype(np.int64)).max(initial=0)) for c in columns]
        self.postings: list[tuple[np.ndarray | None, np.ndarray]] = []
        for weights in columns:
            places = np.flatnonzero(weights)
            if 2 * len(places) > self.n:  # a list with most places is as well kept with its zeros
                self.postings.append((None, weights))
            else:
                self.postings.append((places, weights[places]))
        self.typed: dict[tuple[type, int], np.ndarray] = {}

    def weights(self, kind: type, term: int) -> np.ndarray:
        if (kind, term) not in self.typed:
            self.typed[kind, term] = np.ascontiguousarray(self.postings[term][1].astype(kind))
        return self.typed[kind, term]

    def scores(self, query: np.ndarray) -> np.ndarray:
        terms = np.flatnonzero(query[: len(self.postings)])
        bound = int(sum(abs(int(query[t])) * int(self.most[t]) for t in terms))
        kind = next((t for t in (np.int16, np.int32, np.int64) if bound <= np.iinfo(t).max), object)
        out, room = np.zeros(self.n, kind), np.empty(self.n, kind)
        for t in terms.tolist():
            places, weights = self.postings[t][0], self.weights(kind, t)
            weight = int(query[t]) if kind is object else kind(query[t])
            if places is None:
                np.multiply(weights, weight, out=room)
                out += room
            else:
                out[places] += weights * weight
        return out

    def best(self, query_id: int, query: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
        scores = self.scores(query)
        lo, hi = np.searchsorted(self.ids, [query_id, query_id + 1])
        if self.n - (hi - lo) <= k:
            at = np.r_[0:lo, hi : self.n]
        else:
            take = min(self.n, k + int(hi - lo))
            floor = np.partition(scores, self.n - take)[self.n - take]
            at = np.flatnonzero(scores >= floor)
            at = at[(at < lo) | (at >= hi)]
        # places ascend, and a stable sort keeps them so among equal scores
        wide = scores[at] if scores.dtype == object else scores[at].astype(np.int64)
        at, wide = (x[np.argsort(-wide, kind="stable")[:k]] for x in (at, wide))
        return self.ids[at], wide


#: Packed rows of a block of candidates (turn -1) or of queries that ask it (turn 0 and on).
BLOCK = "block long, turn long, ids binary, width long, values binary"


def packed_blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """All rows (block, vec_id, embedding) of a partition as packed rows, one for each block."""
    held: dict[int, list[tuple[np.ndarray, np.ndarray]]] = {}
    for batch in batches:
        block = np.asarray(batch.column(0))
        ids, m = np.asarray(batch.column(1)), dense(batch.column(2))
        for b in np.unique(block):
            own = block == b
            held.setdefault(int(b), []).append((ids[own], m[own]))
    for b, parts in held.items():
        width = max(m.shape[1] for _, m in parts)
        ids = np.concatenate([i for i, _ in parts])
        m = np.concatenate([np.pad(m, ((0, 0), (0, width - m.shape[1]))) for _, m in parts])
        with np.errstate(over="ignore"):
            few = m.astype(np.float32)
        if (few == m).all():
            m = few
        yield pa.RecordBatch.from_pydict({"block": [b], "turn": [-1], "ids": pa.array([ids.tobytes()], pa.binary()), "width": [width], "values": pa.array([m.tobytes()], pa.binary())})


def unpacked(ids: bytes, width: int, values: bytes) -> tuple[np.ndarray, np.ndarray]:
    i = np.frombuffer(ids, np.int64)
    kind = np.float32 if len(values) == 4 * len(i) * width else np.float64
    return i, quantized(np.frombuffer(values, kind).reshape(len(i), width).astype(np.float64))


def top_k(vectors: DataFrame, is_query: Column, k: int = 20, block_rows: int = 8192, query_rows: int = 512) -> DataFrame:
    """query_id, rank, vec_id, score of the k best rows for each query row. vectors: vec_id, embedding."""
    spark = vectors.sparkSession
    ship_package(spark)
    x = F.transform("embedding", lambda v: v.cast("double"))
    ready = vectors.filter(F.col("vec_id").isNotNull() & usable(F.col("embedding"))).select(F.col("vec_id").cast("long").alias("vec_id"), x.alias("x"), F.coalesce(is_query, F.lit(False)).alias("asks"))
    counts = ready.agg(F.count("*").alias("n"), F.count_if("asks").alias("q")).first()
    n_blocks, n_asking = max(1, -(-counts["n"] // block_rows)), max(1, -(-counts["q"] // query_rows))

    def blocks(rows: DataFrame, n: int) -> DataFrame:
        dealt = rows.select(F.pmod(F.xxhash64("vec_id", "x"), F.lit(n)).alias("block"), "vec_id", "x")
        return dealt.repartitionById(n, F.col("block").cast("int")).mapInArrow(packed_blocks, BLOCK)

    candidates = blocks(ready.select("vec_id", "x"), n_blocks)
    asking = blocks(ready.filter("asks").select("vec_id", "x"), n_asking)
    sent = asking.select(F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n_blocks - 1).cast("long"))).alias("to"), F.col("block").alias("turn"), "ids", "width", "values").withColumnRenamed("to", "block")
    met = candidates.unionByName(sent).repartitionById(n_blocks, F.col("block").cast("int")).sortWithinPartitions("block", "turn")

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, of = None, None
        for batch in batches:
            for row in range(batch.num_rows):
                block, turn, ids, width, values = (batch.column(c)[row].as_py() for c in range(5))
                if turn < 0:
                    held, of = PostingBlock(*unpacked(ids, width, values)), block
                    continue
                if of != block:
                    continue  # no candidate was dealt to this block
                out_q, out_v, out_s = [], [], []
                for q, vector in zip(*unpacked(ids, width, values), strict=True):
                    v, s = held.best(int(q), vector, k)
                    out_q.append(np.full(len(v), q))
                    out_v.append(v)
                    out_s += s.tolist()
                empty = np.zeros(0, np.int64)
                near = pa.array([min(max(s, int(LONG.min)), int(LONG.max)) for s in out_s], pa.int64())
                # longs order as their distance to the least: what is beyond them orders by text of equal width
                far = pa.array([f"{s + (1 << 2200):0663d}" if not LONG.min < s < LONG.max else None for s in out_s], pa.string())
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate([empty, *out_q])), pa.array(np.concatenate([empty, *out_v])), near, far], names=["query_id", "vec_id", "score", "far"])

    found = met.mapInArrow(search, "query_id long, vec_id long, score long, far string")
    # at most k rows a block come here for each query: sorting them is bounded by k * blocks
    best = W.partitionBy("query_id").orderBy(F.desc("score"), F.desc("far"), "vec_id")
    return found.withColumn("rank", F.row_number().over(best)).filter(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def op5_top_k(spark, sf_dir: str) -> DataFrame:
    """Queries are the rows whose vec_id is divisible by 20. Null, null-holding and non-finite vectors take no part; ties go to the smaller vec_id; an empty table gives no rows."""
    vectors = spark.read.parquet(f"{sf_dir}/embeddings.parquet").select("vec_id", "embedding")
    return top_k(vectors, F.col("vec_id") % 20 == 0, k=20)


SQL = """
with v as (
  select vec_id, list_transform(embedding, lambda x: floor(64.0::double * x::double)::bigint) as w from embeddings
  where vec_id is not null and embedding is not null and len(list_filter(embedding, lambda x: x is null or not isfinite(x))) = 0),
pairs as (
  select q.vec_id as query_id, c.vec_id, list_sum(list_transform(list_zip(q.w, c.w), lambda p: p[1] * p[2]))::bigint as score
  from v q join v c on q.vec_id <> c.vec_id where q.vec_id % 20 = 0),
ranked as (select *, row_number() over (partition by query_id order by score desc, vec_id)::int as rank from pairs)
select query_id, rank, vec_id, score from ranked where rank <= 20"""
