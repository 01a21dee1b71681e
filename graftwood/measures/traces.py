"""What a run tells: shrinkage, steps, ranks, speed-ups, exactness."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..baselines.solvers import timed
from ..schema import ForestResult, Graph
from ..session import ship_package

TRACE = "iteration int, n_live long, n_all long, two_m long, decrease long, pct_dec double, density double"


def shrink_table(spark: SparkSession, trace: list[dict]) -> DataFrame:
    """The rounds of a run, by row."""
    names = [c.split()[0] for c in TRACE.split(", ")]
    rows = [tuple(t.get(k) for k in names) for t in trace if t.get("two_m") is not None]
    return spark.createDataFrame([(r[0], r[1], r[2], r[3], r[4], r[5], None if r[6] is None else float(r[6])) for r in rows], TRACE)


def shrink_from_sizes(sizes: DataFrame) -> DataFrame:
    """The same from iteration, n and two_m alone."""
    before = F.lag("two_m").over(W.orderBy("iteration"))
    rows = sizes.select("iteration", "n", "two_m", (before - F.col("two_m")).alias("decrease"), F.round((before - F.col("two_m")) * 100.0 / before, 1).alias("pct_dec"), F.round(F.col("two_m") / 2.0 / F.col("n"), 1).alias("density"))
    return rows


def check_trace(trace: list[dict]) -> list[str]:
    """What breaks the bounds: live vertices at least halve from a round to the next, rounds are at most lg n + 1."""
    from math import log2

    rounds = [t for t in trace if t.get("two_m")]
    wrong = [f"round {b['iteration']}: {a['n_live']} to {b['n_live']} vertices" for a, b in zip(rounds, rounds[1:], strict=False) if 2 * b["n_live"] > a["n_live"]]
    if rounds and len(rounds) > log2(max(2, rounds[0]["n_live"])) + 1:
        wrong.append(f"{len(rounds)} rounds of {rounds[0]['n_live']} vertices")
    return wrong


def step_times(trace: list[dict]) -> dict[str, float]:
    """Seconds in pick, connect and compact over a run."""
    return {k: round(sum(t.get(f"{k}_s", 0.0) for t in trace), 3) for k in ("pick", "connect", "compact")}


def speedup(times: dict[str, float], best: float) -> dict[str, float]:
    return {k: round(best / t, 3) for k, t in times.items() if t > 0}


def sequential_seconds(edges: DataFrame) -> dict[str, float]:
    """Seconds of each sequential program on edges (eid, u, v, w), taken by one task that holds them."""
    ship_package(edges.sparkSession)

    schema = pa.schema([(c, pa.int64()) for c in ("eid", "u", "v", "w")])

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [pa.RecordBatch.from_arrays(b.columns, schema=schema) for b in batches]
        table = pa.Table.from_batches(held, schema)
        del held
        took = timed(table.to_pandas(split_blocks=True, self_destruct=True))
        yield pa.RecordBatch.from_pydict({"solver": list(took), "seconds": list(took.values())})

    rows = edges.select("eid", "u", "v", "w").coalesce(1).mapInArrow(work, "solver string, seconds double")
    return {r["solver"]: r["seconds"] for r in rows.collect()} or timed(schema.empty_table().to_pandas())  # without edges there is no task


def seq_rank(times: DataFrame) -> DataFrame:
    """input, solver, seconds, rank of sequential programs on each input."""
    return times.withColumn("rank", F.rank().over(W.partitionBy("input").orderBy("seconds")))


def verify_forest(g: Graph, result: ForestResult) -> DataFrame:
    """One row of counts, all zero for the right forest: edges of it not in the graph, cycles, components it leaves apart or joins wrongly, and lighter replacements."""
    from ..operators.applications import bottleneck_paths
    from ..operators.components import components

    missing = result.forest.join(g.edges, ["eid", "u", "v", "w"], "left_anti").count()
    n, m = g.vertices.count(), result.forest.count()
    spanned = g.vertices.join(components(result.forest.select("u", "v")), "id", "left").select("id", F.coalesce("comp", "id").alias("comp"))
    true = g.vertices.join(components(g.edges.select("u", "v")), "id", "left").select("id", F.coalesce("comp", "id").alias("comp"))
    trees = spanned.select("comp").distinct().count()
    cycles = m - (n - trees)
    apart = spanned.exceptAll(true).count() + result.component.exceptAll(true).count()
    others = g.edges.join(result.forest.select("eid"), "eid", "left_anti")
    lighter = bottleneck_paths(result, others.select("u", "v", "w")).filter("w < heaviest").count()
    return g.edges.sparkSession.createDataFrame([(missing, cycles, apart, lighter)], "missing long, cycles long, apart long, lighter long")


def spark_cost(spark: SparkSession, action: Callable[[], object]) -> dict[str, float]:
    """Jobs, stages, shuffle and spill bytes of an action, from the status store."""
    seen = {s.stageId() for s in _stages(spark)}
    action()
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty(10_000)
    new = [s for s in _stages(spark) if s.stageId() not in seen]
    return {"stages": len(new), "shuffle_write": sum(s.shuffleWriteBytes() for s in new), "shuffle_read": sum(s.shuffleReadBytes() for s in new), "spill": sum(s.diskBytesSpilled() for s in new)}


def _stages(spark: SparkSession) -> list:
    gateway, store = spark.sparkContext._gateway, spark.sparkContext._jsc.sc().statusStore()
    listed = store.stageList(None, False, False, gateway.new_array(gateway.jvm.double, 0), gateway.jvm.java.util.ArrayList())
    return [listed.apply(i) for i in range(listed.size())]
