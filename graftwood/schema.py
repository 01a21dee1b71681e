"""Graphs and forests as DataFrames, and the total order of edges."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .session import materialize

#: Edge ids take the low 19 decimal digits of a key.
KEY_STEP = 10**19


@dataclass
class Graph:
    """vertices: id; edges: eid, u, v, w (long), u < v, one row for each pair, eid ascending in (u, v)."""

    vertices: DataFrame
    edges: DataFrame


@dataclass
class ForestResult:
    """forest: eid, u, v, w; component: id, comp (least id); trace: one dict a round."""

    forest: DataFrame
    component: DataFrame
    trace: list[dict] = field(default_factory=list)


def key_step() -> Column:
    return F.lit(str(KEY_STEP)).cast("decimal(20,0)")


def key_part(key: Column) -> Column:
    """The weight of a packed key."""
    return F.floor(key / key_step()).cast("long")


def packed_key(w: str | Column = "w", eid: str | Column = "eid") -> Column:
    """weight * 10**19 + eid as DECIMAL(38,0): a total order of plain numbers, so minima stay hash aggregates."""
    w, eid = (F.col(x) if isinstance(x, str) else x for x in (w, eid))
    return (w.cast("decimal(19,0)") * key_step() + eid.cast("decimal(19,0)")).cast("decimal(38,0)")


def order_key(edges: DataFrame, mode: str = "packed") -> DataFrame:
    """edges with key. packed: integer weights. rank: any weights, by place in the order of (w, eid). struct: a small-data form."""
    if mode == "packed":
        return edges.withColumn("key", packed_key())
    if mode == "struct":
        return edges.withColumn("key", F.struct("w", "eid"))
    if mode == "rank":
        bad = edges.filter(F.col("w").isNull() | F.isnan(F.col("w").cast("double"))).limit(1)
        if not bad.isEmpty():
            raise ValueError("weights must be neither null nor NaN")
        return prefix_positions(edges, ["w", "eid"], "rank").withColumn("key", F.col("rank").cast("decimal(38,0)")).drop("rank")
    raise ValueError(mode)


#: Range parts up to which their first places are broadcast to the rows.
PARTS_HELD = 100_000


def prefix_positions(df: DataFrame, order: list[str], name: str) -> DataFrame:
    """df with the place of each row in order, from 0: range parts, the running sum of their counts, then rows within."""
    parts = max(1, int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    sorted_ = materialize(df.repartitionByRange(parts, *order).sortWithinPartitions(*order).withColumn("_at", F.monotonically_increasing_id()), "sorted")
    part = F.shiftright("_at", 33)
    counts = sorted_.groupBy(part.alias("_part")).agg(F.count("*").alias("n"))
    # one row a part
    before = F.coalesce(F.sum("n").over(W.orderBy("_part").rowsBetween(W.unboundedPreceding, -1)), F.lit(0).cast("long"))
    starts = counts.select("_part", before.alias("_start"))
    starts = F.broadcast(starts) if parts <= PARTS_HELD else starts
    place = F.col("_start") + F.col("_at").bitwiseAND(F.lit((1 << 33) - 1))
    return sorted_.withColumn("_part", part).join(starts, "_part").select(*df.columns, place.alias(name))


def as_graph(df: DataFrame, src: str = "u", dst: str = "v", weight: str = "w", vertices: DataFrame | None = None, weight_scale: int | None = None) -> Graph:
    """A graph of rows (src, dst, weight): loops go, of parallel edges the least stays. weight_scale: decimals kept of a double."""
    w = F.col(weight)
    if weight_scale is not None:
        w = F.round(w * 10**weight_scale).cast("long")
    rows = df.select(F.col(src).cast("long").alias("a"), F.col(dst).cast("long").alias("b"), w.alias("w"))
    broken = F.col("w").isNull() | F.col("a").isNull() | F.col("b").isNull()
    if dict(rows.dtypes)["w"] in ("double", "float"):
        broken = broken | F.isnan("w")
    checked = rows.select("a", "b", F.when(broken, F.raise_error(F.lit("null or NaN in an edge"))).otherwise(F.col("w")).alias("w"))
    canonical = checked.filter("a <> b").select(F.least("a", "b").alias("u"), F.greatest("a", "b").alias("v"), "w").groupBy("u", "v").agg(F.min("w").alias("w"))
    edges = prefix_positions(canonical, ["u", "v"], "eid").select("eid", "u", "v", "w")
    edges = materialize(edges, "edges")
    if vertices is None:
        vertices = edges.select(F.explode(F.array("u", "v")).alias("id")).distinct()
    return Graph(materialize(vertices.select(F.col(vertices.columns[0]).cast("long").alias("id")).distinct(), "vertices"), edges)


def directed(edges: DataFrame) -> DataFrame:
    """src, dst, key, eid: both directions in one pass over edges (eid, u, v, key)."""
    pair = lambda a, b: F.struct(F.col(a).alias("src"), F.col(b).alias("dst"))
    return edges.select(F.explode(F.array(pair("u", "v"), pair("v", "u"))).alias("d"), "key", "eid").select("d.src", "d.dst", "key", "eid")
