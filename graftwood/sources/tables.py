"""The given tables, and graphs made of their relations. Each graph has its SQL beside it, for comparison."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.scalars import mix_sql, weight
from ..schema import Graph, as_graph
from ..session import materialize


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def cents(column: str):
    return F.round(F.col(column) * 100).cast("long")


def bipartite(df: DataFrame, left: str, right: str, w) -> DataFrame:
    """u, v, w: the left key doubled, the right key doubled and one more."""
    return df.select((F.col(left) * 2).alias("u"), (F.col(right) * 2 + 1).alias("v"), w.alias("w"))


def part_supplier(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bipartite(load(spark, sf_dir, "lineitem"), "l_partkey", "l_suppkey", cents("l_extendedprice"))


def order_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bipartite(load(spark, sf_dir, "lineitem"), "l_orderkey", "l_partkey", cents("l_extendedprice"))


def cust_supplier(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey", "l_extendedprice")
    orders = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    return bipartite(lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")), "o_custkey", "l_suppkey", cents("l_extendedprice"))


def copurchase(spark: SparkSession, sf_dir: str) -> DataFrame:
    line = W.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_extendedprice")
    rows = load(spark, sf_dir, "lineitem").select(F.col("l_partkey").alias("u"), F.lead("l_partkey").over(line).alias("v"), cents("l_extendedprice").alias("w"))
    return rows.filter("v is not null")


def event_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    turn = W.partitionBy("user_id").orderBy("ts", "event_id")
    rows = load(spark, sf_dir, "events").select(F.col("event_id").alias("u"), F.lead("event_id").over(turn).alias("v"), cents("value").alias("w"))
    return rows.filter("v is not null")


def nation_region(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bipartite(load(spark, sf_dir, "nation"), "n_nationkey", "n_regionkey", F.col("n_nationkey").cast("long"))


def conversation_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = load(spark, sf_dir, "conversations").select("conv_id", (F.col("conv_id") * 1000 + F.col("turn")).alias("u"))
    rows = rows.withColumn("v", F.lead("u").over(W.partitionBy("conv_id").orderBy("u")))
    return rows.filter("v is not null").select("u", "v", weight(F.col("u"), F.col("v")).alias("w"))


def knn(vectors: DataFrame, k: int, dims: int | None = 2) -> DataFrame:
    """u, v, w (double, squared distance): each row's k nearest, ties by id. For a few thousand rows: all pairs are met, in blocks.

    vectors: id, x (array of double).
    """
    x = F.slice("x", 1, dims) if dims else F.col("x")
    rows = vectors.select("id", x.alias("x"))
    other = rows.select(F.col("id").alias("v"), F.col("x").alias("y"))
    d = F.aggregate(F.zip_with("x", "y", lambda a, b: (a - b) * (a - b)), F.lit(0.0), lambda s, z: s + z)
    pairs = rows.join(F.broadcast(other), F.col("id") != F.col("v")).select(F.col("id").alias("u"), "v", d.alias("w"))
    best = W.partitionBy("u").orderBy("w", "v")
    return pairs.withColumn("r", F.row_number().over(best)).filter(F.col("r") <= k).select("u", "v", "w")


def flat_knn(points: DataFrame, k: int) -> DataFrame:
    """u, v, w: the same of points (id, px, py) in two dimensions, at any number and with any number of them at one place.

    Of a place only the k + 1 least ids can be among a point's nearest. Where as many are, they are the nearest of all points there, at no
    distance; the other points search a grid over the box of the points.
    """
    broken = F.col("px").isNull() | F.col("py").isNull() | F.isnan("px") | F.isnan("py")
    points = points.select("id", *[F.when(broken, F.raise_error(F.lit("null or NaN in an edge"))).otherwise(F.col(c)).alias(c) for c in ("px", "py")])
    ranked = points.withColumn("r", F.row_number().over(W.partitionBy("px", "py").orderBy("id")))
    least = materialize(ranked.filter(F.col("r") <= k + 1), "points")
    full = materialize(least.filter(F.col("r") == k + 1).select("px", "py"), "places")
    own = least.select("id", F.lit(True).alias("held"))
    there = least.join(full, ["px", "py"]).select("px", "py", F.col("id").alias("v"), "r")
    crowded = points.join(there, ["px", "py"]).join(own, "id", "left").filter((F.col("id") != F.col("v")) & (F.col("held") | (F.col("r") <= k)))
    near = crowded.select(F.col("id").alias("u"), "v", F.lit(0.0).alias("w"))
    box = least.agg(F.count("*").alias("n"), F.max("px") - F.min("px"), F.max("py") - F.min("py")).first()
    if not box["n"]:
        return near
    extent = max(box[1], box[2]) or 1.0
    area = max(box[1] * box[2], extent * extent / box["n"])
    return near.unionByName(grid_knn(least.join(full, ["px", "py"], "left_anti").select("id", "px", "py"), k, cell_side(box["n"], k) * area**0.5, least.select("id", "px", "py"), extent))


def grid_knn(points: DataFrame, k: int, side: float, others: DataFrame | None = None, extent: float = 1.0) -> DataFrame:
    """u, v, w: the k nearest of points (id, px, py) by cells of a grid, widened for points whose k-th neighbour might lie further out.

    Only cells next to each other meet. A point whose k-th distance is beyond what its ring covers is searched again in a ring twice as wide. others: the points to choose from, by default the same; extent: the longer side of their box.
    """
    others = points if others is None else others
    found, left, reach = None, points, 1
    while True:
        cell = lambda c: F.floor(F.col(c) / side)
        home = left.select("id", "px", "py", F.explode(F.sequence(cell("px") - reach, cell("px") + reach)).alias("cx"), cell("py").alias("y0"))
        home = home.select("id", "px", "py", "cx", F.explode(F.sequence(F.col("y0") - reach, F.col("y0") + reach)).alias("cy"))
        there = others.select(F.col("id").alias("v"), F.col("px").alias("qx"), F.col("py").alias("qy"), cell("px").alias("cx"), cell("py").alias("cy"))
        met = home.join(there, ["cx", "cy"]).filter("id <> v").select("id", "v", ((F.col("px") - F.col("qx")) * (F.col("px") - F.col("qx")) + (F.col("py") - F.col("qy")) * (F.col("py") - F.col("qy"))).alias("w"))
        near = met.withColumn("r", F.row_number().over(W.partitionBy("id").orderBy("w", "v"))).filter(F.col("r") <= k)
        # within `reach` whole cells everything has been seen
        done = near.groupBy("id").agg(F.count("*").alias("n"), F.max("w").alias("far")).filter((F.col("n") == k) & (F.col("far") < (reach * side * (1 - 1e-9)) ** 2)).select("id")
        last = reach * side > 4 * extent  # all of a unit square, or of the box, has been seen, so points with fewer neighbours have no more
        good = near if last else near.join(done, "id", "left_semi")
        good = materialize(good.select(F.col("id").alias("u"), "v", "w"), "knn")
        found = good if found is None else found.unionByName(good)
        left = materialize(left.join(good.select(F.col("u").alias("id")).distinct(), "id", "left_anti"), "points")
        if last or left.isEmpty():
            return found
        reach *= 2


def cell_side(n: int, k: int) -> float:
    """Of a grid over n points spread over a unit square: a cell holds about 2 k / 3, so its ring covers most points' k nearest."""
    return (2 * k / 3 / max(n, 1)) ** 0.5


def geo6(spark: SparkSession, sf_dir: str) -> DataFrame:
    at = lambda i: F.get("embedding", F.lit(i)).cast("double")
    return flat_knn(load(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("id"), at(0).alias("px"), at(1).alias("py")), 6)


LINES = "select {u} as a, {v} as b, {w} as w from {t}"


def least_pairs(rows: str) -> str:
    return f"select least(a, b)::bigint as u, greatest(a, b)::bigint as v, min(w) as w from ({rows}) where a <> b group by 1, 2"


PRICE = "round(l_extendedprice * 100)::bigint"
GRAPHS: dict[str, tuple[Callable[[SparkSession, str], DataFrame], str]] = {
    "part_supplier": (part_supplier, least_pairs(f"select l_partkey * 2 as a, l_suppkey * 2 + 1 as b, {PRICE} as w from lineitem")),
    "order_part": (order_part, least_pairs(f"select l_orderkey * 2 as a, l_partkey * 2 + 1 as b, {PRICE} as w from lineitem")),
    "cust_supplier": (cust_supplier, least_pairs(f"select o_custkey * 2 as a, l_suppkey * 2 + 1 as b, {PRICE} as w from lineitem join orders on l_orderkey = o_orderkey")),
    "copurchase": (copurchase, least_pairs(f"select l_partkey as a, lead(l_partkey) over (partition by l_orderkey order by l_linenumber, l_partkey, l_extendedprice) as b, {PRICE} as w from lineitem")),
    "event_chain": (event_chain, least_pairs("select event_id as a, lead(event_id) over (partition by user_id order by ts, event_id) as b, round(value * 100)::bigint as w from events")),
    "nation_region": (nation_region, least_pairs("select n_nationkey * 2 as a, n_regionkey * 2 + 1 as b, n_nationkey::bigint as w from nation")),
    "conversation_chain": (conversation_chain, least_pairs(f"select a, b, {mix_sql('a', 'b', 42)}::bigint as w from (select conv_id * 1000 + turn as a, lead(conv_id * 1000 + turn) over (partition by conv_id order by turn) as b from conversations) where b is not null")),
    "geo6": (geo6, least_pairs("""
        select a, b, w from (
          select p.vec_id as a, q.vec_id as b, w, row_number() over (partition by p.vec_id order by w, q.vec_id) as r
          from embeddings p, embeddings q, lateral (select ((p.embedding[1]::double - q.embedding[1]::double) * (p.embedding[1]::double - q.embedding[1]::double)
            + (p.embedding[2]::double - q.embedding[2]::double) * (p.embedding[2]::double - q.embedding[2]::double)) as w)
          where p.vec_id <> q.vec_id) where r <= 6""")),
}


def graph(spark: SparkSession, sf_dir: str, name: str) -> Graph:
    rows = GRAPHS[name][0](spark, sf_dir)
    return as_graph(rows)
