"""What a forest is used for: clusters, bottleneck paths, dendrograms, differences."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..schema import ForestResult, Graph, key_part, packed_key, prefix_positions
from .components import components


def dendrogram(result: ForestResult) -> DataFrame:
    """step, u, v, w: the order in which groups join."""
    return prefix_positions(result.forest, ["w", "u", "v"], "step").select("step", "u", "v", "w")


def single_linkage(g: Graph, result: ForestResult, k: int) -> DataFrame:
    """id, cluster (least id) of the k clusters that single linkage makes: the forest less its heaviest edges. Components count as clusters."""
    trees = result.component.select("comp").distinct().count()
    cut = result.forest.orderBy(F.desc("w"), F.desc("u"), F.desc("v")).limit(max(0, k - trees)).select("eid")
    left = result.forest.join(cut, "eid", "left_anti")
    label = components(left.select("u", "v"))
    return g.vertices.join(label, "id", "left").select("id", F.coalesce("comp", "id").alias("cluster"))


def bottleneck_paths(result: ForestResult, pairs: DataFrame) -> DataFrame:
    """pairs with heaviest: the least possible heaviest weight of a path between their ends u and v, null across components."""
    from ..baselines.pruning import path_heaviest
    tree = result.forest.select("u", "v", packed_key().alias("key"))
    return path_heaviest(tree, pairs).withColumn("heaviest", key_part(F.col("heaviest")))


def max_spanning_forest(g: Graph, solve) -> ForestResult:
    """The heaviest forest: negated weights."""
    turned = Graph(g.vertices, g.edges.withColumn("w", -F.col("w")))
    result = solve(turned)
    return ForestResult(result.forest.withColumn("w", -F.col("w")), result.component, result.trace)


def forest_diff(a: DataFrame, b: DataFrame) -> DataFrame:
    """side, eid: edges in one forest alone."""
    return a.select("eid").exceptAll(b.select("eid")).select(F.lit("left").alias("side"), "eid").unionAll(b.select("eid").exceptAll(a.select("eid")).select(F.lit("right").alias("side"), "eid"))


def second_best(g: Graph, result: ForestResult) -> DataFrame:
    """eid, u, v, w, heaviest, extra: the non-forest edge whose exchange costs least, and what it adds."""
    others = g.edges.join(result.forest.select("eid"), "eid", "left_anti")
    return bottleneck_paths(result, others).withColumn("extra", F.col("w") - F.col("heaviest")).orderBy("extra", "w", "u", "v").limit(1).select("eid", "u", "v", "w", "heaviest", "extra")


def degree_profile(edges: DataFrame, short: int = 100) -> DataFrame:
    """lists, short_lists, share_short, longest: the lengths of adjacency lists."""
    degree = edges.select(F.explode(F.array("u", "v")).alias("id")).groupBy("id").agg(F.count("*").alias("d"))
    return degree.agg(F.count("*").alias("lists"), F.count_if(F.col("d") <= short).alias("short_lists"), F.round(F.count_if(F.col("d") <= short) / F.count("*"), 4).alias("share_short"), F.max("d").alias("longest"))


def component_summary(g: Graph, result: ForestResult) -> DataFrame:
    """comp, n_vertices, n_edges, weight, heaviest of each tree."""
    size = result.component.groupBy("comp").agg(F.count("*").alias("n_vertices"))
    edge = result.forest.join(result.component, F.col("u") == F.col("id")).groupBy("comp").agg(F.count("*").alias("n_edges"), F.sum("w").alias("weight"), F.max("w").alias("heaviest"))
    return size.join(edge, "comp", "left").select("comp", "n_vertices", F.coalesce("n_edges", F.lit(0)).alias("n_edges"), F.coalesce("weight", F.lit(0)).alias("weight"), "heaviest")


def heaviest_edges(result: ForestResult, k: int) -> DataFrame:
    """rank, u, v, w of the k heaviest forest edges."""
    top = result.forest.orderBy(F.desc("w"), "u", "v").limit(k)
    return top.withColumn("rank", F.row_number().over(W.orderBy(F.desc("w"), "u", "v"))).select("rank", "u", "v", "w")
