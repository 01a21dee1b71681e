"""Components of any edge set, by alternating star steps: joins and minima only, nothing gathered by key."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import materialize


def components(edges: DataFrame, most_rounds: int = 64) -> DataFrame:
    """id, comp (the least id of its component) of every id that edges (u, v) name; nulls and loops name none.

    A round points every edge's larger end at the least neighbour of the smaller one and its smaller neighbours at
    their least one; it ends when all edges point at roots. A root of many members only sees minima and joins on
    a unique side, so that a large star isn't gathered in one task.
    """
    links = materialize(edges.select(F.greatest("u", "v").alias("hi"), F.least("u", "v").alias("lo")).filter("hi > lo").distinct(), "links")
    for _ in range(most_rounds):
        # large star: each id tells its larger neighbours the least id that it knows
        both = links.select(F.explode(F.array(F.struct(F.col("hi").alias("a"), F.col("lo").alias("b")), F.struct(F.col("lo").alias("a"), F.col("hi").alias("b")))).alias("e")).select("e.*")
        least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = both.filter("b > a").join(least, "a").select(F.col("b").alias("hi"), F.col("m").alias("lo")).filter("hi > lo").distinct()
        # small star: each id and its smaller neighbours point at the least of them
        low = large.groupBy("hi").agg(F.min("lo").alias("m"))
        small = large.join(low, "hi").select(F.explode(F.array(F.struct("hi", F.col("m").alias("lo")), F.struct(F.col("lo").alias("hi"), F.col("m").alias("lo")))).alias("e")).select("e.*").filter("hi > lo").distinct()
        after = materialize(small, "links")
        # stable once each id has one link, to a root; then the edge set no longer changes
        stars = after.groupBy("hi").agg(F.count("*").alias("n"), F.min("lo").alias("lo"))
        roots = after.select(F.col("lo").alias("root")).distinct()
        unsettled = stars.filter("n > 1").select("hi").union(stars.join(roots, F.col("hi") == F.col("root"), "left_semi").select("hi"))
        done = unsettled.isEmpty()
        links = after
        if done:
            break
    else:
        raise RuntimeError(f"components did not settle in {most_rounds} rounds")
    return links.select(F.col("hi").alias("id"), F.col("lo").alias("comp")).union(links.select(F.col("lo").alias("id"), F.col("lo").alias("comp")).distinct())
