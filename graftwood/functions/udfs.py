"""Functions for SQL users: expressions by name, Arrow functions, and a table function for small graphs."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udtf

from ..session import ship_package
from .scalars import FIRST, PRIME, SQUARED


def register_sql(spark: SparkSession) -> None:
    """mix, forest_weight, vector_l2 (Arrow) and msf (table function) under these names in SQL."""
    ship_package(spark)
    body = f"(u * {FIRST[0]} + v * {FIRST[1]} + seed) % {PRIME}"
    for a, b in SQUARED:
        body = f"element_at(transform(array({body}), h -> (h * h + h * {a} + {b}) % {PRIME}), 1)"
    spark.sql(f"create or replace temporary function mix(u bigint, v bigint, seed bigint) returns bigint return {body}")
    spark.udf.register("forest_weight", forest_weight())
    spark.udf.register("vector_l2", vector_l2())
    spark.udtf.register("msf", table_function())


def vector_l2():
    @pandas_udf("double")
    def vector_l2(a: pd.Series, b: pd.Series) -> pd.Series:
        return pd.Series([float(np.sqrt(((np.asarray(x, float) - np.asarray(y, float)) ** 2).sum())) for x, y in zip(a, b, strict=True)])

    return vector_l2


def forest_weight():
    """Total weight of the forest of a group's edges (u, v, w)."""

    @pandas_udf("long")
    def forest_weight(u: pd.Series, v: pd.Series, w: pd.Series) -> int:
        from graftwood.baselines.solvers import solve

        frame = pd.DataFrame({"u": u.to_numpy(), "v": v.to_numpy(), "w": w.to_numpy()})
        frame["eid"] = np.arange(len(frame))
        return int(frame["w"].to_numpy()[solve(frame)].sum())

    return forest_weight


def table_function():
    """msf(TABLE(edges) WITH SINGLE PARTITION): the forest of rows (u, v, w), for small inputs."""

    @udtf(returnType="u: long, v: long, w: long")
    class Msf:
        def __init__(self):
            self.rows = []

        def eval(self, row):
            self.rows.append((row["u"], row["v"], row["w"]))

        def terminate(self):
            import pandas as pd
            from graftwood.baselines.solvers import solve

            if self.rows:
                frame = pd.DataFrame(sorted(self.rows), columns=["u", "v", "w"])
                frame["eid"] = range(len(frame))
                kept = set(solve(frame).tolist())
                for r in frame.itertuples(index=False):
                    if r.eid in kept:
                        yield int(r.u), int(r.v), int(r.w)

    return Msf
