"""Insert-only forests, windows, late rows, state by key, and joins of streams."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from ..operators.forests import msf_edge_list
from ..schema import as_graph


def as_event_time(df: DataFrame, column: str = "ts") -> DataFrame:
    """The column as a timestamp with a zone, which event time needs."""
    return df.withColumn(column, F.col(column).cast("timestamp"))


def stream_forest(edges: DataFrame, path: str, checkpoint: str, **options) -> StreamingQuery:
    """Keep the forest of all edges (u, v, w) so far at path/version=<batch>: the forest of the last one and the new batch.

    An edge out of the forest of a part of a graph is out of the whole graph's, so what is thrown away is never missed. A batch
    that runs again writes its own version again and reads the one before, so it may run any number of times.
    """

    def fold(batch: DataFrame, batch_id: int) -> None:
        spark = batch.sparkSession
        rows = batch.select("u", "v", "w")
        if batch_id > 0:
            rows = rows.unionByName(spark.read.parquet(f"{path}/version={batch_id - 1}").select("u", "v", "w"))
        msf_edge_list(as_graph(rows), **options).forest.select("u", "v", "w").write.mode("overwrite").parquet(f"{path}/version={batch_id}")

    return edges.writeStream.foreachBatch(fold).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def numbered(spark: SparkSession, path: str, name: str) -> list[int]:
    """Numbers of the folders name=<number> of path, ascending."""
    folder = spark._jvm.org.apache.hadoop.fs.Path(path)
    fs = folder.getFileSystem(spark._jsc.hadoopConfiguration())
    found = [s.getPath().getName() for s in fs.listStatus(folder)] if fs.exists(folder) else []
    return sorted(int(x.split("=")[1]) for x in found if x.startswith(f"{name}="))


def latest_forest(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(f"{path}/version={numbered(spark, path, 'version')[-1]}")


def tumbling(events: DataFrame, size: str = "1 day") -> DataFrame:
    return events.groupBy(F.window("ts", size).alias("win"), "event_type").agg(F.count("*").alias("n"))


def sliding(events: DataFrame, size: str = "2 days", step: str = "1 day") -> DataFrame:
    return events.groupBy(F.window("ts", size, step).alias("win")).agg(F.count("*").alias("n"))


def sessions(events: DataFrame, gap: str = "6 hours") -> DataFrame:
    return events.groupBy("user_id", F.session_window("ts", gap).alias("win")).agg(F.count("*").alias("n"))


def late_policy(events: DataFrame, delay: str = "1 day") -> DataFrame:
    """Rows later than delay behind the newest are dropped; the query's progress counts them."""
    return events.withWatermark("ts", delay)


def window_forest(events: DataFrame, size: str = "1 day") -> DataFrame:
    """win, n_edges, weight of the forest of each window's edges (ts, u, v, w)."""
    from ..functions.udfs import forest_weight

    return events.groupBy(F.window("ts", size).alias("win")).agg(forest_weight()("u", "v", "w").alias("weight"))


def stream_dedupe(events: DataFrame, key: str = "event_id", delay: str = "1 day") -> DataFrame:
    return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark([key])


def stream_lookup(events: DataFrame, static: DataFrame, on: str) -> DataFrame:
    return events.join(static, on, "left")


def stream_interval(left: DataFrame, right: DataFrame, key: str, within: str = "1 hour", delay: str = "1 day") -> DataFrame:
    """Pairs of rows of two streams of one key, the right one at most `within` after the left."""
    a = left.withWatermark("ts", delay).select(F.col(key).alias("a_key"), F.col("ts").alias("a_ts"), F.col("event_id").alias("a_id"))
    b = right.withWatermark("ts", delay).select(F.col(key).alias("b_key"), F.col("ts").alias("b_ts"), F.col("event_id").alias("b_id"))
    return a.join(b, (F.col("a_key") == F.col("b_key")) & (F.col("b_ts") > F.col("a_ts")) & (F.col("b_ts") <= F.col("a_ts") + F.expr(f"interval {within}")))


def keyed_forest(edges: DataFrame, key: str = "user_id") -> DataFrame:
    """key, n_edges, weight after each batch: a forest a key, held as state. edges: key, u, v, w."""
    from pyspark.sql.streaming.stateful_processor import StatefulProcessor, StatefulProcessorHandle

    class Forests(StatefulProcessor):
        def init(self, handle: StatefulProcessorHandle) -> None:
            self.held = handle.getMapState("edges", "u long, v long", "w long")

        def handleInputRows(self, k, rows: Iterator, timer) -> Iterator:
            import pandas as pd

            old = [(u, v, w) for (u, v), (w,) in self.held.iterator()]
            new = [tuple(map(int, r)) for frame in rows for r in frame[["u", "v", "w"]].itertuples(index=False)]
            kept, root = [], {}

            def find(x):
                while root.setdefault(x, x) != x:
                    x = root[x]
                return x

            for u, v, w in sorted(set(old + new), key=lambda e: (e[2], e[0], e[1])):
                a, b = find(u), find(v)
                if a != b:
                    root[max(a, b)] = min(a, b)
                    kept.append((u, v, w))
            for u, v, _ in set(old) - set(kept):
                self.held.removeKey((u, v))
            for u, v, w in kept:
                self.held.updateValue((u, v), (w,))
            yield pd.DataFrame({key: [k[0]], "n_edges": [len(kept)], "weight": [sum(w for _, _, w in kept)]})

        def close(self) -> None:
            pass

    return edges.groupBy(key).transformWithStateInPandas(Forests(), f"{key} long, n_edges long, weight long", "Update", "None")
