"""Streams run to their end over files of the given tables; the SQL is the batch answer."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import scratch_path
from ..sources import tables
from ..sources.tables import load
from ..streaming import streams
from . import kruskal_sql
from .registry import query


def split_by_day(spark: SparkSession, rows: DataFrame, parts: int = 3) -> DataFrame:
    """rows as a stream of files, in order of a slice column."""
    path = scratch_path(spark, "stream-in")
    for i in range(parts):
        rows.filter(F.col("slice") == i).drop("slice").coalesce(1).write.mode("append").parquet(path)
    return spark.readStream.schema(rows.drop("slice").schema).option("maxFilesPerTrigger", 1).parquet(path)


def events(spark, d) -> DataFrame:
    e = streams.as_event_time(load(spark, d, "events")).select("event_id", "ts", "user_id", "event_type")
    days = F.datediff("ts", F.lit("1970-01-01"))
    low = e.agg(F.min(days)).first()[0] or 0
    return split_by_day(spark, e.withColumn("slice", F.least(F.floor((days - low) / 10), F.lit(2))))


def finished(stream: DataFrame, mode: str) -> DataFrame:
    """Run a stream over all that there is; its final table, as files: nothing of it passes through the driver. State lies in RocksDB, so that keys don't fill the heap."""
    spark = stream.sparkSession
    path, shape = scratch_path(spark, "stream-out"), stream.schema

    def put(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={batch_id}")

    provider = "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(provider)
    spark.conf.set(provider, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        q = stream.writeStream.outputMode(mode).foreachBatch(put).option("checkpointLocation", scratch_path(spark, "stream-state")).trigger(availableNow=True).start()
        q.awaitTermination()
    finally:
        spark.conf.set(provider, before)
    batches = streams.numbered(spark, path, "batch")
    if not batches:
        return spark.createDataFrame([], shape)
    kept = [f"{path}/batch={i}" for i in (batches if mode == "append" else batches[-1:])]  # a complete table replaces the one before
    return spark.read.schema(shape).parquet(*kept)


@query("stream_tumbling", "select date_trunc('day', ts)::date as day, event_type, count(*)::bigint as n from events group by 1, 2")
def stream_tumbling(spark, d):
    return finished(streams.tumbling(events(spark, d)), "complete").select(F.col("win.start").cast("date").alias("day"), "event_type", "n")


@query("stream_sliding", "select (date_trunc('day', ts) - k * interval 1 day)::date as day, count(*)::bigint as n from events, (values (0), (1)) v(k) group by 1".replace("date_trunc('day', ts) - k * interval 1 day", "date_trunc('day', ts)::date - k::int"))
def stream_sliding(spark, d):
    """Windows of two days that begin every day; each row is in two."""
    return finished(streams.sliding(events(spark, d)), "complete").select(F.col("win.start").cast("date").alias("day"), "n")


@query("stream_sessions", """
with x as (select user_id, ts, case when ts - lag(ts) over (partition by user_id order by ts) < interval 6 hours then 0 else 1 end as fresh from events),
y as (select user_id, ts, sum(fresh) over (partition by user_id order by ts rows unbounded preceding) as s from x)
select user_id, count(*)::bigint as n from y group by user_id, s""")
def stream_sessions(spark, d):
    return finished(streams.sessions(events(spark, d)), "complete").select("user_id", "n")


@query("stream_dedupe", "select event_id from events")
def stream_dedupe(spark, d):
    e = events(spark, d)
    return finished(streams.stream_dedupe(e.unionAll(events(spark, d)), delay="400 days"), "append").select("event_id")


@query("stream_lookup", "select event_id, c_mktsegment from events left join customer on user_id = c_custkey")
def stream_lookup(spark, d):
    c = load(spark, d, "customer").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    return finished(streams.stream_lookup(events(spark, d), c, "user_id"), "append").select("event_id", "c_mktsegment")


@query("stream_interval", "select a.event_id as a_id, b.event_id as b_id from events a join events b on a.user_id = b.user_id and b.ts > a.ts and b.ts <= a.ts + interval 1 hour")
def stream_interval(spark, d):
    return finished(streams.stream_interval(events(spark, d), events(spark, d), "user_id", delay="400 days"), "append").select("a_id", "b_id")


@query("stream_forest", kruskal_sql.unrolled(tables.GRAPHS["order_part"][1]) + "select u, v, w from named join taken using (eid)")
def stream_forest(spark, d):
    return streamed_forest(spark, tables.order_part(spark, d))


def streamed_forest(spark: SparkSession, rows: DataFrame) -> DataFrame:
    """The forest after three batches is the forest of all."""
    rows = rows.withColumn("slice", F.pmod(F.xxhash64("u", "v", "w"), F.lit(3)))
    path = scratch_path(spark, "stream-forest")
    streams.stream_forest(split_by_day(spark, rows), path, scratch_path(spark, "stream-state")).awaitTermination()
    return streams.latest_forest(spark, path).select("u", "v", "w")


@query("stream_window_forest", "with x as (select event_id, user_id, value, date_trunc('day', ts)::date as day from events), y as (select day, user_id * 2 as u, event_id * 2 + 1 as v, round(value * 100)::bigint as w from x) select day, sum(w)::bigint as weight from y group by day")
def stream_window_forest(spark, d):
    """Each day's graph of users and their events is a forest already, so its weight is the sum."""
    e = streams.as_event_time(load(spark, d, "events")).select("ts", (F.col("user_id") * 2).alias("u"), (F.col("event_id") * 2 + 1).alias("v"), F.round(F.col("value") * 100).cast("long").alias("w"))
    from ..session import ship_package

    ship_package(spark)
    return streams.window_forest(e).select(F.col("win.start").cast("date").alias("day"), "weight")
