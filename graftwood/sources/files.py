"""Edge lists and forests in files, snapshots of rounds, and generators as a data source."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..schema import ForestResult, Graph

EDGES = "u long, v long, w long"


def read_edges(spark: SparkSession, path: str, format: str = "parquet", schema: str = EDGES, **options) -> DataFrame:
    """u, v, w from Parquet, ORC, CSV or JSON, or from text of three numbers a line. The schema is given, not inferred."""
    if format == "text":
        parts = F.split(F.trim("value"), r"\s+")
        names = [c.split() for c in schema.split(", ")]
        rows = spark.read.text(path).filter(F.trim("value") != "")
        return rows.select(*[F.get(parts, i).cast(kind).alias(name) for i, (name, kind) in enumerate(names)])
    return spark.read.schema(schema).options(**options).format(format).load(path)


def read_dimacs(spark: SparkSession, path: str) -> DataFrame:
    """u, v, w of lines `a u v w` or `e u v [w]`; other lines are comments and the problem line."""
    parts = F.split(F.trim("value"), r"\s+")
    rows = spark.read.text(path).filter(F.rlike("value", F.lit(r"^\s*[ae]\s")))
    return rows.select(F.get(parts, 1).cast("long").alias("u"), F.get(parts, 2).cast("long").alias("v"), F.coalesce(F.get(parts, 3).cast("long"), F.lit(1)).alias("w"))


def write_dimacs(edges: DataFrame, path: str) -> None:
    edges.select(F.concat_ws(" ", F.lit("a"), "u", "v", "w").alias("value")).write.text(path)


def write_forest(result: ForestResult, path: str, format: str = "parquet", by_component: bool = False, mode: str = "errorifexists") -> None:
    """The forest's edges, in folders by component where those are few."""
    rows = result.forest
    if by_component:
        rows = rows.join(result.component.select(F.col("id").alias("u"), "comp"), "u")
    writer = rows.write.mode(mode).format(format)
    (writer.partitionBy("comp") if by_component else writer).save(path)


def save_bucketed(g: Graph, table: str, buckets: int = 8) -> None:
    """Arcs bucketed and sorted by source: later joins on src read them without a shuffle."""
    arcs = g.edges.select(F.explode(F.array(F.struct(F.col("u").alias("src"), F.col("v").alias("dst")), F.struct(F.col("v").alias("src"), F.col("u").alias("dst")))).alias("d"), "w", "eid").select("d.src", "d.dst", "w", "eid")
    arcs.write.mode("overwrite").bucketBy(buckets, "src").sortBy("src").saveAsTable(table)


def checkpoint_round(edges: DataFrame, component: DataFrame, eids: DataFrame, path: str, i: int) -> None:
    """State after round i: what another application needs to go on. The mark is written last."""
    for name, df in (("edges", edges), ("component", component), ("eids", eids)):
        df.write.mode("overwrite").parquet(f"{path}/round={i}/{name}")
    df.sparkSession.createDataFrame([(i,)], "round int").write.mode("overwrite").json(f"{path}/round={i}/done")


def resume(spark: SparkSession, path: str) -> tuple[int, DataFrame, DataFrame, DataFrame] | None:
    """The last whole round: its number, edges, component, eids."""
    fs_path = spark._jvm.org.apache.hadoop.fs.Path(path)
    fs = fs_path.getFileSystem(spark._jsc.hadoopConfiguration())
    if not fs.exists(fs_path):
        return None
    rounds = [int(s.getPath().getName().split("=")[1]) for s in fs.listStatus(fs_path) if s.getPath().getName().startswith("round=")]
    whole = [i for i in rounds if fs.exists(spark._jvm.org.apache.hadoop.fs.Path(f"{path}/round={i}/done/_SUCCESS"))]
    if not whole:
        return None
    i = max(whole)
    return i, *(spark.read.parquet(f"{path}/round={i}/{name}") for name in ("edges", "component", "eids"))


def register(g: Graph, name: str) -> None:
    """Views name_vertices and name_edges."""
    g.vertices.createOrReplaceTempView(f"{name}_vertices")
    g.edges.createOrReplaceTempView(f"{name}_edges")


class Range(InputPartition):
    def __init__(self, lo: int, hi: int):
        self.lo, self.hi = lo, hi


class MeshReader(DataSourceReader):
    """Pairs of a mesh, a range of ids each task."""

    def __init__(self, options: dict):
        self.side = int(options.get("side", "10"))
        self.family = options.get("family", "mesh2d")
        self.parts = int(options.get("parts", "4"))

    def partitions(self) -> list[Range]:
        n = self.side ** (3 if self.family == "cube" else 2)
        return [Range(n * i // self.parts, n * (i + 1) // self.parts) for i in range(self.parts)]

    def read(self, partition: Range) -> Iterator[pa.RecordBatch]:
        import numpy as np

        at, s = np.arange(partition.lo, partition.hi), self.side
        pairs = [(at[at % s < s - 1], 1)]
        if self.family == "cube":
            pairs += [(at[at % (s * s) // s < s - 1], s), (at[at < s**3 - s * s], s * s)]
        else:
            pairs += [(at[at < s * s - s], s)]
        u = np.concatenate([a for a, _ in pairs])
        v = np.concatenate([a + step for a, step in pairs])
        yield pa.RecordBatch.from_arrays([pa.array(u), pa.array(v)], names=["u", "v"])


class GraphSource(DataSource):
    """spark.read.format('graphgen').option('family', 'mesh2d' or 'cube').option('side', n)."""

    @classmethod
    def name(cls) -> str:
        return "graphgen"

    def schema(self) -> str:
        return "u long, v long"

    def reader(self, schema) -> MeshReader:
        return MeshReader(self.options)


def register_source(spark: SparkSession) -> None:
    from pyspark import cloudpickle

    import graftwood.sources.files as here

    cloudpickle.register_pickle_by_value(here)
    spark.dataSource.register(GraphSource)
