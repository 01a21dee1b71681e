"""What every job needs from its session: shared scratch tables and the package on the executors."""

from __future__ import annotations

import atexit
import io
import os
import shutil
import tempfile
import uuid
import zipfile
from pathlib import Path

from py4j.protocol import Py4JError
from pyspark.sql import Column, DataFrame, Observation, SparkSession

_shipped: set[str] = set()


def ship_package(spark: SparkSession) -> None:
    """Give Python workers this package, once per application."""
    sc = spark.sparkContext
    if sc.applicationId in _shipped:
        return
    root = Path(__file__).resolve().parent
    buffer = io.BytesIO()
    with zipfile.ZipFile(buffer, "w", zipfile.ZIP_DEFLATED) as z:
        for p in sorted(root.rglob("*.py")):
            z.write(p, p.relative_to(root.parent).as_posix())
    folder = tempfile.mkdtemp(prefix="graftwood-")
    atexit.register(shutil.rmtree, folder, ignore_errors=True)
    target = os.path.join(folder, "graftwood_package.zip")
    Path(target).write_bytes(buffer.getvalue())
    sc.addPyFile(target)
    _shipped.add(sc.applicationId)


def scratch_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share. A local one is made only where the session names none and runs in this one process."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    sc = spark.sparkContext
    held = sc._jsc.sc().getCheckpointDir()
    if held.isDefined():
        return held.get().rstrip("/")
    if not sc.master.startswith("local") or sc.master.startswith("local-cluster"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    folder = "file://" + tempfile.mkdtemp(prefix="graftwood-shared-")
    sc.setCheckpointDir(folder)
    return sc._jsc.sc().getCheckpointDir().get().rstrip("/")


def scratch_path(spark: SparkSession, what: str) -> str:
    """A new path in the shared folder; what is written there goes when the application ends."""
    path = f"{scratch_dir(spark)}/{what}-{uuid.uuid4().hex}"
    held = spark._jvm.org.apache.hadoop.fs.Path(path)
    held.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(held)
    return path


#: Bytes of heap that the driver's JVM may hold before it is asked to give back what it doesn't use.
HEAP_HELD = 256 << 20


def relieve_driver(spark: SparkSession, held: int = HEAP_HELD) -> bool:
    """Give memory that the driver no longer uses back to the system, if its heap has grown beyond held: plans of many steps leave garbage there, and free native memory."""
    jvm = spark._jvm
    if jvm.java.lang.Runtime.getRuntime().totalMemory() <= held:
        return False
    jvm.java.lang.System.gc()
    trim_native(spark)
    return True


def trim_native(spark: SparkSession) -> bool:
    """The JVM's own command for it; JVMs without that go on as they are (False)."""
    jvm, new = spark._jvm, spark.sparkContext._gateway.new_array
    kind = jvm.java.lang.Class
    try:
        names = ("javax.management.ObjectName", "java.lang.String", "[Ljava.lang.Object;", "[Ljava.lang.String;")
        kinds = new(kind, len(names))
        for i, name in enumerate(names):
            kinds[i] = kind.forName(name)
        invoke = kind.forName("javax.management.MBeanServer").getMethod("invoke", kinds)
        options, given, signature = new(jvm.java.lang.String, 0), new(jvm.java.lang.Object, 1), new(jvm.java.lang.String, 1)
        given[0], signature[0] = options, names[3]
        values = new(jvm.java.lang.Object, 4)
        values[0], values[1], values[2], values[3] = jvm.javax.management.ObjectName("com.sun.management:type=DiagnosticCommand"), "systemTrimNativeHeap", given, signature
        invoke.invoke(jvm.java.lang.management.ManagementFactory.getPlatformMBeanServer(), values)
    except Py4JError:
        return False
    return True


def materialize(df: DataFrame, what: str = "step") -> DataFrame:
    """Cut the lineage: write the rows as a table in the shared folder and read them back."""
    spark = df.sparkSession
    relieve_driver(spark)
    path = scratch_path(spark, what)
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def materialize_counted(df: DataFrame, what: str, **measures: Column) -> tuple[DataFrame, dict]:
    """materialize, and measures (aggregates) of the rows, taken by the job that writes them."""
    seen = Observation()
    out = materialize(df.observe(seen, *[c.alias(k) for k, c in measures.items()]), what)
    return out, dict(seen.get)


def shuffle_width(spark: SparkSession) -> int:
    return max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
