"""Tables and edge lists in, edge lists and change logs out."""

from __future__ import annotations

import contextlib
import gc
import tempfile
import uuid

from pyspark import SparkContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

ARRIVALS = T.StructType([T.StructField(n, T.LongType()) for n in ("t", "src", "dst")])


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_edge_list(spark: SparkSession, path: str, kind: str = "parquet", **options) -> DataFrame:
    """Arrivals (t, src, dst) from parquet, csv or json, with the schema declared rather than inferred."""
    reader = spark.read.schema(ARRIVALS).options(**options)
    return {"parquet": reader.parquet, "csv": reader.csv, "json": reader.json}[kind](path)


def write_edge_list(arrivals: DataFrame, path: str, kind: str = "parquet", slices: int = 0) -> None:
    """Write arrivals; with `slices`, partitioned by ranges of t, so that intervals prune."""
    writer = arrivals.select("t", "src", "dst")
    if slices:
        writer = writer.withColumn("slice", F.floor(F.col("t") / slices)).write.partitionBy("slice")
    else:
        writer = writer.write
    {"parquet": writer.parquet, "csv": writer.csv, "json": writer.json}[kind](path)


def read_arrival_stream(spark: SparkSession, path: str, schema: T.StructType, files_per_trigger: int = 1) -> DataFrame:
    """A folder of parquet files as a stream."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def new_folder(spark: SparkSession) -> str:
    """A new folder below spark.checkpoint.dir.

    Where that is unset, a temporary one is set in local mode; on a cluster it is an error, as executors share no local folder.
    """
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.conf.get("spark.master", "local").startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        base = tempfile.mkdtemp(prefix="tristream-")
        spark.conf.set("spark.checkpoint.dir", base)
    return f"{base.rstrip('/')}/tristream/{uuid.uuid4().hex}"


def settled(df: DataFrame) -> DataFrame:
    """Write a result that several parts of a plan share to a new shared folder, and read it back."""
    driver_kept_small(df.sparkSession)
    path = new_folder(df.sparkSession)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def driver_given_back(spark: SparkSession) -> None:
    """Let go of what finished plans left on the driver: its heap stays as large as these made it otherwise."""
    gc.collect()  # of Python's handles first, which hold plans
    with heap_kept_close(spark.sparkContext):
        spark.sparkContext._jvm.System.gc()
    native_memory_given_back(spark.sparkContext)


@contextlib.contextmanager
def heap_kept_close(context: SparkContext):
    """Collections inside leave little of the driver's heap free; by itself the JVM keeps more than twice what is alive.

    The JVM's own bounds hold again afterwards; nothing changes where it or its collector has none.
    """
    options, before = None, []
    with contextlib.suppress(Exception):
        jvm = context._jvm
        options = jvm.java.lang.management.ManagementFactory.getPlatformMXBean(jvm.java.lang.Class.forName("com.sun.management.HotSpotDiagnosticMXBean"))
        for name, share in (("MinHeapFreeRatio", "10"), ("MaxHeapFreeRatio", "25")):
            was = options.getVMOption(name).getValue()
            options.setVMOption(name, share)
            before.append((name, was))
    try:
        yield
    finally:
        for name, was in reversed(before):
            options.setVMOption(name, was)


def native_memory_given_back(context: SparkContext) -> str | None:
    """Have the driver's JVM return what it allocated outside its heap and has freed, as the compilers of its code do; malloc keeps it otherwise.

    What the JVM says to that; None where it or its libc has no such command.
    """
    with contextlib.suppress(Exception):
        jvm = context._jvm
        server = jvm.java.lang.management.ManagementFactory.getPlatformMBeanServer()
        invoke = next(m for m in jvm.java.lang.Class.forName("javax.management.MBeanServer").getMethods() if m.getName() == "invoke")
        asked = context._gateway.new_array(jvm.java.lang.Object, 4)
        asked[0], asked[1] = jvm.javax.management.ObjectName("com.sun.management:type=DiagnosticCommand"), "systemTrimNativeHeap"
        return invoke.invoke(server, asked)
    return None


def driver_kept_small(spark: SparkSession) -> None:
    """Give back what finished plans left on the driver once its heap has grown to a third of its bound."""
    runtime = spark.sparkContext._jvm.java.lang.Runtime.getRuntime()
    if runtime.totalMemory() > runtime.maxMemory() // 3:
        driver_given_back(spark)


def settled_parts(parts: list[DataFrame]) -> DataFrame:
    """Write tables of the same columns one after another, and read them as one; a plan of all of them together may be too large for the driver."""
    path, spark = new_folder(parts[0].sparkSession), parts[0].sparkSession
    for df in parts:
        driver_given_back(spark)
        df.select(*parts[0].columns).write.mode("append").parquet(path)
    return spark.read.schema(parts[0].schema).parquet(path)


def run_to_nowhere(df: DataFrame) -> None:
    """Compute every row and keep none; for timing."""
    df.write.format("noop").mode("overwrite").save()
