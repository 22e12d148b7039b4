"""Shared pieces: work folder, materialised steps, skew-safe ranks, connected components."""

from __future__ import annotations

import atexit
import contextlib
import gc
import math
import os
import tempfile
import uuid
from pathlib import Path

from py4j.protocol import Py4JJavaError
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from .textnum import hand_back

_LOCAL: dict[str, str] = {}
#: With this setting of a session a query's shuffle files go when it ends, not when the driver next collects garbage.
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    reach(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def reach(spark: SparkSession) -> None:
    """Lets Python workers of a local session import this package from wherever the driver found it."""
    root, env = str(Path(__file__).resolve().parents[2]), spark.sparkContext.environment
    if root not in env.get("PYTHONPATH", "").split(os.pathsep):
        env["PYTHONPATH"] = os.pathsep.join(x for x in (root, env.get("PYTHONPATH", "")) if x)


def work_dir(spark: SparkSession) -> str:
    """The shared folder named by spark.checkpoint.dir; a temporary one only where that is unset and all tasks run in this
    process (tests): on a cluster every machine would write to a disk of its own."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        master = spark.sparkContext.master
        if master != "local" and not master.startswith("local["):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all machines share")
        if "dir" not in _LOCAL:
            _LOCAL["dir"] = "file://" + tempfile.mkdtemp(prefix="icebergcube-")
        base = _LOCAL["dir"]
    return base.rstrip("/")


def new_path(spark: SparkSession, name: str) -> str:
    path = f"{work_dir(spark)}/{name}-{uuid.uuid4().hex}"
    atexit.register(remove, spark, path)
    return path


def remove(spark: SparkSession, path: str) -> None:
    """Deletes a path of the work folder, on whatever file system it lies; a no-op once Spark is stopped."""
    sc = spark.sparkContext
    if getattr(sc, "_jsc", None) is None or sc._jsc.sc().isStopped():
        return
    p = sc._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(sc._jsc.hadoopConfiguration()).delete(p, True)


def unused(df: DataFrame, *names: str) -> list[str]:
    """`names`, each with underscores in front until no column of df has it (case aside)."""
    taken, out = {c.lower() for c in df.columns}, []
    for n in names:
        while n.lower() in taken:
            n = "_" + n
        taken.add(n.lower())
        out.append(n)
    return out


def column(name: str):
    """The column of exactly this name, dots and backticks included."""
    return F.col("`" + name.replace("`", "``") + "`")


def hand_back_driver(spark: SparkSession) -> None:
    """Returns memory that the driver has freed to the system: that of its Python and what planning and compiling many
    queries took outside the JVM's heap, which its allocator else keeps for good. A JVM without that command keeps it."""
    hand_back()
    jvm, array = spark.sparkContext._jvm, spark.sparkContext._gateway.new_array
    java, kinds = jvm.java.lang, ("javax.management.ObjectName", "java.lang.String", "[Ljava.lang.Object;", "[Ljava.lang.String;")
    types, given = array(java.Class, len(kinds)), array(java.Object, len(kinds))
    for k, kind in enumerate(kinds):
        types[k] = java.Class.forName(kind)
    given[0] = jvm.javax.management.ObjectName("com.sun.management:type=DiagnosticCommand")
    given[1], given[2], given[3] = "systemTrimNativeHeap", array(java.Object, 0), array(java.String, 0)
    call = java.Class.forName("javax.management.MBeanServerConnection").getMethod("invoke", types)  # the server's own class is not open
    with contextlib.suppress(Py4JJavaError):
        call.invoke(java.management.ManagementFactory.getPlatformMBeanServer(), given)


def materialise(df: DataFrame, name: str) -> DataFrame:
    """Writes df as Parquet to the shared folder and rereads it: cuts lineage and survives lost executors.

    The shuffle files of the write are deleted as it ends; what it reads of earlier steps lies in the shared folder. So
    that the driver's memory does not grow with the number of steps, it hands back what each has freed.
    """
    spark = df.sparkSession
    path = new_path(spark, name)
    before = spark.conf.get(CLEANUP, None)
    if spark.conf.isModifiable(CLEANUP):
        spark.conf.set(CLEANUP, "true")
    try:
        df.write.parquet(path)
    finally:
        if before is not None:
            spark.conf.set(CLEANUP, before)
    hand_back_driver(spark)
    out = spark.read.schema(df.schema).parquet(path)
    out.work_path = path
    return out


def release(*steps: DataFrame | str) -> None:
    """Deletes what materialise wrote (or a path) once no later plan reads it, lets Spark's cleaner drop the shuffle
    files of plans that nothing refers to any more, and hands back the driver's freed memory."""
    spark = SparkSession.active()
    for step in steps:
        path = step if isinstance(step, str) else getattr(step, "work_path", None)
        if path:
            remove(spark, path)
    gc.collect()
    spark.sparkContext._jvm.System.gc()
    hand_back_driver(spark)


def ranked(df: DataFrame, key: str, row_id: str, rows: int, out: str, first=None, per_bucket: int = 250_000) -> DataFrame:
    """Adds `out`: a gapless rank from 0 within `key`, with no task that holds a whole key.

    Rows are dealt into (key, bucket) cells by a hash of the unique `row_id`; cell counts give each
    cell's offset, and a window inside the cell gives the rest. `first` (an int column, 0 ranks
    before 1 and so on) orders ahead of the buckets. `rows` sets the number of buckets.
    """
    buckets = max(16, math.ceil(rows / per_bucket))
    head = F.lit(0) if first is None else first.cast("int")
    df = df.withColumn("_cell", head * buckets + F.pmod(F.xxhash64(F.col(row_id), F.lit(77)), F.lit(buckets)).cast("int"))
    cells = df.groupBy(key, "_cell").agg(F.count(F.lit(1)).alias("_n"))
    before = Window.partitionBy(key).orderBy("_cell").rowsBetween(Window.unboundedPreceding, -1)
    offsets = cells.select(F.col(key).alias("_key"), F.col("_cell").alias("_c"), F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_offset"))
    inside = Window.partitionBy(key, "_cell").orderBy(row_id)
    joined = df.join(offsets, F.col(key).eqNullSafe(F.col("_key")) & (F.col("_cell") == F.col("_c")))
    return joined.withColumn(out, F.col("_offset") + F.row_number().over(inside) - 1).drop("_cell", "_c", "_key", "_offset")


def connected_components(edges: DataFrame, name: str = "cc", max_rounds: int = 60) -> DataFrame:
    """(node, component) for every node of `edges(a, b)`; component is the smallest node reachable.

    Alternates large-star and small-star joins until nothing moves; every round is written to the
    shared folder. A hub's edges meet only in joins (which the adaptive planner splits) and in
    minimum aggregates (which combine before the shuffle); nothing is collected but two sums.
    """
    pairs = edges.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v").distinct()
    current = materialise(pairs, name)
    mark = None
    for _ in range(max_rounds):
        both = current.union(current.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("k"), F.least("u", "m").alias("m"))
        large = both.where("v > u").join(low, F.col("u") == F.col("k")).select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v")
        mins = large.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("k"), "m")
        small = large.join(mins, F.col("u") == F.col("k"))
        small = small.select(F.when(F.col("v") == F.col("m"), F.col("u")).otherwise(F.col("v")).alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        nxt = materialise(small, name)
        now = tuple(nxt.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())
        remove(current.sparkSession, current.work_path)
        current = nxt
        if now == mark:
            break
        mark = now
    else:
        raise RuntimeError("components did not settle")
    stars = current.select(F.col("u").alias("node"), F.col("v").alias("component"))
    return stars.union(stars.select(F.col("component").alias("node"), "component")).distinct()



def rows_schema(text: str) -> T.StructType:
    return T._parse_datatype_string(text)

