"""Work folder, written steps, run reports."""

from __future__ import annotations

import atexit
import os
import tempfile
import time
import uuid
from dataclasses import dataclass, field
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

_LOCAL: dict[str, str] = {}


def work_dir(spark: SparkSession) -> str:
    """The shared folder of spark.checkpoint.dir; a temporary one only where that is unset and all tasks run in this process,
    as in tests: on a cluster every machine would write to a disk of its own."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        master = spark.sparkContext.master
        if master != "local" and not master.startswith("local["):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all machines share")
        base = _LOCAL.setdefault("dir", "file://" + tempfile.mkdtemp(prefix="icebergcube-cube-"))
    return base.rstrip("/")


def reach(spark: SparkSession) -> None:
    """Lets Python workers of a local session import this package from wherever the driver found it."""
    root, env = str(Path(__file__).resolve().parents[1]), spark.sparkContext.environment
    if root not in env.get("PYTHONPATH", "").split(os.pathsep):
        env["PYTHONPATH"] = os.pathsep.join(x for x in (root, env.get("PYTHONPATH", "")) if x)


def materialise(df: DataFrame, name: str) -> DataFrame:
    """Writes df to the shared folder and rereads it: cuts lineage, and a lost executor costs no recomputation."""
    path = new_path(df.sparkSession, name)
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out.work_path = path
    return out


def new_path(spark: SparkSession, name: str) -> str:
    """A path in the work folder that is deleted with the session at the latest."""
    path = f"{work_dir(spark)}/{name}-{uuid.uuid4().hex}"
    atexit.register(_remove, spark, path)
    return path


def _remove(spark: SparkSession, path: str) -> None:
    sc = spark.sparkContext
    if getattr(sc, "_jsc", None) is None or sc._jsc.sc().isStopped():
        return
    p = sc._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(sc._jsc.hadoopConfiguration()).delete(p, True)


def release(*steps: DataFrame) -> None:
    """Deletes what materialise wrote, once no later plan reads it."""
    for step in steps:
        _remove(step.sparkSession, step.work_path)


@dataclass
class RunReport:
    """Cells that a run tested and found live, generation by generation; what engines inside tasks visit is not counted."""

    method: str
    candidates: list[int] = field(default_factory=list)
    live: list[int] = field(default_factory=list)

    @property
    def visited(self) -> int:
        return sum(self.candidates)


@dataclass
class CubeResult:
    cells: DataFrame
    report: RunReport


def timed(run) -> tuple[float, DataFrame]:
    """Seconds to compute all rows of what `run()` returns, into a sink that keeps nothing."""
    began = time.time()
    df = run()
    df.write.format("noop").mode("overwrite").save()
    return time.time() - began, df
