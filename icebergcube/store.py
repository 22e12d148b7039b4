"""An iceberg cube computed once at low thresholds and served at higher ones."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators.prefix_tree import prefix_tree_cube
from .plans.lattice import full, gid_of
from .spec import IcebergSpec, money


class CubeStore:
    """Parquet cells, one folder per group-by (gid), and the parameters beside them."""

    def __init__(self, spark: SparkSession, path: str) -> None:
        self.spark, self.path = spark, path

    def build(self, df: DataFrame, spec: IcebergSpec) -> CubeStore:
        """Computes at (v, k) of the spec's avg_ge; writes to a path that must be new, so readers never see half a cube."""
        v = next(c.value for c in spec.conditions if c.kind == "avg_ge")
        cells = prefix_tree_cube(df, spec).cells
        exact = cells.withColumn("sum_exact", F.col("total").cast("decimal(24,2)"))
        exact.write.partitionBy("gid").parquet(f"{self.path}/cells")
        params = self.spark.createDataFrame([(json.dumps({"dims": spec.dims, "v": v, "k": spec.k}),)], "value string")
        params.coalesce(1).write.text(f"{self.path}/params")
        return self

    def params(self) -> dict:
        return json.loads(self.spark.read.text(f"{self.path}/params").first()[0])

    def answer(self, v: float, k: int, dims: tuple[str, ...] | None = None) -> DataFrame:
        """Cells at thresholds no lower than the stored ones; a subset of dims reads only its group-bys' folders."""
        p = self.params()
        if v < p["v"] or k < p["k"]:
            raise ValueError(f"stored at v={p['v']}, k={p['k']}: lower thresholds need the facts")
        own = tuple(p["dims"])
        cells = self.spark.read.parquet(f"{self.path}/cells")
        if dims is not None:
            free = [d for d in own if d not in dims]
            masks = [g for g in range(full(own) + 1) if all(g & (full(own) - gid_of(own, [d])) for d in free)]
            cells = cells.where(F.col("gid").isin(masks))
        cells = cells.where((F.col("cnt") >= k) & (F.col("sum_exact") >= F.lit(money(v)) * F.col("cnt")))
        return cells.select(*own, F.col("gid").cast("long").alias("gid"), "cnt", "total", "avg")
