"""SQL-visible functions: cell expansion, the binned bound, iceberg views."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import pandas_udf, udtf

from ..operators.prefix_tree import prefix_tree_cube
from ..runtime import reach
from ..spec import Cond, IcebergSpec


def topk_ub(counts: list[int], sums: list[float], edges: list[float], k: int) -> float | None:
    """Upper bound of the mean of the k largest from bins given high to low; None under k values in all."""
    left, total = k, 0.0
    for c, s, cap in zip(counts, sums, [None, *edges], strict=False):
        if c >= left:
            return s / c if cap is None else (total + cap * left) / k
        left, total = left - c, total + s
    return None


def topk_mean(m: pd.Series, k: pd.Series) -> float | None:
    """Mean of the k largest values of a group, NULL under k: as an aggregate function it gathers a group in one task."""
    n = int(k.iloc[0])
    return float(m.nlargest(n).mean()) if m.count() >= n else None


@udtf(returnType="gid int, key string")
class CellExpand:
    """A tuple of two dims as its four cells; the explode in level_wise is the fast way to the same."""

    def eval(self, a: str, b: str):
        for gid in range(4):
            yield gid, "|".join(x if x is not None else "" for x in ("*" if gid & 2 else a, "*" if gid & 1 else b))


def register(spark: SparkSession) -> None:
    reach(spark)
    spark.udf.register("topk_ub", topk_ub, "double")
    spark.udf.register("topk_mean", pandas_udf(topk_mean, "double"))
    spark.udtf.register("cell_expand", CellExpand)


KEYS = {"avg >=": "avg_ge", "avg <=": "avg_le", "sum >=": "sum_ge", "max >=": "max_ge", "max <=": "max_le", "min >=": "min_ge", "min <=": "min_le"}


def iceberg_view(spark: SparkSession, view: str, dims: list[str], measure: str, having: dict[str, float], k: int, name: str = "iceberg") -> DataFrame:
    """A pruned iceberg cube of a view, registered as a temp view: having maps 'avg >=' and the like to values."""
    spec = IcebergSpec(tuple(dims), measure, tuple(Cond(KEYS[c], v) for c, v in having.items()), k)
    cells = prefix_tree_cube(spark.table(view), spec).cells
    cells.createOrReplaceTempView(name)
    return cells
