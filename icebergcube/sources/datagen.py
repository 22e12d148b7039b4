"""Synthetic facts by rule: hashes of row numbers, so that any partitioning gives the same rows."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


def synthetic(spark: SparkSession, n: int, m: int = 10, card: int = 10, mmin: float = 0, mmax: float = 1000, repeat: int = 2000, seed: int = 1, repeat_mode: str = "distinct", dim_effect: float = 0.0, slices: int | None = None) -> DataFrame:
    """n rows of d1..dm (uniform over card values) and a measure in [mmin, mmax).

    repeat_mode, as the source leaves the factor undefined: 'distinct' draws each row from `repeat` distinct
    dimension rows, 'copies' gives each distinct row about `repeat` copies, 'none' ignores it. dim_effect is
    the share of the measure that d1 and d2 decide.
    """
    ids = spark.range(0, n, 1, slices or max(1, min(1000, n // 100_000)))
    h = lambda salt, *c: F.pmod(F.xxhash64(*c, F.lit(seed), F.lit(salt)), F.lit(1 << 30)) / float(1 << 30)
    pool = {"distinct": repeat, "copies": max(1, n // max(1, repeat))}.get(repeat_mode)
    row = F.col("id") if pool is None else F.floor(h("row", F.col("id")) * pool)
    dims = [F.floor(h(f"d{i}", row) * card).cast("int").alias(f"d{i}") for i in range(1, m + 1)]
    flat = ids.select("id", *dims)
    effect = h("effect", F.col("d1"), F.col("d2") if m > 1 else F.lit(0))
    share = F.lit(dim_effect) * effect + F.lit(1 - dim_effect) * h("m", F.col("id"))
    return flat.select(*[f"d{i}" for i in range(1, m + 1)], (F.lit(mmin) + share * (mmax - mmin)).cast("decimal(14,2)").alias("price"))


class SyntheticSource(DataSource):
    """spark.read.format('iceberg_synthetic').option('rows', n).load(): the simplest uniform facts as a Python source."""

    @classmethod
    def name(cls) -> str:
        return "iceberg_synthetic"

    def schema(self) -> str:
        m = int(self.options.get("dims", "3"))
        return ", ".join([*[f"d{i} int" for i in range(1, m + 1)], "price double"])

    def reader(self, schema):
        return SyntheticReader(self.options)


class SyntheticReader(DataSourceReader):
    def __init__(self, options) -> None:
        self.rows, self.dims, self.card = int(options.get("rows", "1000")), int(options.get("dims", "3")), int(options.get("card", "10"))
        self.parts = int(options.get("partitions", "4"))

    def partitions(self):
        return [InputPartition(k) for k in range(self.parts)]

    def read(self, partition):
        for r in range(partition.value, self.rows, self.parts):
            x = (r * 2654435761 + 12345) & 0xFFFFFFFF
            yield (*[(x >> (3 * i)) % self.card for i in range(self.dims)], float(x % 100_000) / 100)
