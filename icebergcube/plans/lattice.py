"""The lattice of group-bys: masks, parents, processing orders. A set bit stands for a wildcard, dims[0] is the highest bit."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def bit(dims: tuple[str, ...], d: str) -> int:
    return 1 << (len(dims) - 1 - dims.index(d))


def full(dims) -> int:
    return (1 << len(dims)) - 1


def gid_of(dims: tuple[str, ...], fixed) -> int:
    return full(dims) - sum(bit(dims, d) for d in fixed)


def level_masks(dims: tuple[str, ...], level: int) -> list[int]:
    return [gid_of(dims, c) for c in combinations(dims, level)]


def parents(dims: tuple[str, ...], gid: int) -> list[int]:
    """Masks with one more wildcard."""
    return [gid | bit(dims, d) for d in dims if not gid & bit(dims, d)]


def ancestors(dims: tuple[str, ...], gid: int) -> list[int]:
    free = [bit(dims, d) for d in dims if not gid & bit(dims, d)]
    return [gid | sum(c) for r in range(1, len(free) + 1) for c in combinations(free, r)]


def masked(dims: tuple[str, ...], gid: Column) -> list[Column]:
    """Dimension columns with NULL where `gid` has the wildcard."""
    return [F.when(gid.bitwiseAND(bit(dims, d)) == 0, F.col(d)).alias(d) for d in dims]


def same_cell(a: str, b: str, dims: tuple[str, ...]) -> Column:
    """Equal cells of two aliases: equal masks, and equal values with NULL a value like any other."""
    out = F.col(f"{a}.gid") == F.col(f"{b}.gid")
    for d in dims:
        out = out & F.col(f"{a}.{d}").eqNullSafe(F.col(f"{b}.{d}"))
    return out


def processing_tree(m: int, kind: str = "single") -> list[tuple[str, int, int]]:
    """(cuboid, generation order, processing order) over letters a, b, c...; the first letter is the first dimension.

    single: depth first, a cuboid is generated when it is processed. dual: reading a partition on its last
    dimension generates the partition extended by the next one and the one in which the next replaces it.
    """
    names = "abcdefghijklmnopqrstuvwxyz"[:m]
    order: list[str] = []

    def depth_first(prefix: str, first: int) -> None:
        for i in range(first, m):
            order.append(prefix + names[i])
            depth_first(prefix + names[i], i + 1)

    depth_first("", 0)
    if kind == "single":
        return [(c, k + 1, k + 1) for k, c in enumerate(order)]
    made: list[str] = [names[0]] if m else []
    for c in order:
        i = names.index(c[-1])
        if i + 1 < m:
            for child in (c + names[i + 1], c[:-1] + names[i + 1]):
                if child not in made:
                    made.append(child)
    return [(c, made.index(c) + 1, k + 1) for k, c in enumerate(order)]


def tree_frame(spark: SparkSession, m: int, kind: str) -> DataFrame:
    return spark.createDataFrame(processing_tree(m, kind), "cuboid string, gen_order int, proc_order int")


def order_dims(df: DataFrame, dims: tuple[str, ...], how: str = "card_desc") -> tuple[tuple[str, ...], dict[str, int]]:
    """Dims by estimated cardinality (which only sets the cost), ties by name; one pass, one row to the driver."""
    row = df.agg(*[F.approx_count_distinct(d).alias(d) for d in dims]).first()
    card = {d: int(row[d]) for d in dims}
    sign = -1 if how == "card_desc" else 1
    return tuple(sorted(dims, key=lambda d: (sign * card[d], d))), card
