"""Method choice and cell operations: slice, dice, drill, ancestors and descendants."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.lattice import bit, full, order_dims
from ..runtime import CubeResult
from ..spec import BinSpec, IcebergSpec
from .background import base_first_cube
from .partition_wise import partition_wise
from .prefix_tree import prefix_tree_cube


def choose_method(rows: int, card: dict[str, int], spec: IcebergSpec, share_large: float) -> str:
    """Few possible cells: whole cube over base cells. Few large values (heavy pruning): partitions. Else the tree."""
    possible = reduce(lambda a, c: a * (c + 1), card.values(), 1)
    if possible <= rows / 4 and spec.k <= 1:
        return "base_first"
    return "partition_wise" if share_large < 0.02 else "prefix_tree"


def auto_cube(df: DataFrame, spec: IcebergSpec, bins: BinSpec | None = None) -> CubeResult:
    own = spec.relevant(df)
    _, card = order_dims(own, spec.dims)
    v = next((c.value for c in spec.conditions if c.kind == "avg_ge"), None)
    rows, large = own.agg(F.count(F.lit(1)), F.count_if(F.col("m") >= spec.units(v)) if v is not None else F.count(F.lit(1))).first()
    method = choose_method(rows, card, spec, large / max(1, rows))
    if method == "base_first":
        from ..runtime import RunReport

        return CubeResult(base_first_cube(df, spec), RunReport("base_first"))
    return (partition_wise if method == "partition_wise" else prefix_tree_cube)(df, spec, bins)


def slice_cells(cells: DataFrame, dims: tuple[str, ...], **fixed) -> DataFrame:
    """Cells in which each given dim has the given value."""
    return reduce(lambda c, kv: c.where((F.col("gid").bitwiseAND(bit(dims, kv[0])) == 0) & F.col(kv[0]).eqNullSafe(F.lit(kv[1]))), fixed.items(), cells)


def dice_cells(cells: DataFrame, dims: tuple[str, ...], d: str, values: list) -> DataFrame:
    return cells.where((F.col("gid").bitwiseAND(bit(dims, d)) == 0) & F.col(d).isin(values))


def descendants(cells: DataFrame, dims: tuple[str, ...], **fixed) -> DataFrame:
    """Proper descendants of the cell with these fixed values."""
    own = full(dims) - sum(bit(dims, d) for d in fixed)
    return slice_cells(cells, dims, **fixed).where(F.col("gid") != own)


def ancestors_of(cells: DataFrame, dims: tuple[str, ...], **fixed) -> DataFrame:
    """Proper ancestors: each dim is a wildcard or has the cell's value."""
    own = full(dims) - sum(bit(dims, d) for d in fixed)
    ok = F.col("gid").bitwiseAND(own) == own
    for d, v in fixed.items():
        ok = ok & ((F.col("gid").bitwiseAND(bit(dims, d)) != 0) | F.col(d).eqNullSafe(F.lit(v)))
    return cells.where(ok & (F.col("gid") != own))


def drill(cells: DataFrame, dims: tuple[str, ...], gid: int, d: str) -> tuple[DataFrame, DataFrame]:
    """(a group-by, the one with d fixed as well)."""
    return cells.where(F.col("gid") == gid), cells.where(F.col("gid") == gid - bit(dims, d))
