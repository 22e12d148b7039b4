"""What partition-wise and tree cubing share: partitions small enough for a task go to the engine inside it."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.state import State
from ..plans.lattice import bit, full, masked
from .local_engine import local_cells

#: Rows of one partition that a task may hold; larger partitions are split by a further dim.
BUDGET = 250_000


def cell_match(dims: tuple[str, ...], gid: Column, other: str = "kg") -> Column:
    """A row lies in a cell given as kg, k_<dim>: equal masks, equal values of the fixed dims, NULL a value like any other."""
    return reduce(lambda a, d: a & F.when(gid.bitwiseAND(bit(dims, d)) == 0, F.col(d)).eqNullSafe(F.col(f"k_{d}")), dims, gid == F.col(other))


def cell_keys(cells: DataFrame, dims: tuple[str, ...]) -> DataFrame:
    return cells.select(F.col("gid").alias("kg"), *[F.col(d).alias(f"k_{d}") for d in dims])


def within(rows: DataFrame, cells: DataFrame, dims: tuple[str, ...]) -> DataFrame:
    """Rows of these cells; the planner broadcasts the cells only where they are small, else both sides move by their key
    behind a runtime Bloom filter."""
    return rows.join(cell_keys(cells, dims), cell_match(dims, F.col("gid")), "left_semi")


def apex_cell(rows: DataFrame, state: State) -> tuple[dict | None, bool, bool]:
    """(summary, passes, live) of all rows; one row reaches the driver, no rows give none."""
    r = rows.agg(*(state.raw() if "n" not in rows.columns else state.merged())).first()
    if r is None or r["n"] is None:
        return None, False, False
    return test_apex(r.asDict(), state)


def test_apex(found: dict, state: State) -> tuple[dict | None, bool, bool]:
    if not found["n"]:
        return None, False, False
    env = {k: float("nan") if v is None else int(v) for k, v in found.items()}
    return found, bool(state.rules.output.numpy(env)), bool(state.rules.live.numpy(env))


def apex_frame(like: DataFrame, found: dict | None, passes: bool, state: State) -> DataFrame:
    """The apex as a frame of no row or one."""
    spark, dims = like.sparkSession, state.spec.dims
    own = [n for n in ("n", "s", "nn") if n in state.names]
    schema = T.StructType([*[T.StructField(d, like.schema[d].dataType) for d in dims], T.StructField("gid", T.LongType()), *[T.StructField(n, T.LongType()) for n in own]])
    rows = [(*[None] * len(dims), full(dims), *[None if found[n] is None else int(found[n]) for n in own])] if found and passes else []
    return spark.createDataFrame(rows, schema)


def passing(cells: DataFrame, state: State) -> DataFrame:
    """Cells that pass, in the columns that all parts of a result share."""
    own = [n for n in ("n", "s", "nn") if n in state.names]
    return cells.where(state.output).select(*state.spec.dims, F.col("gid").cast("long").alias("gid"), *[F.col(n).cast("long").alias(n) for n in own])


def in_tasks(rows: DataFrame, state: State, order: tuple[str, ...], how: str) -> DataFrame:
    """Passing proper descendants of the partitions that `rows` (gid, dims, summaries) make up.

    Each partition lies in one task, which takes many small ones at a time. A partition is addressed by a
    hash; should two share one, they share a batch, not a cell.
    """
    dims = state.spec.dims
    part = F.xxhash64("gid", *masked(dims, F.col("gid")))
    own = [*state.names, *(["ok"] if "ok" in rows.columns else [])]
    numbers = [F.col(c).cast("long").alias(c) for c in own]
    laid = rows.select("gid", part.alias("part"), *dims, *numbers).repartition("part").sortWithinPartitions("gid", "part")
    schema = T.StructType([*[T.StructField(d, rows.schema[d].dataType) for d in dims], *[T.StructField(c, T.LongType()) for c in ("gid", "n", "s")]])
    return laid.mapInArrow(local_cells(state.rules, dims, order, how), schema)


def united(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)
