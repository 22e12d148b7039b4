"""Whole cubes and plain iceberg queries: the baselines that do not prune."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.state import State, finish
from ..spec import IcebergSpec, UnprunableMeasure


def background_cube(df: DataFrame, spec: IcebergSpec) -> DataFrame:
    """Every cell of every group-by, no threshold."""
    own = spec.relevant(df)
    aggs = [F.grouping_id().alias("gid"), F.count(F.lit(1)).alias("n"), F.sum("m").alias("s")]
    return finish(own.cube(*spec.dims).agg(*aggs), spec)


def cube_then_filter(df: DataFrame, spec: IcebergSpec) -> DataFrame:
    """The cube, then HAVING: Catalyst leaves the filter above the final aggregate, so nothing is pruned."""
    state = State(spec, prune=False)
    own = spec.relevant(df)
    return finish(own.cube(*spec.dims).agg(F.grouping_id().alias("gid"), *state.raw()).where(state.output), spec)


def iceberg_query(df: DataFrame, spec: IcebergSpec) -> DataFrame:
    """Only the group-by of all dims, filtered."""
    state = State(spec, prune=False)
    return finish(state.summarise(spec.relevant(df), list(spec.dims)).where(state.output).withColumn("gid", F.lit(0)), spec)


def base_cells(df: DataFrame, spec: IcebergSpec, state: State) -> DataFrame:
    """One scan, one shuffle: base cells that carry summaries of their tuples."""
    return state.summarise(spec.relevant(df), list(spec.dims))


def base_first_cube(df: DataFrame, spec: IcebergSpec) -> DataFrame:
    """The cube over base cells instead of tuples; worth it where base cells are few."""
    state = State(spec, prune=False)
    base = base_cells(df, spec, state)
    return finish(base.cube(*spec.dims).agg(F.grouping_id().alias("gid"), *state.merged()).where(state.output), spec)


HOLISTIC = {
    "median": lambda m: F.percentile(m, F.lit(0.5)),
    "stddev": lambda m: F.stddev_samp(m),
    "variance": lambda m: F.var_samp(m),
    "mode": lambda m: F.mode(m, True),  # of equally frequent values the smallest
}


def holistic_cube(df: DataFrame, dims: tuple[str, ...], measure: str, what: str, value: float, k: int, allow_unpruned: bool = False) -> DataFrame:
    """Cells whose median, mode, stddev or variance reaches `value`: no bound is known, so only a whole cube can tell."""
    if not allow_unpruned or what not in HOLISTIC:
        raise UnprunableMeasure(f"{what} has no anti-monotonic bound; allow_unpruned computes the whole cube")
    m = F.col(measure).cast("double")
    cells = df.where(m.isNotNull()).cube(*dims).agg(F.grouping_id().cast("long").alias("gid"), F.count(F.lit(1)).alias("cnt"), HOLISTIC[what](m).alias("value"))
    return cells.where((F.col("cnt") >= k) & (F.col("value") >= value))


def rank_cube(df: DataFrame, spec: IcebergSpec, most: int, allow_unpruned: bool = False) -> DataFrame:
    """Cells with count >= k whose mean is among the `most` highest of their group-by, ties included. A cell's rank says
    nothing about its descendants', so the whole cube is computed; of each group-by only the best cells are sorted."""
    if not allow_unpruned:
        raise UnprunableMeasure("rank has no anti-monotonic bound; allow_unpruned computes the whole cube")
    cells = base_first_cube(df, IcebergSpec(spec.dims, spec.measure, (), spec.k))
    order = Window.partitionBy("gid").orderBy(F.desc("avg"))
    return cells.withColumn("place", F.rank().over(order)).where(F.col("place") <= most)
