"""Partitions for data beyond one task: dual projection, and a hybrid that hands fitting partitions to an engine in a task."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.state import State, finish
from ..plans.lattice import bit, full, masked, order_dims
from ..runtime import CubeResult, RunReport, materialise, release
from ..spec import BinSpec, IcebergSpec
from .generations import apex_cell, apex_frame, cell_keys, cell_match, passing, united
from .partition_wise import partition_wise
from .prefix_tree import build_tree, prefix_tree_cube


def dual_projection(df: DataFrame, spec: IcebergSpec, bins: BinSpec | None = None, low: float | None = None, order: tuple[str, ...] | None = None) -> CubeResult:
    """Round i holds every partition whose last dim is the i-th; reading it once yields the partitions of round i + 1.

    A row in partition F goes to F plus the next dim if F's cell is live, and to F with its last dim replaced
    by the next one: that needs only the rest of F to be live, so rows of dead last values stay until then.
    """
    dims, own = spec.dims, spec.relevant(df)
    state = State.over(own, spec, bins, low)
    base = materialise(state.summarise(own, list(dims)), "base")
    order = order or order_dims(base, dims)[0]
    found, good, alive = apex_cell(base, state)
    report = RunReport("dual_projection", [], [])
    out, spare = [apex_frame(base, found, good, state)], [base]
    rows = base.select(F.lit(full(dims) - bit(dims, order[0])).alias("gid"), *dims, *state.names)
    for i, d in enumerate(order if alive else ()):
        header = materialise(state.merge(rows.select("gid", *masked(dims, F.col("gid")), *state.names), ["gid", *dims]), f"header{i + 1}")
        out.append(passing(header, state))
        spare.append(header)
        n, m = header.agg(F.count(F.lit(1)), F.count_if(state.live)).first()
        report.candidates.append(n)
        report.live.append(m)
        if i + 1 == len(order):
            break
        here, there = bit(dims, d), bit(dims, order[i + 1])
        seen = rows.join(cell_keys(header.where(state.live), dims), cell_match(dims, F.col("gid")), "left").withColumn("up", F.col("kg").isNotNull())
        targets = F.array_compact(F.array(F.when(F.col("up"), F.col("gid") - there), F.col("gid") + here - there))
        rows = materialise(seen.select(F.explode(targets).alias("gid"), *dims, *state.names), f"round{i + 1}")
        spare.append(rows)
    cells = materialise(finish(united(out), spec), "cells")
    release(*spare)
    return CubeResult(cells, report)


def hybrid_cube(df: DataFrame, spec: IcebergSpec, bins: BinSpec | None = None, budget_rows: int = 20_000, how: str = "tree", order: tuple[str, ...] | None = None) -> CubeResult:
    """Projected until a partition fits `budget_rows`, then finished in one task: over a tree of merged nodes or over tuples.
    `order` as partitions refine; the tree lies the other way round."""
    if how == "tree":
        tree = None if order is None else build_tree(df, spec, bins, order=tuple(reversed(order)))
        return prefix_tree_cube(df, spec, bins, tree=tree, budget_rows=budget_rows)
    return partition_wise(df, spec, bins, order=order, budget_rows=budget_rows)


def dual_targets(dims: tuple[str, ...], order: tuple[str, ...], gid: int) -> list[int]:
    """Partitions that a live partition's rows are dealt to."""
    fixed = [i for i, d in enumerate(order) if not gid & bit(dims, d)]
    i = max(fixed)
    if i + 1 == len(order):
        return []
    return [gid - bit(dims, order[i + 1]), gid + bit(dims, order[i]) - bit(dims, order[i + 1])]
