"""Partition-wise cubing: base rows are dealt by dimension prefixes, and dead partitions are not refined."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.state import State, finish
from ..plans.lattice import bit, full, masked
from ..runtime import CubeResult, RunReport, materialise, release
from ..spec import BinSpec, IcebergSpec
from .generations import BUDGET, apex_frame, in_tasks, passing, test_apex, united, within
from .prefix_tree import Tree


def extend(order: tuple[str, ...], dims: tuple[str, ...]):
    """gid -> gids with one further dimension fixed, one that comes later in the order than all fixed ones."""
    gid = F.col("gid")
    steps = []
    for i, d in enumerate(order):
        later = sum(bit(dims, x) for x in order[i:])
        # all of order[i:] must still be free: then d may be the next fixed dimension
        steps.append(F.when(gid.bitwiseAND(later) == later, gid - bit(dims, d)))
    return F.array_compact(F.array(*steps))


def dealt(rows: DataFrame, order: tuple[str, ...], dims: tuple[str, ...]) -> DataFrame:
    """Each row once per partition of the next generation, without the dims that partition can no longer use."""
    out = rows.withColumn("gid", F.explode(extend(order, dims)))
    gid, keep = F.col("gid"), []
    for d in dims:
        later = sum(bit(dims, x) for x in order[order.index(d) :])
        # still of use: fixed, or free with nothing fixed behind it
        use = (gid.bitwiseAND(bit(dims, d)) == 0) | (gid.bitwiseAND(later) == later)
        keep.append(F.when(use, F.col(d)).alias(d))
    return out.select("gid", *keep, *[c for c in rows.columns if c not in ("gid", *dims)])


def partition_wise(df: DataFrame, spec: IcebergSpec, bins: BinSpec | None = None, low: float | None = None, order: tuple[str, ...] | None = None, budget_rows: int = BUDGET, tree: Tree | None = None) -> CubeResult:
    """All partitions of one prefix length make up a generation. Their summaries need partial sums only; base rows move
    once to the tasks that refine them: by their leading dim, as long as no partition exceeds `budget_rows`, so at
    most once per dim. A larger live partition (a hot value) is dealt again by its next dim. 0 refines nothing inside tasks.

    Tuples that agree in all dims are summed up once, as they are read; rows are never merged on the way (that is the
    tree's trait). Stops when no partition is live. `order` sets the cost only: most values first, unless given; one pass
    over grouping sets counts them, and is the first header. `tree`: base rows that are at hand already (its leaves).
    """
    dims = spec.dims
    if tree is None:
        own = spec.relevant(df)
        state = State.over(own, spec, bins, low)
        base = materialise(state.summarise(own, list(dims)), "base")
        spare = [base]
    else:
        state, base, spare = tree.state, tree.leaf, []
    sets = [*[[F.col(d)] for d in dims], []]
    rowcount = F.count(F.lit(1)).alias("nodes")
    first = materialise(base.groupingSets(sets, *[F.col(d) for d in dims]).agg(F.grouping_id().cast("long").alias("gid"), *state.merged(), rowcount), "header1")
    card = {r["gid"]: r["count"] for r in first.groupBy("gid").count().collect()}  # a row per dim, and one
    order = order or tuple(sorted(dims, key=lambda d: (-card.get(full(dims) - bit(dims, d), 0), d)))
    apex = first.where(F.col("gid") == full(dims)).select(*state.names).first()
    found, good, alive = test_apex(apex.asDict(), state) if apex else (None, False, False)
    report = RunReport("partition_wise", [int(found is not None)], [int(alive)])
    out = [apex_frame(base, found, good, state)]
    spare.append(first)
    rows = base.select(F.lit(full(dims)).alias("gid"), *dims, *state.names)
    last = F.col("gid").bitwiseAND(bit(dims, order[-1])) == 0
    for g in range(len(dims) if alive else 0):
        turn = dealt(rows, order, dims)
        if g == 0:
            header = first.where(F.col("gid") != full(dims))
        else:
            keyed = turn.select("gid", *masked(dims, F.col("gid")), *state.names)
            header = materialise(keyed.groupBy("gid", *dims).agg(*state.merged(), rowcount), f"header{g + 1}")
            spare.append(header)
        out.append(passing(header, state))
        small, big = state.live & ~last & (F.col("nodes") <= budget_rows), state.live & ~last & (F.col("nodes") > budget_rows)
        n, m, inside, beyond = header.agg(F.count(F.lit(1)), F.count_if(state.live), F.count_if(small), F.count_if(big)).first()
        report.candidates.append(n)
        report.live.append(m)
        if inside and budget_rows and spec.null_measure == "drop":
            out.append(in_tasks(within(turn, header.where(small), dims), state, order, "partition"))
        elif inside:
            big, beyond = big | small, beyond + inside
        if not beyond:
            break
        rows = materialise(within(turn, header.where(big), dims), f"rows{g + 1}")
        spare.append(rows)
    cells = materialise(finish(united(out), spec), "cells")
    release(*spare)
    return CubeResult(cells, report)
