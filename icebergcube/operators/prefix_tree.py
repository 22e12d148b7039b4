"""Prefix-tree cubing: merged nodes instead of tuples, roll-ups from unpruned scopes, an always-passes mark."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.state import State, finish
from ..plans.lattice import bit, full, masked, order_dims
from ..runtime import CubeResult, RunReport, materialise, release
from ..spec import BinSpec, IcebergSpec
from .generations import BUDGET, apex_cell, apex_frame, in_tasks, passing, united, within


class Tree:
    """A tree as tables: a node is a path (d_1..d_depth) with its summary; dims ascend by cardinality from the root."""

    def __init__(self, leaf: DataFrame, dims: tuple[str, ...], state: State) -> None:
        self.leaf, self.dims, self.state = leaf, dims, state

    def level(self, depth: int) -> DataFrame:
        return self.state.merge(self.leaf, list(self.dims[:depth])) if depth else self.leaf.agg(*self.state.merged())

    def nodes(self) -> DataFrame:
        """(depth, nodes) without the root: one aggregate over all prefixes."""
        cells = self.leaf.rollup(*self.dims).agg(F.grouping_id().alias("g")).where(F.col("g") < full(self.dims))
        return cells.groupBy((F.lit(len(self.dims)) - F.bit_count("g")).cast("int").alias("depth")).agg(F.count(F.lit(1)).alias("nodes"))

    def header(self) -> DataFrame:
        """(dim_pos, value, n, s): the summary of each value of each dimension, values as text, s as money."""
        pairs = F.array(*[F.struct(F.lit(i + 1).alias("dim_pos"), F.col(d).cast("string").alias("value")) for i, d in enumerate(self.dims)])
        rows = self.leaf.select(F.explode(pairs).alias("p"), "n", "s").select("p.dim_pos", "p.value", "n", "s")
        return rows.groupBy("dim_pos", "value").agg(F.sum("n").alias("n"), F.sum("s").alias("s")).withColumn("s", self.state.spec.money(F.col("s")))


def build_tree(df: DataFrame, spec: IcebergSpec, bins: BinSpec | None = None, low: float | None = None, order: tuple[str, ...] | None = None) -> Tree:
    """One scan of the table, unless edges need the measure's range first; `order` is root to leaf, ascending cardinality
    by default, which the leaves tell."""
    own = spec.relevant(df)
    state = State.over(own, spec, bins, low)
    leaf = materialise(state.summarise(own, list(spec.dims)), "leaf")
    return Tree(leaf, tuple(order or order_dims(leaf, spec.dims, "card_asc")[0]), state)


def mark(df: DataFrame, state: State, on: bool) -> DataFrame:
    """Sets ok where the bound already passes: merging can only raise it, so ancestors pass too."""
    return df.withColumn("ok", F.coalesce(F.col("ok"), F.lit(False)) | F.coalesce(state.mark_test, F.lit(False))) if on else df


def lighter(df: DataFrame, state: State, on: bool) -> DataFrame:
    """Marked nodes carry only count and sum on."""
    return df.withColumns({b: F.when(~F.col("ok"), F.col(b)) for b in state.bin_names}) if on else df


def opened(frame: DataFrame, dims: tuple[str, ...], order: tuple[str, ...]) -> DataFrame:
    """Each node once per dim that its scope can fix (the i-th from the root, i up to room), without the levels below it."""
    turn = frame.withColumn("i", F.explode(F.sequence(F.lit(1), F.col("room"))))
    added = F.element_at(F.array(*[F.lit(bit(dims, d)) for d in order]), F.col("i"))
    turn = turn.withColumn("gid", F.col("gid") - added)
    keep = {d: F.when((F.col("gid").bitwiseAND(bit(dims, d)) == 0) | (F.lit(k + 1) < F.col("i")), F.col(d)) for k, d in enumerate(order)}
    rest = [c for c in frame.columns if c not in ("gid", "room", *dims)]
    return turn.select("gid", (F.col("i") - 1).alias("room"), *[keep[d].alias(d) for d in dims], *rest)


def prefix_tree_cube(df: DataFrame, spec: IcebergSpec, bins: BinSpec | None = None, low: float | None = None, mark_ok: bool = True, tree: Tree | None = None, budget_rows: int = BUDGET) -> CubeResult:
    """Scopes of one generation (sets F of fixed dims of one size) are one frame: gid, room (shallow levels left), dims, summary.

    Fixing d_i (i <= room) drops the levels below i, over all nodes of the scope, dead values included. Headers
    come from partial sums of those rows. Scopes of live header rows with up to `budget_rows` nodes are
    finished inside tasks; the nodes of larger ones are merged (roll-up and descent at once, so one exchange
    carries nodes in a generation) and make up the next frame. Every cell is reached once, deepest dim first.
    """
    tree = tree or build_tree(df, spec, bins, low)
    state, dims, order = tree.state, spec.dims, tree.dims
    on = mark_ok and state.marked and len(spec.conditions) == 1
    extra = ["ok"] if on else []
    agg = [*state.merged(), *([F.bool_or("ok").alias("ok")] if on else [])]
    live: Column = (F.col("ok") | state.live) if on else state.live
    found, good, alive = apex_cell(tree.leaf, state)
    report = RunReport("prefix_tree", [int(found is not None)], [int(alive)])
    out, spare = [apex_frame(tree.leaf, found, good, state)], []
    frame = mark(tree.leaf.withColumn("ok", F.lit(False)), state, on) if on else tree.leaf
    frame = lighter(frame.select(F.lit(full(dims)).alias("gid"), F.lit(len(order)).alias("room"), *dims, *state.names, *extra), state, on)
    shallow = F.col("gid").bitwiseAND(bit(dims, order[0])) == 0
    for g in range(len(order) if alive else 0):
        turn = opened(frame, dims, order)
        keyed = turn.select("gid", *masked(dims, F.col("gid")), *state.names, *extra)
        header = materialise(mark(keyed.groupBy("gid", *dims).agg(*agg, F.count(F.lit(1)).alias("nodes")), state, on), f"header{g + 1}")
        out.append(passing(header, state))
        spare.append(header)
        small, big = live & ~shallow & (F.col("nodes") <= budget_rows), live & ~shallow & (F.col("nodes") > budget_rows)
        n, m, inside, beyond = header.agg(F.count(F.lit(1)), F.count_if(live), F.count_if(small), F.count_if(big)).first()
        report.candidates.append(n)
        report.live.append(m)
        if inside and budget_rows and spec.null_measure == "drop":
            out.append(in_tasks(within(turn, header.where(small), dims), state, order[::-1], "tree"))
        elif inside:
            big, beyond = big | small, beyond + inside
        if not beyond:
            break
        nodes = within(turn, header.where(big), dims).groupBy("gid", "room", *dims).agg(*agg)
        frame = materialise(lighter(mark(nodes, state, on), state, on), f"scopes{g + 1}")
        spare.append(frame)
    cells = materialise(finish(united(out), spec), "cells")
    release(*spare)
    return CubeResult(cells, report)
