"""Level-wise cubing: a cell is counted only if all its parents are live."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.exact import base_tops
from ..functions.state import State, finish
from ..plans.lattice import bit, full, masked
from ..runtime import CubeResult, RunReport, materialise, release
from ..spec import BinSpec, IcebergSpec
from .background import base_cells
from .generations import apex_cell, apex_frame, passing, united, within


def extensions(alive: Column, dims: tuple[str, ...], level: int) -> Column:
    """Masks of `level` fixed dims all of whose parents are among a row's live masks: each live mask proposes itself with
    one more dim fixed, and a mask that is proposed `level` times has that many live parents, which are all."""
    bits = F.array(*[F.lit(bit(dims, d)) for d in dims])
    proposed = F.flatten(F.transform(alive, lambda g: F.transform(F.filter(bits, lambda b: g.bitwiseAND(b) != 0), lambda b: g - b)))
    return F.element_at(F.transform(F.array(F.sort_array(proposed)), lambda s: F.filter(s, lambda g, i: F.get(s, i + level - 1) == g)), 1)


def level_candidates(live: DataFrame, dims: tuple[str, ...], level: int) -> DataFrame:
    """Cells of `level` fixed dims by cells alone, without a look at the data: live cells of the level before are joined
    where they agree on all fixed dims but their last, then those with a dead parent go.

    The cells that exist among them are those that `extensions` counts; the others cover no tuple.
    """
    m, gid = len(dims), F.col("gid")
    if level == 1:
        raise ValueError("all cells of one fixed dim are candidates")
    # the last fixed dim has the lowest bit that is not set
    lowest = reduce(lambda a, i: F.when(gid.bitwiseAND(1 << i) == 0, F.lit(1 << i)).otherwise(a), reversed(range(m)), F.lit(0))
    cells = live.select("gid", *dims).withColumn("tail", lowest)
    prefix = cells.withColumn("head", gid + F.col("tail"))
    a, b = prefix.alias("a"), prefix.alias("b")
    match = (F.col("a.head") == F.col("b.head")) & (F.col("a.tail") > F.col("b.tail"))
    for d in dims:
        shared = F.col("a.head").bitwiseAND(bit(dims, d)) == 0
        both = [F.when(shared, F.col(f"{s}.{d}")) for s in "ab"]
        match = match & both[0].eqNullSafe(both[1])
    values = [F.when(F.col("a.gid").bitwiseAND(bit(dims, d)) == 0, F.col(f"a.{d}")).otherwise(F.when(F.col("b.tail") == bit(dims, d), F.col(f"b.{d}"))).alias(d) for d in dims]
    made = a.join(b, match).select((F.col("a.gid") - F.col("b.tail")).alias("gid"), *values)
    ups = F.filter(F.array(*[F.when(gid.bitwiseAND(bit(dims, d)) == 0, gid + bit(dims, d)) for d in dims]), lambda g: g.isNotNull())
    parents = made.withColumn("up", F.explode(ups))
    keyed = parents.select("gid", *[F.col(d) for d in dims], "up", *[F.when(F.col("up").bitwiseAND(bit(dims, d)) == 0, F.col(d)).alias(f"p_{d}") for d in dims])
    have = live.select(F.col("gid").alias("lg"), *[F.col(d).alias(f"l_{d}") for d in dims])
    known = reduce(lambda x, d: x & F.col(f"p_{d}").eqNullSafe(F.col(f"l_{d}")), dims, F.col("up") == F.col("lg"))
    return keyed.join(have, known, "left_semi").groupBy("gid", *dims).agg(F.count(F.lit(1)).alias("parents")).where(F.col("parents") == level).drop("parents")


class Exact:
    """Summaries of a level by value: the mean of the k largest tuples itself is tested instead of its bound."""

    def __init__(self, spec: IcebergSpec) -> None:
        (c,) = spec.conditions
        if c.kind != "avg_ge":
            raise ValueError("the exact test takes one avg_ge")
        self.spec, self.names = spec, ["m", "c", "n", "s"]
        self.live = (F.col("n") >= spec.k) & (F.col("top") >= spec.units(c.value) * spec.k)

    def base(self, own: DataFrame) -> DataFrame:
        """The k largest tuples of each base cell by value, and a row of it (c = 0) with the count and sum of all its tuples."""
        facts = materialise(own, "facts")
        cells, tops = base_tops(facts, self.spec.dims, self.spec.k)
        sums = cells.select(*self.spec.dims, F.lit(None).cast(own.schema["m"].dataType).alias("m"), F.lit(0).cast("long").alias("c"), "n", "s")
        whole = materialise(sums.unionByName(tops.withColumns({"n": F.lit(0).cast("long"), "s": F.lit(0).cast(cells.schema["s"].dataType)})), "base_tops")
        release(facts, cells, tops)
        return whole

    def merge(self, rows: DataFrame, keys: list[str]) -> DataFrame:
        """A running count over the cell's distinct values takes the k largest tuples."""
        values = rows.groupBy(*keys, "m").agg(*[F.sum(x).alias(x) for x in ("c", "n", "s")])
        order = Window.partitionBy(*keys).orderBy(F.col("m").desc())
        before = F.coalesce(F.sum("c").over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
        taken = F.greatest(F.lit(0), F.least(F.col("c"), F.lit(self.spec.k) - before))
        whole = values.withColumn("taken", taken).groupBy(*keys)
        return whole.agg(F.sum("n").alias("n"), F.sum("s").alias("s"), F.sum(F.col("m") * F.col("taken")).alias("top"))


def level_wise(df: DataFrame, spec: IcebergSpec, bins: BinSpec | None = None, low: float | None = None, exact: bool = False) -> CubeResult:
    """Levels from the apex down; stops when no cell is live or none is a candidate. Each level is one pass over base cells.

    A base row remembers under which masks its cells are live, so it is counted for a further mask only if
    all parents of that cell are live: nothing else is ever emitted. `exact` tests the mean of the k largest
    tuples themselves, over those of each base cell by value.
    """
    dims, own = spec.dims, spec.relevant(df)
    state = State.over(own, spec, bins, low)
    by = Exact(spec) if exact else state
    cells = by.base(own) if exact else base_cells(df, spec, state)
    base = materialise(cells.withColumn("rid", F.monotonically_increasing_id()), "base")
    if exact:
        release(cells)
        r = by.merge(base.withColumn("gid", F.lit(0)), ["gid"]).select("n", "s", by.live.alias("live")).first()
        found = None if r is None else {"n": r["n"], "s": r["s"]}
        good, alive = (False, False) if r is None else (bool(state.rules.output.numpy(found)), r["live"])
    else:
        found, good, alive = apex_cell(base.drop("rid"), state)
    report = RunReport("level_wise", [int(found is not None)], [int(alive)])
    out, spare = [apex_frame(base, found, good, state)], [base]
    rows = base.withColumn("alive", F.array(F.lit(full(dims))))
    for j in range(1, len(dims) + 1 if alive else 0):
        turn = rows.withColumn("gid", F.explode(extensions(F.col("alive"), dims, j)))
        keyed = turn.select("rid", "gid", *masked(dims, F.col("gid")), *by.names)
        level = materialise(by.merge(keyed.drop("rid"), ["gid", *dims]), f"level{j}")
        out.append(passing(level, state))
        spare.append(level)
        n, m = level.agg(F.count(F.lit(1)), F.count_if(by.live)).first()
        report.candidates.append(n)
        report.live.append(m)
        if not m or j == len(dims):
            break
        hits = within(keyed, level.where(by.live), dims).groupBy(F.col("rid").alias("r")).agg(F.collect_list("gid").alias("alive"))
        rows = materialise(base.join(hits, F.col("rid") == F.col("r")).drop("r"), f"rows{j}")
        spare.append(rows)
    cells = materialise(finish(united(out), spec), "cells")
    release(*spare)
    return CubeResult(cells, report)
