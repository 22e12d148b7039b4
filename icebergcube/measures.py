"""Cost and accuracy measures of the methods."""

from __future__ import annotations

import re
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .functions.exact import reaching
from .functions.state import State
from .operators.background import base_cells
from .operators.prefix_tree import Tree, build_tree
from .plans.lattice import parents
from .runtime import CubeResult, materialise, release
from .spec import BinSpec, Cond, IcebergSpec


def bound_cells(df: DataFrame, spec: IcebergSpec, bins: BinSpec | None = None, low: float | None = None) -> DataFrame:
    """Every cell with n, s and whether the binned bound keeps it live."""
    state = State(spec, bins, low)
    cells = base_cells(df, spec, state).cube(*spec.dims).agg(F.grouping_id().alias("gid"), *state.merged())
    return cells.withColumn("live", state.live).withColumn("good", state.output).select("gid", *spec.dims, "n", "s", "live", "good")


def top_sum(cells: DataFrame, cap: Column | None = None) -> Column:
    """Sum of a cell's k largest tuples, of those under `cap` as of the cap."""
    kind = cells.schema["top"].dataType.elementType
    whole = kind if isinstance(kind, T.LongType) else T.DecimalType(38, 0)
    return F.aggregate("top", F.lit(0).cast(whole), lambda a, x: (a + (x if cap is None else F.greatest(x, cap.cast(kind)))).cast(whole))


def top_bound(cells: DataFrame, spec: IcebergSpec, v: float, bins: BinSpec) -> Column:
    """The binned live test of 'mean >= v' from the k largest tuples of a cell with k tuples.

    Bins above the one of the k-th largest hold none but tuples of the k largest, and the rest of these count as that bin's
    upper end (its largest value, if that is kept): so the bound is a sum of max(x, end). No bins are kept for k = 1.
    """
    edges, kth = [spec.units(e) for e in bins.edges], F.get("top", F.lit(spec.k - 1))
    if spec.k == 1:
        return kth >= spec.units(v)
    end = F.lit(edges[-1])
    for upper, e in reversed(list(zip(edges, edges[1:], strict=False))):
        end = F.when(kth >= e, F.lit(upper)).otherwise(end)
    cap = F.array_max(F.filter("top", lambda x: x < end)) if bins.tight else end
    return (kth >= edges[0]) | (top_sum(cells, cap) >= spec.units(v) * spec.k)


def cell_counts(df: DataFrame, spec: IcebergSpec, vs: list[float], bins: BinSpec | None = None) -> DataFrame:
    """v, all_cells, live_exact, live_binned, good_cells: one row per threshold of the mean; k is the spec's. One cube serves
    all thresholds; rows without a measure are left out."""
    whole = IcebergSpec(spec.dims, spec.measure, tuple(Cond("avg_ge", v) for v in vs), spec.k)
    facts = materialise(whole.relevant(df), "facts")  # the joins run once
    cells = reaching(facts, whole, [whole.units(v) for v in vs])
    n, reached, rows = F.col("n"), F.col("taken") >= spec.k, []
    for i, v in enumerate(vs):
        at = whole.units(v)
        tests = {"live_exact": reached | (top_sum(cells) >= at * spec.k), "live_binned": reached | top_bound(cells, whole, v, bins or BinSpec.relative(v)), "good_cells": F.col("s") >= n * F.lit(at)}
        rows.append(F.struct(F.lit(v).cast("int").alias("v"), *[F.count_if((n >= spec.k) & x).alias(name) for name, x in tests.items()]).alias(f"v{i}"))
    got = cells.agg(F.count(F.lit(1)).alias("all_cells"), *rows).select("all_cells", F.inline(F.array(*[f"v{i}" for i in range(len(vs))])))
    got = materialise(got.select("v", "all_cells", "live_exact", "live_binned", "good_cells"), "counts")
    release(facts, cells)
    return got


def bin_sweep(df: DataFrame, spec: IcebergSpec, v: float, counts: list[int], low: float = 0.0) -> DataFrame:
    """(bins, live): live cells for each number of bins."""
    rows = []
    for b in counts:
        st = State(spec, BinSpec.graded(v, b, low))
        cells = base_cells(df, spec, st).cube(*spec.dims).agg(F.grouping_id().alias("gid"), *st.merged())
        rows.append(cells.agg(F.lit(b).alias("bins"), F.count_if(st.live).alias("live")))
    return reduce(DataFrame.unionByName, rows)


def tree_size(df: DataFrame, dims: tuple[str, ...], measure: str = "price", order: tuple[str, ...] | None = None) -> DataFrame:
    """nodes (without the root), bound n*m+1, db_values n*(m+1), ratio nodes to db_values, and bytes at eight a value: a node
    holds a value, a leaf a summary (count, sum, five bins) too, a tuple its dims and measure."""
    spec = IcebergSpec(dims, measure)
    tree: Tree = build_tree(df, spec, order=order)
    n = tree.leaf.agg(F.sum("n").alias("tuples"), F.count(F.lit(1)).alias("leaves"))
    m = len(dims)
    return tree.nodes().agg(F.sum("nodes").alias("nodes")).crossJoin(n).select("nodes", (F.col("tuples") * m + 1).alias("bound"), (F.col("tuples") * (m + 1)).alias("db_values"), (F.col("nodes") / (F.col("tuples") * (m + 1))).alias("ratio"), (8 * (F.col("nodes") + 12 * F.col("leaves"))).alias("tree_bytes"), (8 * F.col("tuples") * (m + 1)).alias("db_bytes"))


def scan_model(m: int, kind: str) -> list[tuple[str, int, int]]:
    """(what, level, reads): single reads the table m times and a partition at level i m - i times; dual reads each once."""
    return [("database" if i == 0 else "partition", i, (m - i) if kind == "single" else 1) for i in range(m)]


def observed_scans(df: DataFrame, runs: dict) -> DataFrame:
    """(method, scans): how often each run reads the facts, counted in the plans that Spark executed: scan nodes over the
    folder to which the facts were written. `runs`: method -> function of the facts that leaves nothing uncomputed."""
    spark = df.sparkSession
    facts = materialise(df, "facts")
    name = facts.work_path.rsplit("/", 1)[1]
    store, bus = spark._jsparkSession.sharedState().statusStore(), spark.sparkContext._jsc.sc().listenerBus()
    rows = []
    for method, run in runs.items():
        bus.waitUntilEmpty()
        before = store.executionsCount()
        run(facts)
        bus.waitUntilEmpty()
        done = store.executionsList(int(before), int(store.executionsCount() - before))
        plans = [done.apply(i).physicalPlanDescription() for i in range(done.size())]
        # the plan in effect names each scan once in its tree and once, with its location, in its details
        rows.append((method, sum(len(re.findall(rf"Location: [^\n]*{name}", p)) for p in plans)))
    release(facts)
    return spark.createDataFrame(rows, "method string, scans int")


def header_model(cards: list[int], slot: int = 20) -> int:
    """Bytes of all header tables at most: dims squared times the largest cardinality times a slot."""
    return len(cards) ** 2 * max(cards) * slot


def dual_space_model(card_second: int, first_pages: int, second_pages: int) -> tuple[int, int]:
    """(memory slots, projected pages) while a partition is projected on the second dim in two ways."""
    return 2 * card_second, first_pages + second_pages


def visited(spark: SparkSession, results: list[CubeResult]) -> DataFrame:
    return spark.createDataFrame([(r.report.method, g, c, lv) for r in results for g, (c, lv) in enumerate(zip(r.report.candidates, r.report.live, strict=True))], "method string, generation int, candidates long, live long")


def safety(cells: DataFrame, truth: DataFrame) -> DataFrame:
    """missing and extra cells against the whole cube: both must be 0."""
    return cells.sparkSession.createDataFrame([(truth.exceptAll(cells).count(), cells.exceptAll(truth).count())], "missing long, extra long")


def dead_parents(cells: DataFrame, dims: tuple[str, ...]) -> DataFrame:
    """Live cells that have a dead parent; an anti-monotonic bound has none. `cells` as bound_cells gives."""
    m = len(dims)
    ups = F.array(*[F.lit(0)])
    for g in range(1 << m):
        ups = F.when(F.col("gid") == g, F.array(*[F.lit(p) for p in parents(dims, g)]).cast("array<int>")).otherwise(ups)
    child = cells.where("live").withColumn("up", F.explode(ups)).where("gid <> up")
    keyed = child.select("up", *[F.when(F.col("up").bitwiseAND(1 << (m - 1 - i)) == 0, F.col(d)).alias(f"u_{d}") for i, d in enumerate(dims)])
    dead = cells.where("NOT live").select(F.col("gid").alias("dg"), *dims)
    match = reduce(lambda a, d: a & F.col(f"u_{d}").eqNullSafe(F.col(d)), dims, F.col("up") == F.col("dg"))
    return keyed.join(dead, match)


def per_cell(seconds: float, cells: int) -> float:
    """Run time per cell in the result."""
    return seconds / max(1, cells)


def speedup(partition_seconds: float, tree_seconds: float) -> float:
    return partition_seconds / max(1e-9, tree_seconds)
