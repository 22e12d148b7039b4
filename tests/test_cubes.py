"""Worked example, agreement of all methods, safety of bounds, edge cases."""

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from icebergcube import measures
from icebergcube.functions import exact
from icebergcube.functions.state import Rules, State
from icebergcube.operators import background as bg
from icebergcube.operators.dual_projection import dual_projection, hybrid_cube
from icebergcube.operators.generations import in_tasks
from icebergcube.operators.level_wise import level_candidates, level_wise
from icebergcube.operators.partition_wise import partition_wise
from icebergcube.operators.prefix_tree import build_tree, prefix_tree_cube
from icebergcube.plans import lattice
from icebergcube.sources.datagen import synthetic
from icebergcube.spec import BinSpec, Cond, IcebergSpec, UnprunableMeasure
from icebergcube.store import CubeStore
from icebergcube.workloads import sales

DIMS = ("mon", "city", "segment")
RUNS = {
    "level": lambda df, s: level_wise(df, s).cells,
    "level_exact": lambda df, s: level_wise(df, s, exact=True).cells,
    "partition": lambda df, s: partition_wise(df, s).cells,
    "partition_native": lambda df, s: partition_wise(df, s, budget_rows=0).cells,
    "tree": lambda df, s: prefix_tree_cube(df, s).cells,
    "tree_native": lambda df, s: prefix_tree_cube(df, s, budget_rows=0).cells,
    "tree_unmarked": lambda df, s: prefix_tree_cube(df, s, mark_ok=False, budget_rows=0).cells,
    "tree_tight": lambda df, s: prefix_tree_cube(df, s, BinSpec.relative(520).tightened(), budget_rows=20).cells,
    "dual": lambda df, s: dual_projection(df, s).cells,
    "hybrid_tree": lambda df, s: hybrid_cube(df, s, budget_rows=40).cells,
    "hybrid_partition": lambda df, s: hybrid_cube(df, s, budget_rows=40, how="partition").cells,
}


def rows(df):
    return sorted(map(str, df.collect()))


def test_worked_example(spark):
    spec = IcebergSpec.avg(DIMS, "price", 800, 2)
    assert bg.background_cube(sales(spark), spec).count() == 25
    r = level_wise(sales(spark), spec)
    assert r.report.candidates == [1, 9, 3, 1] and sum(r.report.live) == 8
    cells = {(x.mon, x.city, x.segment): (x.cnt, round(x.avg, 2)) for x in r.cells.collect()}
    assert cells == {
        (None, None, None): (5, 1197.0), ("Jan", None, None): (3, 988.33), (None, "Toronto", None): (3, 988.33), ("Jan", "Toronto", None): (3, 988.33),
        ("Jan", None, "Edu"): (2, 882.5), (None, "Toronto", "Edu"): (2, 882.5), ("Jan", "Toronto", "Edu"): (2, 882.5),
    }
    tree = build_tree(sales(spark), spec, order=("segment", "mon", "city"))
    assert sum(x.nodes for x in tree.nodes().collect()) == 11 and tree.leaf.count() == 4
    assert partition_wise(sales(spark), spec, order=("city", "mon", "segment"), budget_rows=0).report.visited == 17


@pytest.mark.parametrize("name", RUNS)
@pytest.mark.parametrize("v,k", [(0, 5), (520, 8)])
def test_methods_agree_on_nulls_and_duplicates(spark, name, v, k):
    df = synthetic(spark, 600, 4, 4, repeat=60, dim_effect=0.5).withColumn("d2", F.when(F.col("d2") != 1, F.col("d2")))
    spec = IcebergSpec.avg(("d1", "d2", "d3", "d4"), "price", v, k)
    assert rows(RUNS[name](df, spec)) == rows(bg.cube_then_filter(df, spec))


@pytest.mark.parametrize("name", RUNS)
def test_empty_and_single(spark, name):
    empty = sales(spark).where("false")
    assert RUNS[name](empty, IcebergSpec.avg(DIMS, "price", 1, 1)).count() == 0
    one = IcebergSpec.avg(("mon",), "price", 800, 1)
    assert rows(RUNS[name](sales(spark), one)) == rows(bg.cube_then_filter(sales(spark), one))


def test_duplicates_count_as_tuples(spark):
    """Two tuples in one base cell: its mean is 500, but its best tuple is 900."""
    df = spark.createDataFrame([("a", "x", 900.0), ("a", "x", 100.0), ("a", "y", 800.0)], "p string, q string, price double")
    got = exact.topk_avg(df, IcebergSpec.avg(("p", "q"), "price", 850, 2)).where("gid = 1").first()
    assert got.top == 170000  # cents


def test_bounds_are_safe_and_monotone(spark):
    df = synthetic(spark, 800, 3, 5, repeat=100, dim_effect=0.6)
    for v, bins in ((600, BinSpec.relative(600)), (600, BinSpec.single(600)), (0, BinSpec.relative(0, -10)), (700, BinSpec.graded(700, 4))):
        spec = IcebergSpec.avg(("d1", "d2", "d3"), "price", v, 6)
        cells = measures.bound_cells(df, spec, bins).cache()
        assert cells.where("good AND NOT live").count() == 0
        assert measures.dead_parents(cells, spec.dims).count() == 0
        live = {(r.gid, r.d1, r.d2, r.d3) for r in cells.where("live").collect()}
        truth = {(r.gid, r.d1, r.d2, r.d3) for r in exact.live_exact(df, spec, v).collect()}
        assert truth <= live
    assert rows(exact.topk_avg(df, spec).select("gid", "d1", "d2", "d3", "top")) == rows(exact.topk_by_rank(df, spec).select("gid", "d1", "d2", "d3", "top"))


def test_conditions_against_the_whole_cube(spark):
    df = synthetic(spark, 500, 3, 4, mmin=-500, mmax=500, repeat=80)
    for conds, k in (((Cond("sum_ge", 800),), 5), ((Cond("avg_le", -20),), 5), ((Cond("max_le", 100),), 2), ((Cond("min_ge", -100),), 2), ((Cond("psum_ge", 2000),), 1), ((Cond("avg_ge", 20), Cond("min_le", 0)), 4), ((Cond("avg_ge", 20, strict=True),), 1)):
        spec = IcebergSpec(("d1", "d2", "d3"), "price", conds, k)
        want = rows(bg.cube_then_filter(df, spec))
        assert rows(prefix_tree_cube(df, spec, budget_rows=15).cells) == want, conds
        assert rows(partition_wise(df, spec, budget_rows=60).cells) == want, conds


def test_rejections(spark):
    with pytest.raises(UnprunableMeasure):
        Cond("median_ge", 1)
    with pytest.raises(UnprunableMeasure):
        bg.holistic_cube(sales(spark), DIMS, "price", "median", 1, 1)
    with pytest.raises(ValueError):
        IcebergSpec.avg(("mon", "price"), "price", 1, 1).check(sales(spark))
    with pytest.raises(UnprunableMeasure):
        bg.rank_cube(sales(spark), IcebergSpec(DIMS, "price"), 3)
    with pytest.raises(ValueError):
        level_wise(sales(spark), IcebergSpec(DIMS, "price", (Cond("max_ge", 1),), 1), exact=True)


def test_null_measures(spark):
    df = spark.createDataFrame([("a", 10.0), ("a", None), ("b", None)], "p string, price double")
    drop = bg.cube_then_filter(df, IcebergSpec(("p",), "price", (Cond("avg_ge", 5),), 1))
    assert {(r.p, r.cnt) for r in drop.collect()} == {(None, 1), ("a", 1)}
    keep = prefix_tree_cube(df, IcebergSpec(("p",), "price", (Cond("avg_ge", 5),), 2, null_measure="count_star"))
    assert {(r.p, r.cnt, r.avg) for r in keep.cells.collect()} == {(None, 3, 10.0), ("a", 2, 10.0)}


def test_lattice():
    assert [c for c, _, _ in lattice.processing_tree(3)] == ["a", "ab", "abc", "ac", "b", "bc", "c"]
    assert len({c for c, _, _ in lattice.processing_tree(5, "dual")}) == 31
    assert measures.header_model([100] * 20) == 800_000
    assert [s for *_, s in measures.scan_model(3, "single")] == [3, 2, 1]


def test_store(spark, tmp_path):
    df = synthetic(spark, 500, 3, 4, repeat=80)
    spec = IcebergSpec.avg(("d1", "d2", "d3"), "price", 400, 3)
    store = CubeStore(spark, str(tmp_path / "cube")).build(df, spec)
    assert rows(store.answer(520, 6)) == rows(bg.cube_then_filter(df, IcebergSpec.avg(spec.dims, "price", 520, 6)))
    with pytest.raises(ValueError):
        store.answer(300, 6)


def test_plans_stay_native_and_scan_once(spark):
    df = synthetic(spark, 500, 3, 4, slices=3)
    state = State(IcebergSpec.avg(("d1", "d2", "d3"), "price", 500, 3))
    plan = bg.base_cells(df, state.spec, state)._jdf.queryExecution().executedPlan().toString()
    assert not any(x in plan for x in ("ArrowEval", "MapIn", "FlatMapGroups")) and plan.count("Exchange hashpartitioning") == 1


def test_thresholds_finer_than_cents(spark):
    """1000 / 3 cents and the like are compared exactly, not rounded."""
    df = spark.createDataFrame([("a", 3.33), ("a", 3.33), ("a", 3.34), ("b", 3.33)], "p string, price double")
    for v, strict, want in ((3.3333, False, {"a"}), (3.3334, False, set()), (3.333, True, {"a"}), (3.33, True, {"a"})):
        spec = IcebergSpec(("p",), "price", (Cond("avg_ge", v, strict),), 1)
        for run in (prefix_tree_cube, partition_wise):
            assert {r.p for r in run(df, spec).cells.where("gid = 0").collect()} == want


def test_upper_limits_prune(spark):
    """The bound of the k smallest loses nothing, has no dead parent and keeps fewer cells than the count alone."""
    df = synthetic(spark, 3000, 3, 6, repeat=200, dim_effect=0.8)
    for v in (150, 250):
        spec = IcebergSpec(("d1", "d2", "d3"), "price", (Cond("avg_le", v),), 8)
        cells = measures.bound_cells(df, spec).cache()
        n = cells.where("n >= 8").count()
        top = exact.topk_avg(df, spec, largest=False)
        best = top.where(F.col("top") <= v * 100 * 8).count()
        live = cells.where("live").count()
        assert cells.where("good AND NOT live").count() == 0 and measures.dead_parents(cells, spec.dims).count() == 0
        assert best <= live < n
    for name in ("avg_le", "avg_ge"):
        state = State.over(IcebergSpec(("d1",), "price").relevant(df.withColumn("price", F.col("price") - 500)), IcebergSpec(("d1",), "price", (Cond(name, 0),), 5))
        assert len([x for x in state.names if x[1:2] == "c"]) > 1  # the range is read, so even at zero there are bins


def test_candidates_of_both_forms(spark):
    """Candidates from cells alone, of which those that exist are what the row form counts."""
    df = synthetic(spark, 900, 4, 4, repeat=70, dim_effect=0.6)
    spec = IcebergSpec.avg(("d1", "d2", "d3", "d4"), "price", 560, 12)
    report = level_wise(df, spec).report
    cells = measures.bound_cells(df, spec).cache()
    fixed = F.lit(4) - F.bit_count("gid")
    assert report.live[:2] == [cells.where("live").where(fixed == j).count() for j in (0, 1)]
    for j in range(2, len(report.candidates)):
        made = level_candidates(cells.where("live").where(fixed == j - 1), spec.dims, j)
        assert made.count() == made.distinct().count()
        assert cells.select("gid", *spec.dims).intersect(made.select("gid", *spec.dims)).count() == report.candidates[j]


def test_tuples_move_once_a_dim(spark):
    """Partition-wise: all tuples that engines take come by one exchange, of at most one row per tuple and dim."""
    df = synthetic(spark, 4000, 5, 5, repeat_mode="none")
    dims = tuple(f"d{i}" for i in range(1, 6))
    spec = IcebergSpec.avg(dims, "price", 400, 3)
    made = []

    def watched(rows, *rest):
        made.append((rows.count(), in_tasks(rows, *rest)._jdf.queryExecution().executedPlan().toString()))
        return in_tasks(rows, *rest)

    import icebergcube.operators.partition_wise as module

    module.in_tasks = watched
    try:
        got = partition_wise(df, spec)
    finally:
        module.in_tasks = in_tasks
    assert rows(got.cells) == rows(bg.cube_then_filter(df, spec))
    ((moved, plan),) = made
    assert moved <= 4000 * 5 and plan.count("Exchange hashpartitioning(part") == 1 and len(got.report.candidates) == 2


def test_tree_generation_exchanges(spark):
    """A native generation of the tree: one exchange that carries nodes, one that carries partial sums of the header."""
    df = synthetic(spark, 4000, 4, 5, repeat_mode="none")
    import icebergcube.operators.prefix_tree as module

    plans = {}
    keep = module.materialise

    def watched(frame, name):
        plans[name] = frame._jdf.queryExecution().executedPlan().toString()
        return keep(frame, name)

    module.materialise = watched
    try:
        prefix_tree_cube(df, IcebergSpec.avg(("d1", "d2", "d3", "d4"), "price", 400, 3), budget_rows=0)
    finally:
        module.materialise = keep
    headers = [p for n, p in plans.items() if n.startswith("header")]
    scopes = [p for n, p in plans.items() if n.startswith("scopes")]
    assert len(headers) == 4 and all(p.count("Exchange hashpartitioning") == 1 for p in headers)
    assert len(scopes) == 3 and all(p.count("Exchange hashpartitioning") <= 1 + 2 * p.count("SortMergeJoin") for p in scopes)


def test_partitions_of_hot_and_null_values(spark):
    """A hot value beyond the budget is dealt by further dims; NULL in two dims of one type are cells of their own."""
    df = spark.createDataFrame([("x" if i % 10 else f"r{i}", None if i % 3 else "u", None if i % 4 else "u", i % 7, float(i % 50)) for i in range(2000)], "a string, b string, c2 string, d int, price double")
    spec = IcebergSpec.avg(("a", "b", "c2", "d"), "price", 20, 4)
    want = rows(bg.cube_then_filter(df, spec))
    for budget in (100, 700, 10_000):
        assert rows(partition_wise(df, spec, budget_rows=budget).cells) == want
        assert rows(prefix_tree_cube(df, spec, budget_rows=budget // 20).cells) == want


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(-500, 2000), min_size=1, max_size=30), st.integers(1, 8), st.integers(-300, 1500), st.booleans(), st.booleans())
def test_binned_bound_never_below_exact(values, k, v, tight, up):
    spec = IcebergSpec(("a",), "m", (Cond("avg_ge" if up else "avg_le", v),), k)
    bins = BinSpec.relative(v, -500).tightened() if up and tight else None
    rules = Rules(spec, bins, -500, 2000)
    env = {"m": np.array(values, float) * 100}
    fold = {"count": np.sum, "sum": np.sum, "max": np.max, "min": np.min}
    cell = {f.name: np.array([fold[f.how](f.numpy(env))]) for f in rules.fields}
    best = sorted(values, reverse=up)[:k]
    truth = len(best) == k and (sum(best) >= k * v if up else sum(best) <= k * v)
    assert not truth or bool(rules.live.numpy(cell)[0])
    passes = len(values) >= k and (sum(values) >= v * len(values) if up else sum(values) <= v * len(values))
    assert bool(rules.output.numpy(cell)[0]) == passes
