"""Exact means of the k best tuples from the k best of base cells; quotients over no cells."""

import pytest
from pyspark.sql import functions as F

from icebergcube import measures
from icebergcube.functions import exact
from icebergcube.operators.level_wise import Exact
from icebergcube.sources.datagen import synthetic
from icebergcube.spec import BinSpec, Cond, IcebergSpec
from icebergcube.workloads import bound_gap, ratio

DIMS = ("d1", "d2", "d3")


def brute(df, k, largest):
    """{(gid, values): (n, s, top)} over all cells, in cents."""
    cells = {}
    for r in df.collect():
        for gid in range(8):
            at = (gid, *[None if gid >> (2 - i) & 1 else r[d] for i, d in enumerate(DIMS)])
            cells.setdefault(at, []).append(round(float(r.price) * 100))
    best = {at: sorted(v, reverse=largest)[:k] for at, v in cells.items()}
    return {at: (len(v), sum(v), sum(best[at]) if len(v) >= k else None) for at, v in cells.items()}


@pytest.mark.parametrize("largest", [True, False])
def test_topk_orders_few_tuples(spark, largest, monkeypatch):
    """Nulls in a dim, ties and an outlier that puts all else into one range of values; no step orders more than k tuples
    of a cell and value of the dim that it rolls up."""
    df = synthetic(spark, 900, 3, 3, repeat_mode="none").withColumn("price", F.floor(F.col("price") / 20) * 20).withColumn("d2", F.when(F.col("d2") != 1, F.col("d2")))
    df = df.unionByName(df.limit(1).withColumn("price", F.lit(900_000_000.0).cast(df.schema["price"].dataType)))
    seen = []
    keep = exact.best_of

    def watched(rows, keys, *rest):
        seen.append((keys, rows.groupBy(*keys).agg(F.count(F.lit(1)).alias("x")).agg(F.max("x")).first()[0]))
        return keep(rows, keys, *rest)

    monkeypatch.setattr(exact, "best_of", watched)
    got = exact.topk_avg(df, IcebergSpec.avg(DIMS, "price", 1, 4), largest)
    assert {(r.gid, r.d1, r.d2, r.d3): (r.n, r.s, r.top) for r in got.collect()} == brute(df, 4, largest)
    assert len(seen) == 4 and all(x <= 4 * 3 for keys, x in seen[1:])


def test_level_wise_exact_base_is_small(spark):
    df = synthetic(spark, 3000, 3, 3, repeat_mode="none")
    spec = IcebergSpec.avg(DIMS, "price", 500, 5)
    base = Exact(spec).base(spec.relevant(df))
    assert base.count() <= 27 * 6 and base.agg(F.sum("n")).first()[0] == 3000


def test_counts_read_the_facts_once(spark):
    """Thresholds share one written projection of the facts."""
    seen = spark.sparkContext.accumulator(0)
    df = synthetic(spark, 400, 3, 3, repeat_mode="none").select(*DIMS, F.col("price").cast("double").alias("price"))

    def pass_on(batches):
        for b in batches:
            seen.add(b.num_rows)
            yield b

    got = measures.cell_counts(df.mapInArrow(pass_on, df.schema), IcebergSpec.avg(DIMS, "price", 1, 3), [100, 300, 500]).collect()
    assert len(got) == 3 and seen.value == 400


def test_quotients_over_no_cells(spark):
    df = spark.createDataFrame([(1, 0), (0, 0), (3, 2)], "a long, b long")
    got = [str(r[0]) for r in df.select(ratio("a", "b")).collect()]
    assert got == ["inf", "nan", "1.5"]
    dims = ("l_returnflag", "l_linestatus", "p_type", "o_orderpriority", "c_mktsegment")
    none = bound_gap(spark.createDataFrame([(*"abcde", 1.0)], [*dims, "price"])).first()
    assert str(none[0]) == str(none[1]) == "nan"


def test_topk_of_no_rows(spark):
    empty = spark.createDataFrame([], "d1 int, d2 int, d3 int, price double")
    assert exact.topk_avg(empty, IcebergSpec(DIMS, "price", (Cond("avg_le", 1),), 2), False).count() == 0


def test_counts_share_one_cube(spark, monkeypatch):
    """However many thresholds, the written facts are read twice: for base cells and for the tuples that can be their best."""
    seen, keep = spark.sparkContext.accumulator(0), measures.materialise

    def watched(df, name):
        def pass_on(batches):
            for b in batches:
                seen.add(b.num_rows)
                yield b

        step = keep(df, name)
        if name == "facts":
            path, step = step.work_path, step.mapInArrow(pass_on, step.schema)
            step.work_path = path
        return step

    monkeypatch.setattr(measures, "materialise", watched)
    df = synthetic(spark, 400, 3, 3, repeat_mode="none")
    assert measures.cell_counts(df, IcebergSpec.avg(DIMS, "price", 1, 3), [100, 300, 500, 700]).count() == 4
    assert seen.value == 800


@pytest.mark.parametrize("k,vs,bins,together", [(3, [100, 700, 500, 950], None, 512), (9, [400, 900.005], None, 2), (5, [0, -3, 600], None, 3), (4, [500, 800], BinSpec.relative(800).tightened(), 512), (1, [300, 900], None, 1)])
def test_counts_of_thresholds(spark, k, vs, bins, together, monkeypatch):
    """Nulls in a dim and in the measure, ties on edges of bins, values under zero; dims rolled up together, alone and in parts."""
    monkeypatch.setattr(exact, "TOGETHER", together)
    df = synthetic(spark, 500, 3, 4, repeat_mode="none").withColumn("price", F.floor(F.col("price") / 5) * 5 - 50).withColumn("d2", F.when(F.col("d2") != 1, F.col("d2")))
    df = df.withColumn("price", F.when(F.col("price") != 350, F.col("price"))).cache()
    spec, want = IcebergSpec.avg(DIMS, "price", 1, k), []
    for v in vs:
        own = IcebergSpec.avg(DIMS, "price", v, k)
        cells = measures.bound_cells(df, own, bins).agg(F.count(F.lit(1)), F.count_if("live"), F.count_if("good")).first()
        want.append((int(v), cells[0], exact.topk_by_rank(df, own).where(F.col("top") >= own.units(v) * k).count(), cells[1], cells[2]))
    got = measures.cell_counts(df, spec, vs, bins)
    assert got.columns == ["v", "all_cells", "live_exact", "live_binned", "good_cells"]
    assert sorted(map(tuple, got.collect())) == sorted(want)
    assert any(0 < w[2] < w[1] for w in want)
