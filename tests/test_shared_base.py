"""Base rows that partition-wise deals, and sweeps that read their facts once."""

import pytest
from pyspark.sql import functions as F

import icebergcube.operators.partition_wise as module
from icebergcube import workloads
from icebergcube.operators import background as bg
from icebergcube.sources.datagen import synthetic
from icebergcube.sources.facts import FACTS
from icebergcube.spec import IcebergSpec


def watched(df, seen):
    def pass_on(batches):
        for b in batches:
            seen.add(b.num_rows)
            yield b

    return df.mapInArrow(pass_on, df.schema)


def facts(spark, name, n):
    """n tuples of a fact's dims, as text, in eight base cells."""
    dims = FACTS[name].dims
    cols = [F.concat(F.lit(f"v{i}-"), (F.col("id") % 8 % (2 if i else 8)).cast("string")).alias(d) for i, d in enumerate(dims)]
    return spark.range(n).select(*cols, (F.lit(50000) + F.col("id") % 8 * 3000).cast("double").alias("price"))


def test_equal_tuples_are_dealt_once(spark, monkeypatch):
    df = synthetic(spark, 5000, 3, 3, repeat_mode="none")
    spec, moved, keep = IcebergSpec.avg(("d1", "d2", "d3"), "price", 400, 3), [], module.in_tasks

    def counted(rows, *rest):
        moved.append(rows.count())
        return keep(rows, *rest)

    monkeypatch.setattr(module, "in_tasks", counted)
    got = module.partition_wise(df, spec).cells
    assert sorted(map(str, got.collect())) == sorted(map(str, bg.cube_then_filter(df, spec).collect()))
    assert sum(moved) <= 27 * 3


@pytest.mark.parametrize("run,name", [(workloads.bins_cells, "W3"), (workloads.QUERIES["x13_cells_by_size"], "W5")])
def test_runs_without_cells_have_no_row(spark, run, name, monkeypatch):
    f = facts(spark, name, 16)
    if name == "W5":
        monkeypatch.setattr(workloads, "fact", lambda *_: f)
        assert run(spark, "").count() == 0
    else:
        assert run(f).count() == 0


@pytest.mark.parametrize("query,name,rows", [("x10_cells_by_bins", "W3", 8), ("x13_cells_by_size", "W5", 6), ("x07_cells_per_run", "W7", 10), ("x08_avg_sweep", "W7", 12)])
def test_sweeps_read_their_facts_once(spark, query, name, rows, monkeypatch):
    seen = spark.sparkContext.accumulator(0)
    f = facts(spark, name, 1600)
    monkeypatch.setattr(workloads, "fact", lambda *_: watched(f, seen))
    got = workloads.QUERIES[query](spark, "").collect()
    assert len(got) == rows and seen.value == 1600
    assert len({(r.method, *[r[c] for c in got[0].asDict() if c != "method"]) for r in got}) == rows
