"""Exact mean of the k largest (or smallest) tuples of each cell, in three forms."""

from __future__ import annotations

import math
from functools import reduce
from itertools import combinations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..plans.lattice import bit, order_dims
from ..runtime import materialise, release
from ..spec import IcebergSpec
from .state import State

#: Ranges of values in which tuples of a base cell are counted before any is sorted.
RANGES = 1024
#: Combinations of values whose tops a cell gathers at once.
TOGETHER = 512


def best_of(rows: DataFrame, keys: list[str], k: int, largest: bool) -> DataFrame:
    """Of rows (keys, m, c: so many tuples of value m) those that make up the k largest (smallest) tuples per key."""
    m = F.col("m")
    order = Window.partitionBy(*keys).orderBy(m.desc_nulls_last() if largest else m.asc_nulls_last())
    before = F.coalesce(F.sum("c").over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    return rows.withColumn("c", F.least(F.col("c"), F.lit(k) - before)).where("c > 0")


def base_tops(own: DataFrame, dims: tuple[str, ...], k: int, largest: bool = True) -> tuple[DataFrame, DataFrame]:
    """((dims, n, s), (dims, m, c)): all tuples of each base cell summed up, and its k largest (smallest) tuples by value.

    The k best of any cell are among the k best of its base cells, so these two tell every cell's. `own` (dims, m) is
    read three times: for the range of m, to count tuples by base cell and range of values, and for the tuples of those
    ranges that the k best reach into. Only these are ordered.
    """
    least, most = own.agg(F.min("m"), F.max("m")).first()
    width = float((int(most) - int(least)) // RANGES + 1) if least is not None else 1.0
    away = (F.lit(most).cast(own.schema["m"].dataType) - F.col("m")) if largest else (F.col("m") - F.lit(least).cast(own.schema["m"].dataType))
    at = F.coalesce(F.floor(away.cast("double") / F.lit(width)), F.lit(RANGES + 1)).cast("long")  # 0 holds the best, tuples without m come last
    ranges = own.groupBy(*dims, at.alias("at")).agg(F.count(F.lit(1)).alias("n"), F.sum("m").alias("s"))
    order = Window.partitionBy(*dims).orderBy("at")
    before = F.coalesce(F.sum("n").over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    cells = ranges.withColumn("reached", F.when(before < k, F.col("at"))).groupBy(*dims).agg(F.sum("n").alias("n"), F.sum("s").alias("s"), F.max("reached").alias("upto"))
    cells = materialise(cells, "sums")
    ends = cells.select(*[F.col(d).alias(f"k_{d}") for d in dims], "upto")
    near = own.withColumn("at", at).join(ends, reduce(lambda a, d: a & F.col(d).eqNullSafe(F.col(f"k_{d}")), dims, F.col("at") <= F.col("upto")))
    tops = materialise(best_of(near.groupBy(*dims, "m").agg(F.count(F.lit(1)).alias("c")), list(dims), k, largest), "tops")
    return cells, tops


def exploded(df: DataFrame, dims: tuple[str, ...]) -> DataFrame:
    """Tuples in all their cells, as (gid, dims, m), with equal tuples of a cell counted together: c."""
    base = df.groupBy(*dims, "m").agg(F.count(F.lit(1)).alias("c"))
    sets = [[d for i, d in enumerate(dims) if not g >> (len(dims) - 1 - i) & 1] for g in range(1 << len(dims))]
    return base.groupingSets([[*[F.col(d) for d in s], F.col("m")] for s in sets], *dims, "m").agg(F.grouping_id().alias("g"), F.sum("c").alias("c")).select(F.shiftright("g", 1).alias("gid"), *dims, "m", "c")


def topk_avg(df: DataFrame, spec: IcebergSpec, largest: bool = True) -> DataFrame:
    """(dims, gid, n, s, top in units): the k best tuples of base cells, rolled up by one dim after another, at most k of a
    cell going on to the next. NULL under k tuples."""
    dims = spec.dims
    own = spec.relevant(df)
    facts = own if hasattr(df, "work_path") else materialise(own, "facts")
    cells, tops = base_tops(facts, dims, spec.k, largest)
    rows = tops.select(F.lit(0).alias("gid"), *dims, "m", "c")
    for d in dims:
        turn = rows.withColumn("up", F.explode(F.array(F.lit(0), F.lit(bit(dims, d)))))
        turn = turn.select((F.col("gid") + F.col("up")).alias("gid"), *[F.when(F.col("up") == 0, F.col(d)).alias(d) if x == d else F.col(x) for x in dims], "m", "c")
        rows = best_of(turn, ["gid", *dims], spec.k, largest)
    sums = cells.cube(*dims).agg(F.grouping_id().cast("int").alias("gid"), F.sum("n").alias("n"), F.sum("s").alias("s"))
    none = F.lit(None)
    parts = sums.select("gid", *dims, "n", "s", none.cast(sums.schema["s"].dataType).alias("top"), none.cast("long").alias("taken"))
    parts = parts.unionByName(rows.select("gid", *dims, none.cast("long").alias("n"), none.cast(sums.schema["s"].dataType).alias("s"), (F.col("m") * F.col("c")).cast(sums.schema["s"].dataType).alias("top"), F.col("c").alias("taken")))
    got = parts.groupBy("gid", *dims).agg(*[F.sum(x).alias(x) for x in ("n", "s", "top", "taken")])
    got = materialise(got.withColumn("top", F.when(F.col("taken") >= spec.k, F.col("top"))).drop("taken"), "topk")
    release(cells, tops, *([facts] if facts is not own else []))
    return got


def reaching(facts: DataFrame, spec: IcebergSpec, vs: list[int]) -> DataFrame:
    """(gid, dims, summaries of the output test, taken, top): every cell with its number of tuples that reach max(vs) and its
    k largest tuples in descending order. These are NULL where k tuples reach max(vs), for there all means do.

    `facts` (dims, m) is read twice: for base cells, and for tuples from the largest of vs on that k tuples of their base cell
    reach. Then a row a cell is rolled up, a few dims at a time. Where k tuples of a cell reach max(vs), so do k of its
    ancestors, which need no tops of it.
    """
    dims, k, most, m = spec.dims, spec.k, max(vs), F.col("m")
    state = State(spec, prune=False)
    upto = [F.when(F.count_if(m >= v) >= k, F.lit(v).cast(facts.schema["m"].dataType)) for v in sorted(set(vs), reverse=True)]
    base = materialise(facts.groupBy(*dims).agg(*state.raw(), F.count_if(m >= most).alias("taken"), F.coalesce(*upto).alias("mn")), "base")
    ends = base.where(F.col("taken") < k).select(*[F.col(d).alias(f"k_{d}") for d in dims], "mn")
    same = reduce(lambda a, d: a & F.col(d).eqNullSafe(F.col(f"k_{d}")), dims, F.col("mn").isNull() | (m >= F.col("mn")))
    near = materialise(facts.where("m IS NOT NULL").join(ends, same).select(*dims, "m"), "near")
    sums, best = base_tops(near, dims, k)
    tops = best.groupBy(*dims).agg(F.flatten(F.collect_list(F.array_repeat("m", F.col("c").cast("int")))).alias("top"))
    rows = base.drop("mn").withColumn("top", F.lit(None).cast(tops.schema["top"].dataType))
    rows = rows.unionByName(tops.select(*dims, *[F.lit(0).cast(rows.schema[x].dataType).alias(x) for x in (*state.names, "taken")], "top")).withColumn("gid", F.lit(0))
    merged = [*state.merged(), F.sum("taken").alias("taken"), F.when(F.sum("taken") < k, F.slice(F.sort_array(F.flatten(F.collect_list("top")), asc=False), 1, k)).alias("top")]
    order, cards = order_dims(base, dims)
    steps: list[list[str]] = []
    for d in order:  # at most three dims at once, and no more than TOGETHER combinations of their values
        fits = steps and len(steps[-1]) < 3 and math.prod(cards[x] for x in (*steps[-1], d)) <= TOGETHER
        steps[-1].append(d) if fits else steps.append([d])
    for step in steps:
        ups = [sum(c) for r in range(len(step) + 1) for c in combinations([bit(dims, d) for d in step], r)]
        turn = rows.withColumn("up", F.explode(F.array(*map(F.lit, ups))))
        keys = [["gid", *dims]]
        if cards[step[0]] > TOGETHER:  # a dim by itself: no cell gathers the tops of so many values at once
            turn = turn.withColumn("part", F.when(F.col("up") > 0, F.pmod(F.hash(step[0]), F.lit(int(cards[step[0]] ** 0.5)))))
            keys.insert(0, ["part", *keys[0]])
        rows = turn.withColumns({"gid": F.col("gid") + F.col("up"), **{d: F.when(F.col("up").bitwiseAND(bit(dims, d)) == 0, F.col(d)) for d in step}})
        for on in keys:
            rows = rows.groupBy(*on).agg(*merged)
    got = materialise(rows, "reaching")
    release(base, near, sums, best)
    return got


def topk_by_rank(df: DataFrame, spec: IcebergSpec) -> DataFrame:
    """The same by row_number over tuples."""
    own = exploded(spec.relevant(df), spec.dims).withColumn("one", F.explode(F.sequence(F.lit(1), F.col("c").cast("int"))))
    rank = F.row_number().over(Window.partitionBy("gid", *spec.dims).orderBy(F.col("m").desc()))
    got = own.withColumn("r", rank).groupBy("gid", *spec.dims).agg(F.count(F.lit(1)).alias("n"), F.sum("m").alias("s"), F.sum(F.when(F.col("r") <= spec.k, F.col("m"))).alias("top"))
    return got.withColumn("top", F.when(F.col("n") >= spec.k, F.col("top")))


def topk_by_udaf(df: DataFrame, spec: IcebergSpec) -> DataFrame:
    """The same by a grouped-aggregate pandas function: a reference, as it gathers a cell in one task."""
    k = spec.k

    @F.pandas_udf("double")
    def top(m: pd.Series, c: pd.Series) -> float:
        s = m.repeat(c).sort_values(ascending=False).head(k)
        return float(s.sum()) if len(s) == k else None

    own = exploded(spec.relevant(df), spec.dims)
    return own.groupBy("gid", *spec.dims).agg(top(F.col("m").cast("double"), F.col("c")).alias("top"))


def live_exact(df: DataFrame, spec: IcebergSpec, v: float) -> DataFrame:
    return topk_avg(df, spec).where(F.col("top") >= spec.units(v) * spec.k)
