"""Cell summaries and the tests on them: mergeable columns, the output test, and the live test that may prune."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..spec import BinSpec, Cond, IcebergSpec
from .expr import Expr, choose, col, num, some

MERGE = {"count": F.sum, "sum": F.sum, "max": F.max, "min": F.min}


@dataclass(frozen=True)
class Field:
    """One summary column: how it merges, the tuples it takes in, and what it takes from each (a count: one)."""

    name: str
    how: str
    where: Expr | None = None
    value: Expr | None = None

    def raw(self) -> Column:
        x = F.lit(1).cast("long") if self.value is None else self.value.column()
        if self.where is None:
            return x
        taken = F.when(self.where.column(), x)
        return taken.otherwise(F.lit(0).cast("long")) if self.how in ("count", "sum") else taken

    def numpy(self, env: dict[str, np.ndarray]) -> np.ndarray:
        x = np.ones(len(env["m"])) if self.value is None else self.value.numpy(env)
        none = {"max": -np.inf, "min": np.inf}.get(self.how, 0.0)
        return x if self.where is None else np.where(self.where.numpy(env), x, none)


class Rules:
    """Fields kept for a cell under a spec, and the tests on them; plain Python, so tasks can take it along.

    A live test that is false means that neither the cell nor any descendant can pass. `low` and `high`
    are bounds of the measure, used where edges cannot follow from the threshold alone. Without `prune` only
    what the output test reads is kept.
    """

    def __init__(self, spec: IcebergSpec, bins: BinSpec | None = None, low: float | None = None, high: float | None = None, prune: bool = True) -> None:
        self.spec, self.k, self.prune = spec, spec.k, prune
        self.bins, self.low, self.high = bins, low, high
        self.fields = [Field("n", "count"), Field("s", "sum", None, col("m"))]
        self.bin_names: list[str] = []
        self.mark_test: Expr | None = None
        output, live = [], []
        for c in spec.conditions:
            o, lv = self._condition(c)
            output.append(o)
            if c.prune:
                live.append(lv)
            elif spec.any_of:
                live.append(num(True))
        join = (lambda a, b: a | b) if spec.any_of else (lambda a, b: a & b)
        enough = col("n") >= self.k
        self.output = enough & reduce(join, output) if output else enough
        self.live = enough & reduce(join, live) if live else enough

    @property
    def names(self) -> list[str]:
        return [f.name for f in self.fields]

    def _add(self, name: str, how: str, where: Expr | None = None, value: Expr | None = None) -> Expr:
        if name not in self.names:
            self.fields.append(Field(name, how, where, value))
        return col(name)

    def _bins(self, tag: str, m: Expr, edges: list[int], tight: bool, part: Expr | None = None) -> list[tuple[Expr, Expr, Expr | None]]:
        """(count, sum, largest value if `tight`) of each bin, from the top; `part` limits the tuples."""
        out, upper = [], None
        for b, e in enumerate(edges):
            inside = m >= e
            if upper is not None:
                inside = inside & (m < upper)
            if part is not None:
                inside = part & inside
            most = self._add(f"{tag}x{b}", "max", inside, m) if tight and b else None
            out.append((self._add(f"{tag}c{b}", "count", inside), self._add(f"{tag}s{b}", "sum", inside, m), most))
            upper = e
        return out

    @staticmethod
    def _filled(bins, edges: list[int], k: Expr, first_cap: int | None, rest_most: Expr | None = None) -> Expr:
        """Upper bound of the sum of the k largest values: bins from the top down, the crossing one capped by its upper
        end or, if that was kept, by its largest value."""
        cases, count, total, cap = [], num(0), num(0), first_cap
        for (c, s, most), e in zip(bins, edges, strict=True):
            if cap is not None:
                cases.append((count + c >= k, total + (most or num(cap)) * (k - count)))
            count, total, cap = count + c, total + s, e
        return choose(cases, total + (rest_most or num(cap)) * (k - count))

    def _topk(self, tag: str, m: Expr, v: int, edges: list[int], tight: bool) -> Expr:
        """Live test of 'the mean of the k largest reaches v'."""
        bins = self._bins(tag, m, edges, tight)
        rest = self._add(f"{tag}r", "max", m < edges[-1], m) if tight else None
        return choose([(bins[0][0] >= self.k, num(True))], self._filled(bins, edges, num(self.k), None, rest) >= v * self.k)

    def _condition(self, c: Cond) -> tuple[Expr, Expr]:
        unit = self.spec.units
        m, v, n, s = col("m"), unit(c.value), col("n"), col("s")
        full = self.spec.null_measure == "drop"
        more = (lambda a, b: a > b) if c.strict else (lambda a, b: a >= b)
        less = (lambda a, b: a < b) if c.strict else (lambda a, b: a <= b)
        if c.kind in ("avg_ge", "avg_le"):
            nonnull = n if full else self._add("nn", "count", some(m))
            up = c.kind == "avg_ge"
            output = (more if up else less)(s, nonnull * v)
            if not self.prune:
                return output, num(True)
            if self.k == 1 or not full:  # a single value may carry a descendant
                return output, self._add("mx", "max", None, m) >= v if up else self._add("mn", "min", None, m) <= v
            spec = (self.bins or BinSpec.relative(c.value, self.low)) if up else BinSpec.mirrored(c.value, self.high)
            tag, w, at = ("b", m, v) if up else ("d", num(0) - m, -v)
            live = self._topk(tag, w, at, [unit(e) for e in spec.edges], spec.tight)
            if up:
                self.bin_names = [f.name for f in self.fields if f.name[0] == "b" and f.name[1] in "csxr"]
                self.mark_test = live & (n >= self.k)
            return output, live
        if c.kind == "sum_ge":
            output = more(s, num(v))
            if c.nonneg or not self.prune:
                return output, s >= v
            pc, ps = self._add("pc", "count", m >= 0), self._add("ps", "sum", m >= 0, m)
            floor = abs(self.low or 0) or 1000.0
            edges = list(dict.fromkeys(unit(round(-f * floor, 2)) for f in (0.02, 0.08, 0.2, 0.45)))
            need = num(self.k) - pc
            filled = self._filled(self._bins("g", m, edges, False, m < 0), edges, need, 0)
            return output, choose([(pc >= self.k, ps >= v)], ps + filled >= v)
        if c.kind == "count_ge":
            return n >= int(c.value), n >= int(c.value)
        if c.kind == "count_le":
            return n <= int(c.value), num(True)
        if c.kind == "psum_ge":
            ps = self._add("ps", "sum", m >= 0, m)
            return more(ps, num(v)), ps >= v
        what, way = c.kind.split("_")
        if not self.prune:
            own = self._add("mx" if what == "max" else "mn", what, None, m)
            return (more if way == "ge" else less)(own, num(v)), num(True)
        mx, mn = self._add("mx", "max", None, m), self._add("mn", "min", None, m)
        own = mx if what == "max" else mn
        live = {"max_ge": mx >= v, "max_le": mn <= v, "min_ge": mx >= v, "min_le": mn <= v}[c.kind]
        return (more if way == "ge" else less)(own, num(v)), live


class State:
    """The same as Spark columns."""

    def __init__(self, spec: IcebergSpec, bins: BinSpec | None = None, low: float | None = None, high: float | None = None, prune: bool = True) -> None:
        self.rules = Rules(spec, bins, low, high, prune)
        self.spec, self.names = spec, self.rules.names
        self.output, self.live = self.rules.output.column(), self.rules.live.column()
        self.marked, self.bin_names = self.rules.mark_test is not None, self.rules.bin_names
        self.mark_test = self.rules.mark_test.column() if self.marked else None

    @staticmethod
    def over(own: DataFrame, spec: IcebergSpec, bins: BinSpec | None = None, low: float | None = None) -> State:
        """With the measure's range read from `own` (one pass) where the edges need it and it is not given."""
        high = None
        if spec.needs_range() and (low is None or any(c.kind == "avg_le" for c in spec.conditions)):
            least, most = (None if x is None else float(x) / spec.unit for x in own.agg(F.min("m"), F.max("m")).first())
            low, high = least if low is None else low, most
        return State(spec, bins, low, high)

    def raw(self) -> list[Column]:
        return [MERGE[f.how](f.raw()).alias(f.name) for f in self.rules.fields]

    def merged(self) -> list[Column]:
        return [MERGE[f.how](f.name).alias(f.name) for f in self.rules.fields]

    def summarise(self, df: DataFrame, keys: list[str]) -> DataFrame:
        return df.groupBy(*keys).agg(*self.raw())

    def merge(self, df: DataFrame, keys: list[str]) -> DataFrame:
        return df.groupBy(*keys).agg(*self.merged())

    def bins_view(self) -> Column:
        """The bins as an array of (count, sum), for users."""
        pairs = sorted({n[2:] for n in self.names if n.startswith("bc")}, key=int)
        return F.array(*[F.struct(F.col(f"bc{b}").alias("count"), self.spec.money(F.col(f"bs{b}")).alias("sum")) for b in pairs])


def finish(cells: DataFrame, spec: IcebergSpec) -> DataFrame:
    """Cell schema: dims, gid, cnt, total, avg; the mean comes from the exact sum."""
    total = spec.money(F.col("s")).cast("double")
    mean = total / F.col("n") if "nn" not in cells.columns else total / F.col("nn")
    return cells.select(*spec.dims, F.col("gid").cast("long").alias("gid"), F.col("n").alias("cnt"), total.alias("total"), mean.alias("avg"))
