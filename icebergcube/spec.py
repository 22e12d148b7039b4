"""What to compute: dimensions, measure, conditions, bins."""

from __future__ import annotations

from dataclasses import dataclass
from decimal import ROUND_CEILING, Decimal

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

KINDS = ("avg_ge", "avg_le", "sum_ge", "count_ge", "max_ge", "max_le", "min_ge", "min_le", "psum_ge", "count_le")
HOLISTIC = ("median", "mode", "rank", "stddev", "variance")
RESERVED = {"gid", "n", "s", "m", "nn", "ok", "room", "i", "mx", "mn", "pc", "ps", "cnt", "total", "avg", "parents", "rid", "alive", "part", "nodes", "c", "top", "taken"}
#: Lower edges of the five ranges, as parts of the threshold.
FIVE = (1.0, 0.95, 0.85, 0.70, 0.50)


class UnprunableMeasure(ValueError):
    """No anti-monotonic bound is known for this measure."""


def money(x: float | Decimal) -> Decimal:
    return Decimal(str(x))


@dataclass(frozen=True)
class Cond:
    """One HAVING condition. nonneg: the measure is known not to be negative; prune=False: tested on output only."""

    kind: str
    value: float
    strict: bool = False
    nonneg: bool = False
    prune: bool = True

    def __post_init__(self) -> None:
        if self.kind.split("_")[0] in HOLISTIC:
            raise UnprunableMeasure(f"{self.kind}: use cube_then_filter with allow_unpruned")
        if self.kind not in KINDS:
            raise ValueError(f"unknown condition {self.kind}")


@dataclass(frozen=True)
class BinSpec:
    """Descending lower edges; edges[0] is the threshold, values under the last edge are derived by subtraction.

    Edges are rounded up to cents, which only loosens the bound: values between the exact and the rounded
    edge fall in the lower bin and are capped by the rounded edge.
    """

    edges: tuple[Decimal, ...]
    #: Keep the largest value of each bin and cap by it instead of the bin's upper edge: never looser, one more column a bin.
    tight: bool = False

    @staticmethod
    def of(values) -> BinSpec:
        out: list[Decimal] = []
        for e in values:
            d = money(e).quantize(Decimal("0.01"), ROUND_CEILING)
            if not out or d < out[-1]:
                out.append(d)
        return BinSpec(tuple(out))

    @staticmethod
    def single(v: float) -> BinSpec:
        return BinSpec.of([v])

    @staticmethod
    def relative(v: float, low: float | None = None) -> BinSpec:
        """The five ranges under a positive threshold; else as additive steps towards the smallest measure `low`."""
        if v > 0:
            return BinSpec.of([v * f for f in FIVE])
        if low is None or low >= v:
            return BinSpec.single(v)
        return BinSpec.of([v - (1 - f) * (v - low) for f in FIVE])

    @staticmethod
    def mirrored(v: float, high: float | None = None) -> BinSpec:
        """Edges for the mean of the k smallest, over the negated measure: beyond a positive threshold by the same factors,
        at zero in steps towards the largest measure `high`."""
        if v > 0:
            return BinSpec.of([-v / f for f in FIVE])
        return BinSpec.relative(-v, None if high is None else -high)

    def tightened(self) -> BinSpec:
        return BinSpec(self.edges, True)

    @staticmethod
    def graded(v: float, bins: int, low: float = 0.0) -> BinSpec:
        """`bins` bins between low and v, denser near v: widths grow linearly."""
        total = bins * (bins - 1) / 2 or 1
        return BinSpec.of([v - (v - low) * 0.5 * (k * (k + 1) / 2) / total for k in range(bins)])


@dataclass(frozen=True)
class IcebergSpec:
    """dims x measure under all conditions and count >= k. any_of: the conditions are alternatives."""

    dims: tuple[str, ...]
    measure: str
    conditions: tuple[Cond, ...] = ()
    k: int = 1
    any_of: bool = False
    null_measure: str = "drop"

    @staticmethod
    def avg(dims, measure: str, v: float, k: int, strict: bool = False) -> IcebergSpec:
        return IcebergSpec(tuple(dims), measure, (Cond("avg_ge", v, strict),), k)

    @property
    def unit(self) -> int:
        """Measures and thresholds are kept as whole multiples of 1 / unit: cents, or finer where a threshold is."""
        digits = [-money(c.value).normalize().as_tuple().exponent for c in self.conditions]
        return 10 ** min(6, max([2, *digits]))

    def units(self, x: float | Decimal) -> int:
        return int((money(x) * self.unit).to_integral_value(ROUND_CEILING))

    def money(self, x: Column) -> Column:
        """A sum of units as an exact decimal."""
        return (x.cast("decimal(22,0)") * F.lit(Decimal(1) / self.unit)).cast("decimal(24,2)")

    def needs_range(self) -> bool:
        """Whether edges follow from the threshold only together with the measure's range."""
        return any(c.prune and ((c.kind == "avg_ge" and c.value <= 0) or (c.kind == "avg_le" and c.value <= 0) or (c.kind == "sum_ge" and not c.nonneg)) for c in self.conditions)

    def check(self, df: DataFrame) -> None:
        """Dims must be atomic and the measure numeric; NULL dims are values of their own, unlike the wildcard."""
        types = dict(zip(df.columns, [f.dataType for f in df.schema.fields], strict=True))
        for d in (*self.dims, self.measure):
            if d not in types:
                raise ValueError(f"no column {d}")
        clash = sorted(set(self.dims) & RESERVED)
        if clash:
            raise ValueError(f"rename dims that share a name with summaries: {', '.join(clash)}")
        for d in self.dims:
            if isinstance(types[d], (T.ArrayType, T.MapType, T.StructType, T.FloatType, T.DoubleType)):
                raise ValueError(f"{d}: {types[d].simpleString()} cannot be a dimension")
        if not isinstance(types[self.measure], T.NumericType):
            raise ValueError(f"{self.measure} is not numeric")
        if len(set(self.dims)) != len(self.dims) or not self.dims:
            raise ValueError("dims must be distinct and not empty")

    def relevant(self, df: DataFrame) -> DataFrame:
        """Projection on dims and the measure as whole units `m`; rows without a measure leave under 'drop'.

        Units are longs, whose sums raise beyond 9.2e18 under ANSI arithmetic (Spark's default). Where a session turns that
        off they would wrap, so there they are decimals.
        """
        self.check(df)
        whole = "long" if df.sparkSession.conf.get("spark.sql.ansi.enabled") == "true" else "decimal(20,0)"
        out = df.select(*self.dims, (F.col(self.measure).cast("decimal(14,2)") * F.lit(self.unit)).cast(whole).alias("m"))
        return out.where("m IS NOT NULL") if self.null_measure == "drop" else out
