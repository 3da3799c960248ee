"""What a skyline is computed over: dimensions, preferences, and their mapping to non-negative, min-preferred numbers."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


@dataclass(frozen=True)
class Dim:
    """A column or SQL expression with a preference of 'min' or 'max'; ranks orders the values of a string."""

    expr: str
    prefer: str = "min"
    ranks: tuple[str, ...] | None = None

    def __post_init__(self):
        if self.prefer not in ("min", "max"):
            raise ValueError(f"prefer is {self.prefer!r}, not 'min' or 'max'")


@dataclass(frozen=True)
class SkylineSpec:
    dims: tuple[Dim, ...]
    keys: tuple[str, ...] = ()
    #: 'drop' leaves out rows with a null or NaN dimension, 'worst' puts them last, 'error' raises.
    nulls: str = "drop"

    def __post_init__(self):
        if not self.dims:
            raise ValueError("a skyline needs a dimension")
        if self.nulls not in ("drop", "worst", "error"):
            raise ValueError(f"nulls is {self.nulls!r}")

    @property
    def d(self) -> int:
        return len(self.dims)

    @property
    def names(self) -> list[str]:
        return [f"v{i}" for i in range(self.d)]


def spec(*dims: str, keys: tuple[str, ...] = (), nulls: str = "drop") -> SkylineSpec:
    """spec('-price', '+stars'): a minus sign prefers small values, a plus sign large ones."""
    return SkylineSpec(tuple(Dim(d[1:], {"-": "min", "+": "max"}[d[0]]) for d in dims), keys, nulls)


def ordered(column: Column, kind: T.DataType, dim: Dim) -> Column:
    """A number whose smaller values are preferred: bigint for exact types, double for floating ones."""
    if dim.ranks is not None:
        column, kind = F.element_at(F.create_map(*[x for i, r in enumerate(dim.ranks) for x in (F.lit(r), F.lit(i))]), column).cast("bigint"), T.LongType()
    elif isinstance(kind, T.DateType):
        column, kind = F.unix_date(column).cast("bigint"), T.LongType()
    elif isinstance(kind, (T.TimestampType, T.TimestampNTZType)):
        column, kind = F.unix_micros(column.cast("timestamp")), T.LongType()
    elif isinstance(kind, T.BooleanType):
        column, kind = column.cast("int").cast("bigint"), T.LongType()
    elif isinstance(kind, T.DayTimeIntervalType):
        column, kind = F.expr("1") * F.extract(F.lit("SECOND"), column), T.DoubleType()
    elif isinstance(kind, T.DecimalType):
        if kind.precision > 18:
            raise TypeError("decimals of more than 18 digits don't fit a bigint")
        column, kind = (column * (10**kind.scale)).cast("bigint"), T.LongType()
    if isinstance(kind, (T.ByteType, T.ShortType, T.IntegerType, T.LongType)):
        column = column.cast("bigint")
        return column if dim.prefer == "min" else F.bitwise_not(column)  # reverses the order without overflow
    if isinstance(kind, (T.FloatType, T.DoubleType)):
        column = column.cast("double") + F.lit(0.0)  # one zero
        return column if dim.prefer == "min" else -column + F.lit(0.0)
    raise TypeError(f"{dim.expr} is of type {kind.simpleString()}; give ranks or an expression of a number")


def with_values(df: DataFrame, s: SkylineSpec) -> DataFrame:
    """df with v0..v(d-1): dominance on these is dominance on the original dimensions. Rows that lack one follow s.nulls."""
    kinds = df.select(*[F.expr(d.expr).alias(f"v{i}") for i, d in enumerate(s.dims)]).schema
    values = []
    for f, d in zip(kinds, s.dims, strict=True):
        v = ordered(F.expr(d.expr), f.dataType, d)
        if isinstance(f.dataType, (T.FloatType, T.DoubleType)):
            v = F.when(~F.isnan(v), v)
            worst = F.lit(float("inf"))
        else:
            worst = F.lit((1 << 63) - 1)
        if s.nulls == "worst":
            v = F.coalesce(v, worst)
        elif s.nulls == "error":
            v = F.coalesce(v, F.raise_error(F.lit(f"{d.expr} is null")).cast("double"))
        values.append(v)
    out = df.withColumns(dict(zip(s.names, values, strict=True)))
    if s.nulls == "drop":
        # told by an expression that filters aren't pushed through; pushed, they would evaluate the dimensions again and again
        whole = F.lit(True)
        for n in s.names:
            whole = whole & F.col(n).isNotNull()
        out = out.withColumn("__whole", F.when(whole, F.rand(0))).where("__whole IS NOT NULL").drop("__whole")
    return out


def dominates(a: list[Column], b: list[Column]) -> Column:
    """a is nowhere worse than b and somewhere better; both min-preferred."""
    no_worse, better = F.lit(True), F.lit(False)
    for x, y in zip(a, b, strict=True):
        no_worse, better = no_worse & (x <= y), better | (x < y)
    return no_worse & better


@dataclass(frozen=True)
class Bounds:
    low: tuple[float, ...]
    high: tuple[float, ...]
    rows: int = 0

    def scaled(self, s: SkylineSpec) -> list[Column]:
        """Values in [0, 1] for placement and sorting only: rounding may merge distinct ones."""
        out = []
        for n, lo, hi in zip(s.names, self.low, self.high, strict=True):
            width = hi - lo
            x = (F.col(n).cast("double") - F.lit(lo)) / F.lit(width) if width > 0 and width != float("inf") else F.lit(0.0)
            out.append(F.least(F.greatest(x, F.lit(0.0)), F.lit(1.0)))
        return out


def bounds(df: DataFrame, s: SkylineSpec) -> Bounds:
    """Least and largest value of each dimension, by one aggregate."""
    row = df.agg(*[f(n).cast("double") for n in s.names for f in (F.min, F.max)], F.count("*")).first()
    if not row[-1]:
        return Bounds((0.0,) * s.d, (0.0,) * s.d)
    return Bounds(tuple(row[0:-1:2]), tuple(row[1:-1:2]), row[-1])
