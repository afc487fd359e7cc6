"""The grid: bounded dimensions cut into equal intervals, bins of values, and thresholds of subspaces."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass
from decimal import Decimal
from fractions import Fraction

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

GRID_SCHEMA = "dim int, name string, kind string, lo double, hi double, xi int, closed_last boolean"


@dataclass(frozen=True)
class Dimension:
    """A bounded, totally ordered domain. Categories take every second bin, so that no two are neighbours."""

    name: str
    kind: str = "numeric"  # numeric, temporal or categorical
    lo: float = 0.0
    hi: float = 1.0
    xi: int = 10
    closed_last: bool = True
    categories: tuple = ()

    @property
    def n_bins(self) -> int:
        return max(1, 2 * len(self.categories) - 1) if self.kind == "categorical" else self.xi

    def edges(self, first: int, stop: int) -> tuple[float, float]:
        """Value bounds of the bins from ``first`` to before ``stop``."""
        width = self.hi - self.lo
        return self.lo + first * width / self.xi, self.lo + stop * width / self.xi


@dataclass(frozen=True)
class Grid:
    dims: tuple[Dimension, ...]

    def __post_init__(self) -> None:
        names = [d.name for d in self.dims]
        for n in names:
            if names.count(n) > 1:
                raise ValueError(f"dimension {n} is listed twice")
        for d in self.dims:
            if d.xi < 1:
                raise ValueError(f"dimension {d.name}: xi must be at least 1")

    def __len__(self) -> int:
        return len(self.dims)

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([(i, d.name, d.kind, d.lo, d.hi, d.xi, d.closed_last) for i, d in enumerate(self.dims)], GRID_SCHEMA)


def exact(tau: float | str | Decimal | Fraction) -> Fraction:
    """A threshold as an exact fraction: 0.005 means 5/1000, not its binary neighbour."""
    t = Fraction(str(tau)) if isinstance(tau, float) else Fraction(tau)
    if not 0 <= t <= 1:
        raise ValueError(f"tau {tau} is not between 0 and 1")
    return t


def threshold(grid: Grid, subspace: Iterable[int], tau, n_rows: int, scaling: str = "reference_max") -> int:
    """Largest count that is not yet dense in a subspace: dense means more than this.

    ``reference_max`` multiplies tau by xi_ref / xi of every dimension, xi_ref the largest xi: factors of at least 1, so
    that a unit never needs fewer points than its projections' own share allows (closure holds).
    """
    if scaling not in ("reference_max", "none"):
        raise ValueError(f"scaling {scaling}")
    t = exact(tau)
    if scaling == "reference_max" and grid.dims:
        width = {i: (len(d.categories) or 1) if d.kind == "categorical" else d.xi for i, d in enumerate(grid.dims)}
        top = max(width.values())
        for i in subspace:
            t *= Fraction(top, width[i])
    return int(t * n_rows)


def number_of(column: Column, kind: T.DataType) -> Column:
    """A value as double on its domain's order: NaN counts as missing."""
    if isinstance(kind, (T.TimestampType, T.TimestampNTZType)):
        return F.unix_micros(column.cast("timestamp")).cast("double")
    if isinstance(kind, T.DateType):
        return F.unix_date(column).cast("double")
    if isinstance(kind, T.DayTimeIntervalType):
        return column.cast("interval second").cast("decimal(20,6)").cast("double")
    x = column.cast("double")
    return F.when(~F.isnan(x), x)


def bin_of(x: Column, d: Dimension) -> Column:
    """Bin of a number: null outside the domain; the last interval holds its end where ``closed_last``."""
    if d.hi <= d.lo:
        return F.when(x.isNotNull() & (x == F.lit(d.lo)), F.lit(0))
    cell = F.floor((x - F.lit(d.lo)) / F.lit(d.hi - d.lo) * F.lit(float(d.xi))).cast("int")
    inside = (x >= F.lit(d.lo)) & ((x <= F.lit(d.hi)) if d.closed_last else (x < F.lit(d.hi)))
    return F.when(inside, F.least(F.lit(d.xi - 1), F.greatest(F.lit(0), cell)))


def encode_category(df: DataFrame, name: str, d: Dimension) -> Column:
    """Bin 2 * rank of a category; null for others."""
    if not d.categories:
        return F.lit(None).cast("int")
    pairs = [x for rank, value in enumerate(d.categories) for x in (F.lit(value), F.lit(2 * rank))]
    key = F.col(name).cast("string")
    return F.when(key.isNotNull(), F.try_element_at(F.create_map(*pairs), key))


def assign_bins(df: DataFrame, grid: Grid, keep: Iterable[str] = ()) -> DataFrame:
    """``keep`` columns and b0.. of every row; no shuffle. A missing or outside value has a null bin."""
    types = {f.name: f.dataType for f in df.schema.fields}
    for d in grid.dims:
        if d.name not in types:
            raise ValueError(f"no column {d.name}")
    bins = [encode_category(df, d.name, d) if d.kind == "categorical" else bin_of(number_of(F.col(d.name), types[d.name]), d) for d in grid.dims]
    return df.select(*keep, *[b.cast("smallint").alias(f"b{i}") for i, b in enumerate(bins)])


def contains(unit_subspace: list[int], unit_bins: list[int]) -> Column:
    """Whether a binned row lies in a unit."""
    out = F.lit(True)
    for i, b in zip(unit_subspace, unit_bins, strict=True):
        out = out & (F.col(f"b{i}") == b)
    return F.coalesce(out, F.lit(False))


def pack(bins: list[Column], sizes: list[int]) -> Column:
    """Bins of a subspace as one number where it fits 63 bits, else as an array. Null if any bin is."""
    room = 1
    for s in sizes:
        room *= s
    if room >= 1 << 63:
        present = F.lit(True)
        for b in bins:
            present = present & b.isNotNull()
        return F.when(present, F.array(*[b.cast("int") for b in bins]))
    key, step = F.lit(0).cast("long"), 1
    for b, s in zip(reversed(bins), reversed(sizes), strict=True):
        key = key + b.cast("long") * F.lit(step).cast("long")
        step *= s
    return key
