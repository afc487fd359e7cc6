"""Domain bounds from the data, declared, or clipped at quantiles."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from subgrid.functions.grid import Dimension, Grid, number_of

MAX_CATEGORIES = 1000


def infer_grid(df: DataFrame, dims: list[str] | None = None, xi: int | dict[str, int] = 10, bounds: str = "data", declared: dict[str, tuple[float, float]] | None = None, categorical: tuple[str, ...] = (), order: str = "lexical", clip: tuple[float, float] = (0.01, 0.99)) -> Grid:
    """Grid over ``dims`` (default: all numeric and temporal columns), in one pass for all numeric ones.

    ``bounds``: ``data`` takes least and largest value (last interval closed), ``quantile`` the two quantiles of ``clip``,
    ``declared`` the given [lo, hi). Strings and booleans are categorical, ranked by name or frequency. A column
    without values gets [0, 0] and no bins.
    """
    types = {f.name: f.dataType for f in df.schema.fields}
    plain = (T.NumericType, T.TimestampType, T.TimestampNTZType, T.DateType, T.DayTimeIntervalType)
    dims = dims if dims is not None else [n for n, t in types.items() if isinstance(t, plain)]
    for n in dims:
        if n not in types:
            raise ValueError(f"no column {n}")
    if bounds not in ("data", "declared", "quantile"):
        raise ValueError(f"bounds {bounds}")
    named = {n for n in dims if n in categorical or isinstance(types[n], (T.StringType, T.BooleanType))}
    numeric = [n for n in dims if n not in named]
    found: dict[str, tuple[float, float]] = dict(declared or {})
    asked = [n for n in numeric if bounds != "declared"]
    if asked:
        finite = {n: F.when(F.abs(number_of(F.col(n), types[n])) < float("inf"), number_of(F.col(n), types[n])) for n in asked}
        if bounds == "data":
            aggs = [f(c).alias(f"{k}_{i}") for i, n in enumerate(asked) for k, f, c in (("lo", F.min, finite[n]), ("hi", F.max, finite[n]))]
        else:
            aggs = [F.percentile_approx(finite[n], q, 100_000).alias(f"{k}_{i}") for i, n in enumerate(asked) for k, q in zip(("lo", "hi"), clip, strict=True)]
        row = df.agg(*aggs).first()
        found |= {n: (row[f"lo_{i}"], row[f"hi_{i}"]) for i, n in enumerate(asked)}
    out = []
    for n in dims:
        own_xi = xi.get(n, 10) if isinstance(xi, dict) else xi
        if n in named:
            counted = df.where(F.col(n).isNotNull()).groupBy(F.col(n).cast("string").alias("v")).agg(F.count(F.lit(1)).alias("c"))
            rows = counted.orderBy(*([F.desc("c"), "v"] if order == "frequency" else ["v"])).limit(MAX_CATEGORIES + 1).collect()
            if len(rows) > MAX_CATEGORIES:
                raise ValueError(f"dimension {n} has more than {MAX_CATEGORIES} categories")
            out.append(Dimension(n, "categorical", 0.0, float(max(1, 2 * len(rows) - 1)), max(1, 2 * len(rows) - 1), True, tuple(r["v"] for r in rows)))
            continue
        if n not in found:
            raise ValueError(f"no declared bounds for {n}")
        lo, hi = found[n]
        kind = "numeric" if isinstance(types[n], T.NumericType) else "temporal"
        if lo is None or hi is None:
            lo = hi = float("nan")
        out.append(Dimension(n, kind, float(lo), float(hi), own_xi, bounds != "declared"))
    return Grid(tuple(out))
