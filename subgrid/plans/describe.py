"""Cluster descriptions as expressions, and which clusters to report."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subgrid.functions.grid import Grid

DESCRIPTION_SCHEMA = "k int, subspace array<int>, cluster_id int, n_units long, n_points long, n_regions int, dnf string, predicate string"


def _quote(name: str) -> str:
    return "`" + name.replace("`", "``") + "`"


def box_text(grid: Grid, subspace, lo, hi, style: str) -> str:
    """A box as a conjunction: ``sql`` can be run by Spark, ``math`` reads as intervals."""
    parts = []
    for d, a, b in zip(subspace, lo, hi, strict=True):
        dim = grid.dims[d]
        if dim.kind == "categorical":
            values = [dim.categories[i // 2] for i in range(a, b) if i % 2 == 0]
            listed = ", ".join("'" + v.replace("\\", "\\\\").replace("'", "\\'") + "'" for v in values)
            parts.append(f"CAST({_quote(dim.name)} AS STRING) IN ({listed})" if style == "sql" else f"{dim.name} in {{{', '.join(values)}}}")
            continue
        low, high = dim.edges(a, b)
        closed = dim.closed_last and b == dim.xi
        if style == "sql":
            name = f"(unix_micros(CAST({_quote(dim.name)} AS TIMESTAMP)) * 1D)" if dim.kind == "temporal" else f"CAST({_quote(dim.name)} AS DOUBLE)"
            cell = f"least({dim.xi - 1}, CAST(floor(({name} - {dim.lo!r}D) / {dim.hi - dim.lo!r}D * {float(dim.xi)!r}D) AS INT))" if dim.hi > dim.lo else "0"
            top = f"{name} <= {dim.hi!r}D" if dim.closed_last else f"{name} < {dim.hi!r}D"
            parts.append(f"({name} >= {dim.lo!r}D AND {top} AND {cell} >= {a} AND {cell} < {b})")
        else:
            parts.append(f"{low:g} <= {dim.name} {'<=' if closed else '<'} {high:g}")
    return "(" + (" AND " if style == "sql" else " and ").join(parts) + ")"


def to_dnf(regions: DataFrame, grid: Grid, clusters: DataFrame, style: str = "math") -> DataFrame:
    """(k, subspace, cluster_id, n_units, n_points, n_regions, dnf, predicate) of every cluster from its kept regions.

    ``n_points`` counts points in the cluster's units. ``predicate`` is a filter for the source rows.
    """

    def run(group: pd.DataFrame) -> pd.DataFrame:
        group = group.sort_values("region_id")
        s = list(group["subspace"].iloc[0])
        boxes = sorted(zip(map(list, group["lo_bins"]), map(list, group["hi_bins"]), strict=True))
        text = {x: (" OR " if x == "sql" else " or ").join(box_text(grid, s, a, b, x) for a, b in boxes) for x in ("sql", "math")}
        return pd.DataFrame([(int(group["k"].iloc[0]), s, int(group["cluster_id"].iloc[0]), len(boxes), text[style], text["sql"])], columns=["k", "subspace", "cluster_id", "n_regions", "dnf", "predicate"])

    texts = regions.where("kept").groupBy("subspace", "cluster_id").applyInPandas(run, "k int, subspace array<int>, cluster_id int, n_regions int, dnf string, predicate string")
    sizes = clusters.groupBy("subspace", "cluster_id").agg(F.count(F.lit(1)).alias("n_units"), F.sum("n").alias("n_points"))
    return texts.join(sizes, ["subspace", "cluster_id"]).select("k", "subspace", "cluster_id", "n_units", "n_points", "n_regions", "dnf", "predicate")


def report(clusters: DataFrame, mode: str = "all") -> DataFrame:
    """Rows of ``clusters`` to report: ``all``, ``maximal`` (subspaces inside no other one with clusters) or ``highest`` (largest k)."""
    if mode == "all":
        return clusters
    if mode == "highest":
        return clusters.join(F.broadcast(clusters.agg(F.max("k").alias("k"))), "k").select(*clusters.columns)
    if mode != "maximal":
        raise ValueError(f"report {mode}")
    spaces = clusters.select("subspace").distinct()
    wider = spaces.select(F.col("subspace").alias("wider"))
    inner = spaces.join(F.broadcast(wider), (F.size("wider") > F.size("subspace")) & (F.size(F.array_except("subspace", "wider")) == 0), "left_semi")
    return clusters.join(inner, "subspace", "left_anti").select(*clusters.columns)


def dense_sparse(df: DataFrame, descriptions: DataFrame) -> DataFrame:
    """``df`` with ``is_dense``: whether a row satisfies any description's predicate. The predicates are joined as a balanced tree, so thousands of them nest a dozen levels deep."""
    parts = [F.coalesce(F.expr(r["predicate"]), F.lit(False)) for r in descriptions.select("predicate").distinct().orderBy("predicate").collect()] or [F.lit(False)]
    while len(parts) > 1:
        parts = [a | b for a, b in zip(parts[::2], parts[1::2], strict=False)] + parts[len(parts) // 2 * 2 :]
    return df.withColumn("is_dense", parts[0])
