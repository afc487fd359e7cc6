"""Cost and accuracy measures, sweeps and the models behind the cover bounds."""

from __future__ import annotations

import hashlib
import math
import random
import time
from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subgrid.functions.domains import infer_grid
from subgrid.functions.grid import Grid, assign_bins, exact
from subgrid.operators import candidates as cand
from subgrid.operators import cover, dense, regions


def timed(work: Callable, *args, **kwargs) -> tuple[object, float]:
    t0 = time.perf_counter()
    out = work(*args, **kwargs)
    return out, time.perf_counter() - t0


def closure_violations(units: DataFrame) -> DataFrame:
    """Projections of dense units that aren't dense: empty where thresholds are closed downward."""
    named = cand.with_items(units).select("k", "items")
    down = cand.projections(named.where("k > 1").select("items"))
    return down.join(named.select(F.col("items").alias("projection")), "projection", "left_anti")


def pruned_share(levels: DataFrame) -> DataFrame:
    """(k, share): pruned subspaces among those that hold dense units."""
    return levels.where("n_subspaces > 0").select("k", (F.col("n_pruned") / F.col("n_subspaces")).alias("share"))


def lift(clusters: DataFrame, grid: Grid, n_rows: int, level_one: DataFrame | None = None) -> DataFrame:
    """(k, subspace, cluster_id, n, n_units, lift): density over that of a uniform table, or with ``level_one`` (dim, bin, n) over that of independent dims."""
    size = F.lit(1.0)
    for i, d in enumerate(grid.dims):
        size = size * F.when(F.array_contains("subspace", i), F.lit(1.0 / d.n_bins)).otherwise(F.lit(1.0))
    sums = clusters.groupBy("k", "subspace", "cluster_id").agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias("n_units"))
    if level_one is None:
        return sums.withColumn("lift", F.col("n") / F.lit(n_rows) / (F.col("n_units") * size))
    items = cand.with_items(clusters).select("subspace", "cluster_id", "bins", F.explode("items").alias("x")).select("subspace", "cluster_id", "bins", F.col("x.dim").alias("dim"), F.col("x.bin").alias("bin"))
    share = items.join(F.broadcast(level_one.select("dim", "bin", (F.col("n") / F.lit(n_rows)).alias("p"))), ["dim", "bin"])
    expected = share.groupBy("subspace", "cluster_id", "bins").agg(F.product("p").alias("p")).groupBy("subspace", "cluster_id").agg(F.sum("p").alias("expected"))
    return sums.join(expected, ["subspace", "cluster_id"]).select("k", "subspace", "cluster_id", "n", "n_units", (F.col("n") / F.lit(n_rows) / F.col("expected")).alias("lift"))


def sweep(df: DataFrame, dims: list[str], xis: list[int], taus: list, max_k: int | None = None) -> DataFrame:
    """(xi, tau, k, n_dense): one search per xi at the smallest tau; the others by filtering its counts."""
    rows = []
    for xi in xis:
        grid = infer_grid(df, dims, xi)
        found = dense.find_dense_units(assign_bins(df, grid), grid, min(taus, key=exact), max_k=max_k)
        for tau in taus:
            limit = int(exact(tau) * found.n_rows)
            rows += [(xi, str(tau), k, sum(n > limit for n in units.values())) for k, units in found.levels.items()]
    return df.sparkSession.createDataFrame(rows, "xi int, tau string, k int, n_dense long").where("n_dense > 0")


def box_overlap(units: set, lo: tuple, hi: tuple) -> tuple[float, float, float]:
    """Precision, recall and Jaccard of a cluster's units against a box of bins."""
    box = set(regions.cells_of((tuple(lo), tuple(hi))))
    both = len(units & box)
    return (both / len(units) if units else 0.0, both / len(box) if box else 0.0, both / len(units | box) if units | box else 0.0)


def recovery(clusters: DataFrame, truth: DataFrame) -> DataFrame:
    """(truth_id, subspace, found, precision, recall, jaccard, n_extra_clusters): the best cluster in each planted subspace; extra ones are clusters of that dimensionality in no planted subspace."""
    spark = clusters.sparkSession
    boxes = truth.collect()
    spaces = [list(t["subspace"]) for t in boxes]
    sizes = {len(s) for s in spaces}
    rows = clusters.where(F.col("k").isin(sorted(sizes))).collect()
    held: dict[tuple, set] = {}
    for r in rows:
        held.setdefault((tuple(r["subspace"]), r["cluster_id"]), set()).add(tuple(r["bins"]))
    extra = sum(list(s) not in spaces for s, _ in held)
    out = []
    for t in boxes:
        best = max((box_overlap(u, t["lo_bins"], t["hi_bins"]) for (s, _), u in held.items() if list(s) == list(t["subspace"])), key=lambda x: x[2], default=(0.0, 0.0, 0.0))
        out.append((t["truth_id"], list(t["subspace"]), best[2] > 0, *best, extra))
    return spark.createDataFrame(out, "truth_id int, subspace array<int>, found boolean, precision double, recall double, jaccard double, n_extra_clusters long")


def centre_match(centres: list, sizes: list[int], truth_centres: list, truth_sizes: list[int], span: float, centre_share: float = 0.1, size_share: float = 0.2) -> int:
    """How many true clusters some found one matches: within a tenth of the range in every dimension and a fifth of the size."""
    return sum(any(np.all(np.abs(np.asarray(c) - np.asarray(t)) <= centre_share * span) and abs(s - z) <= size_share * z for c, s in zip(centres, sizes, strict=True)) for t, z in zip(truth_centres, truth_sizes, strict=True))


def cover_ratio(units: set) -> dict[str, int]:
    """Boxes by growth, after removal, by addition, and the fewest possible."""
    grown, _ = regions.cover_by_growth(units, "ascending")
    return {"grown": len(grown), "removed": len(cover.remove_redundant_boxes(grown)[0]), "added": len(cover.add_greedily_boxes(units)), "optimal": len(cover.optimal_boxes(units, 40))}


def accesses(units: set) -> dict[str, int]:
    """Lookups of dense units: components, growth, removal."""
    from subgrid.operators.components import label_units

    _, walked = label_units(units)
    grown, grew = regions.cover_by_growth(units, "ascending")
    return {"components": walked, "growth": grew, "removal": cover.remove_redundant_boxes(grown)[1]}


def fit_scaling(x: list[float], y: list[float]) -> tuple[float, float]:
    """Exponent of y over x in double logarithms, and R squared."""
    a, b = np.log(np.asarray(x, float)), np.log(np.asarray(y, float))
    slope, shift = np.polyfit(a, b, 1)
    rest = ((b - slope * a - shift) ** 2).sum()
    total = ((b - b.mean()) ** 2).sum()
    return float(slope), float(1 - rest / total) if total else 1.0


def result_hash(df: DataFrame) -> str:
    """A digest of rows that doesn't depend on their order."""
    text = F.to_json(F.struct(*sorted(df.columns)))
    row = df.agg(F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64(text).cast("decimal(38,0)")).alias("s")).first()
    return hashlib.sha256(f"{row['n']}|{row['s']}".encode()).hexdigest()


def bernoulli_units(p: float, side: int, k: int, seed: int = 0) -> set[tuple[int, ...]]:
    """Each unit of a grid dense on its own with probability p."""
    rng = random.Random(f"{p}|{side}|{k}|{seed}")
    return {cell for cell in regions.cells_of(((0,) * k, (side,) * k)) if rng.random() < p}


def staircase_units(side: int) -> set[tuple[int, int]]:
    """Units between two parallel staircases: growth's worst case in two dims."""
    return {(i, j) for i in range(side) for j in range(side) if side // 2 <= i + j < side + side // 2}


def theorem_rows(ps: list[float], side: int, k: int, seeds: int) -> list[tuple]:
    """(p, seed, clusters, cover, cover per cluster) of random units."""
    from subgrid.operators.components import label_units

    out = []
    for p in ps:
        for seed in range(seeds):
            units = bernoulli_units(p, side, k, seed)
            label, _ = label_units(units)
            n = len(set(label.values()))
            boxes = 0
            for c in set(label.values()):
                own = {u for u, x in label.items() if x == c}
                boxes += len(cover.remove_redundant_boxes(regions.cover_by_growth(own, "ascending")[0])[0])
            out.append((p, seed, n, boxes, boxes / n if n else math.nan))
    return out


def summary_row(name: str, grid: Grid, clusters: DataFrame) -> tuple:
    """(name, dims of the data, highest dims of clusters, clusters there)."""
    top = clusters.agg(F.max("k")).first()[0] or 0
    n = clusters.where(F.col("k") == top).select("subspace", "cluster_id").distinct().count() if top else 0
    return (name, len(grid), top, n)
