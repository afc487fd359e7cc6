"""Axis-parallel boxes of units: growth of maximal boxes, tests, and all maximal boxes of a cluster."""

from __future__ import annotations

import hashlib
import random
from itertools import product

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

Box = tuple[tuple[int, ...], tuple[int, ...]]  # lowest bins, and one past the highest
REGION_SCHEMA = "k int, subspace array<int>, cluster_id int, region_id int, lo_bins array<int>, hi_bins array<int>, n_units long, kept boolean"


def cells_of(box: Box):
    return product(*(range(a, b) for a, b in zip(*box, strict=True)))


def n_cells(box: Box) -> int:
    out = 1
    for a, b in zip(*box, strict=True):
        out *= b - a
    return out


def is_contained(box: Box, units: set[tuple[int, ...]]) -> bool:
    return n_cells(box) <= len(units) and all(c in units for c in cells_of(box))


def _side(box: Box, axis: int, place: int):
    lo, hi = box
    return product(*(range(a, b) if i != axis else (place,) for i, (a, b) in enumerate(zip(lo, hi, strict=True))))


def is_maximal(box: Box, units: set[tuple[int, ...]]) -> bool:
    """Contained, and no side can move out by one."""
    return is_contained(box, units) and not any(all(c in units for c in _side(box, axis, place)) for axis in range(len(box[0])) for place in (box[0][axis] - 1, box[1][axis]))


def dimension_order(k: int, order: str, seed: int, subspace: tuple[int, ...], start: tuple[int, ...]) -> list[int]:
    """Axes in the order in which a box grows: ascending, or shuffled by seed, subspace and start."""
    axes = list(range(k))
    if order == "seeded":
        key = hashlib.sha256(repr((seed, tuple(subspace), tuple(start))).encode()).digest()
        random.Random(key).shuffle(axes)
    elif order != "ascending":
        raise ValueError(f"growth_order {order}")
    return axes


def grow_one(units: set[tuple[int, ...]], start: tuple[int, ...], axes: list[int]) -> tuple[Box, int]:
    """Widest box around ``start``, one axis after the other to both sides, and the number of lookups.

    One sweep is enough: widening along a later axis only enlarges the side that an earlier axis would have to fill.
    """
    lo, hi, lookups = list(start), [x + 1 for x in start], 1
    for axis in axes:
        for step in (-1, 1):
            while True:
                place = lo[axis] - 1 if step < 0 else hi[axis]
                free = True
                for cell in _side((tuple(lo), tuple(hi)), axis, place):
                    lookups += 1
                    if cell not in units:
                        free = False
                        break
                if not free:
                    break
                if step < 0:
                    lo[axis] -= 1
                else:
                    hi[axis] += 1
    return (tuple(lo), tuple(hi)), lookups


def cover_by_growth(units: set[tuple[int, ...]], order: str = "seeded", seed: int = 0, subspace: tuple[int, ...] = ()) -> tuple[list[Box], int]:
    """Boxes grown from the smallest unit not covered yet, until all are; and lookups."""
    left, boxes, lookups = set(units), [], 0
    for start in sorted(units):
        if start in left:
            box, n = grow_one(units, start, dimension_order(len(start), order, seed, subspace, start))
            boxes.append(box)
            lookups += n
            left.difference_update(cells_of(box))
    return boxes, lookups


def maximal_boxes(units: set[tuple[int, ...]], max_units: int = 400) -> list[Box]:
    """Every maximal box of a small cluster: widened copies of single units until nothing new appears."""
    if len(units) > max_units:
        raise ValueError(f"{len(units)} units exceed max_units={max_units}")
    seen: set[Box] = {(u, tuple(x + 1 for x in u)) for u in units}
    open_, best = list(seen), set()
    while open_:
        box = open_.pop()
        grew = False
        for axis in range(len(box[0])):
            for down in (True, False):
                place = box[0][axis] - 1 if down else box[1][axis]
                if all(c in units for c in _side(box, axis, place)):
                    grew = True
                    lo, hi = list(box[0]), list(box[1])
                    if down:
                        lo[axis] -= 1
                    else:
                        hi[axis] += 1
                    wider = (tuple(lo), tuple(hi))
                    if wider not in seen:
                        seen.add(wider)
                        open_.append(wider)
        if not grew:
            best.add(box)
    return sorted(best)


def per_cluster(clusters: DataFrame, work) -> DataFrame:
    """Apply ``work(units, subspace) -> [(box, kept)]`` to every cluster; a cluster holds fewer than 1/tau units."""

    def run(group: pd.DataFrame) -> pd.DataFrame:
        subspace = tuple(group["subspace"].iloc[0])
        boxes = work({tuple(b) for b in group["bins"]}, subspace)
        return pd.DataFrame(
            [(int(group["k"].iloc[0]), list(subspace), int(group["cluster_id"].iloc[0]), i, list(b[0]), list(b[1]), n_cells(b), kept) for i, (b, kept) in enumerate(boxes)],
            columns=["k", "subspace", "cluster_id", "region_id", "lo_bins", "hi_bins", "n_units", "kept"],
        )

    return clusters.groupBy("subspace", "cluster_id").applyInPandas(run, REGION_SCHEMA)


def grow_cover(clusters: DataFrame, order: str = "seeded", seed: int = 0) -> DataFrame:
    return per_cluster(clusters, lambda units, s: [(b, True) for b in cover_by_growth(units, order, seed, s)[0]])


def all_maximal(clusters: DataFrame, max_units: int = 400) -> DataFrame:
    return per_cluster(clusters, lambda units, s: [(b, True) for b in maximal_boxes(units, max_units)])


def incidence(regions: DataFrame, clusters: DataFrame) -> DataFrame:
    """(subspace, cluster_id, bins, region_id): which box holds which unit, as an equi-join on the cluster and a range test per axis."""
    units = clusters.select("subspace", "cluster_id", "bins")
    inside = F.forall(F.arrays_zip("bins", "lo_bins", "hi_bins"), lambda x: (x["bins"] >= x["lo_bins"]) & (x["bins"] < x["hi_bins"]))
    return units.join(regions.select("subspace", "cluster_id", "region_id", "lo_bins", "hi_bins"), ["subspace", "cluster_id"]).where(inside).select("subspace", "cluster_id", "bins", "region_id")
