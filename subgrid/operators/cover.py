"""Covers of a cluster by few maximal boxes."""

from __future__ import annotations

from collections import Counter
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subgrid.operators.regions import Box, cells_of, cover_by_growth, incidence, maximal_boxes, n_cells, per_cluster


def is_redundant(box: Box, others: list[Box]) -> bool:
    held = {c for b in others for c in cells_of(b)}
    return all(c in held for c in cells_of(box))


def remove_redundant_boxes(boxes: list[Box]) -> tuple[list[Box], int]:
    """Drop boxes whose units are all held by others, smallest first, in one scan; and lookups.

    A box that can't go now can't go later: removals only lower how often its units are held.
    """
    held = Counter(c for b in boxes for c in cells_of(b))
    kept, lookups = set(boxes), 0
    for box in sorted(set(boxes), key=lambda b: (n_cells(b), b)):
        lookups += n_cells(box)
        if all(held[c] > 1 for c in cells_of(box)):
            kept.discard(box)
            held.subtract(cells_of(box))
    return [b for b in boxes if b in kept], lookups


def remove_repeatedly(boxes: list[Box]) -> list[Box]:
    """The same rule restarted after each removal, to check the single scan."""
    kept = list(dict.fromkeys(boxes))
    while True:
        spare = [b for b in sorted(kept, key=lambda b: (n_cells(b), b)) if is_redundant(b, [x for x in kept if x != b])]
        if not spare:
            return kept
        kept.remove(spare[0])


def add_greedily_boxes(units: set[tuple[int, ...]], max_units: int = 400) -> list[Box]:
    """Take the maximal box with most uncovered units until none is left; ties by coordinates."""
    left, out, boxes = set(units), [], maximal_boxes(units, max_units)
    while left:
        best = max(boxes, key=lambda b: (sum(c in left for c in cells_of(b)), [-x for side in b for x in side]))
        out.append(best)
        left.difference_update(cells_of(best))
    return out


def optimal_boxes(units: set[tuple[int, ...]], max_boxes: int = 18) -> list[Box]:
    """Fewest maximal boxes, by trying all sets of them in order of size. More than ``max_boxes`` raise ValueError."""
    boxes = maximal_boxes(units)
    if len(boxes) > max_boxes:
        raise ValueError(f"{len(boxes)} maximal boxes exceed max_boxes={max_boxes}")
    number = {u: i for i, u in enumerate(sorted(units))}
    mask = [sum(1 << number[c] for c in cells_of(b)) for b in boxes]
    full = (1 << len(units)) - 1
    for size in range(1, len(boxes) + 1):
        for some in combinations(range(len(boxes)), size):
            got = 0
            for i in some:
                got |= mask[i]
            if got == full:
                return [boxes[i] for i in some]
    return []


def minimal_cover(units: set[tuple[int, ...]], subspace: tuple[int, ...], how: str, order: str, seed: int) -> list[tuple[Box, bool]]:
    """Boxes with whether they stay, for ``remove``, ``add``, ``optimal`` or ``grow``."""
    if how == "add":
        return [(b, True) for b in add_greedily_boxes(units)]
    if how == "optimal":
        return [(b, True) for b in optimal_boxes(units)]
    grown, _ = cover_by_growth(units, order, seed, subspace)
    if how == "grow":
        return [(b, True) for b in grown]
    if how != "remove":
        raise ValueError(f"cover {how}")
    kept = set(remove_redundant_boxes(grown)[0])
    return [(b, b in kept) for b in grown]


def describe_clusters(clusters: DataFrame, how: str = "remove", order: str = "seeded", seed: int = 0) -> DataFrame:
    """Growth and removal of every cluster in one visit: regions with ``kept``."""
    return per_cluster(clusters, lambda units, s: minimal_cover(units, s, how, order, seed))


def remove_redundant(regions: DataFrame, clusters: DataFrame, how: str = "scan") -> DataFrame:
    """``regions`` with ``kept`` set by the removal rule. ``how='once'`` is one relational round: every box that some unit has for its own stays."""
    if how == "once":
        alone = incidence(regions, clusters).groupBy("subspace", "cluster_id", "bins").agg(F.count(F.lit(1)).alias("c"), F.min("region_id").alias("region_id")).where("c = 1")
        own = alone.select("subspace", "cluster_id", "region_id", F.lit(True).alias("alone")).distinct()
        return regions.drop("kept").join(own, ["subspace", "cluster_id", "region_id"], "left").withColumn("kept", F.coalesce("alone", F.lit(False))).select(*regions.columns)

    def scan(group):
        boxes = {r: (tuple(a), tuple(b)) for r, a, b in zip(group["region_id"], group["lo_bins"], group["hi_bins"], strict=True)}
        kept = set(remove_redundant_boxes(list(boxes.values()))[0])
        return group.assign(kept=[boxes[r] in kept for r in group["region_id"]])

    return regions.groupBy("subspace", "cluster_id").applyInPandas(scan, regions.schema)


def add_greedily(clusters: DataFrame) -> DataFrame:
    return describe_clusters(clusters, "add")


def optimal(clusters: DataFrame) -> DataFrame:
    return describe_clusters(clusters, "optimal")
