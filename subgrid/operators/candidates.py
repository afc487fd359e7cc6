"""Candidate units of level k from the dense units of level k - 1.

Two routes with one result: arrays on the driver while units are few, and joins of DataFrames beyond.
A unit is a row of items (dim, bin), dims ascending. On the driver subspaces are joined and pruned first, then units inside each.
"""

from __future__ import annotations

from collections import Counter, defaultdict
from collections.abc import Iterable

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

ITEM = "struct<dim:int,bin:int>"


Unit = tuple[tuple[int, int], ...]


def by_space(units: Iterable[Unit]) -> dict[tuple[int, ...], np.ndarray]:
    """Bins of the units of every subspace, one row a unit, in lexicographic order."""
    out: dict[tuple, list] = defaultdict(list)
    for u in units:
        out[tuple(d for d, _ in u)].append([b for _, b in u])
    return {s: np.array(sorted(rows), np.int64) for s, rows in sorted(out.items())}


def join_spaces(spaces: dict[tuple[int, ...], np.ndarray]) -> list[tuple[int, ...]]:
    """Subspaces one dimension longer all of whose projections are in ``spaces``."""
    known, by_head, out = set(spaces), defaultdict(list), []
    for s in sorted(known):
        by_head[s[:-1]].append(s[-1])
    for head, lasts in by_head.items():
        for i, a in enumerate(lasts):
            for longer in ((*head, a, b) for b in lasts[i + 1 :]):
                if all(longer[:j] + longer[j + 1 :] in known for j in range(len(head))):
                    out.append(longer)
    return sorted(out)


def count_joined(spaces: dict[tuple[int, ...], np.ndarray]) -> int:
    """How many pairs of units agree on all but their last item, whose dims differ: the join before any pruning."""
    ends: dict[tuple, Counter] = defaultdict(Counter)
    for s, rows in spaces.items():
        head = s[:-1]
        for bins, n in zip(*np.unique(rows[:, :-1], axis=0, return_counts=True), strict=True) if head else [((), len(rows))]:
            ends[head, tuple(bins)][s[-1]] += int(n)
    return sum((sum(c.values()) ** 2 - sum(n * n for n in c.values())) // 2 for c in ends.values())


def _keys(rows: np.ndarray, base: int) -> np.ndarray:
    """One number per row of bins below ``base``; beyond 62 bits, numbers of equal meaning inside this array only."""
    out = np.zeros(len(rows), np.int64)
    for c in rows.T:
        out = out * base + c
    return out


def join_units(space: tuple[int, ...], spaces: dict[tuple[int, ...], np.ndarray], known: dict[tuple[int, ...], np.ndarray], base: int) -> np.ndarray:
    """Bins of the candidates of ``space``: joined from two projections, the others looked up in ``known``."""
    left, right, k = spaces[space[:-1]], spaces[space[:-2] + space[-1:]], len(space)
    if base ** (k - 1) >= 1 << 62:
        raise ValueError("a unit's key exceeds 62 bits")
    i, j = np.nonzero(_keys(left[:, :-1], base)[:, None] == _keys(right[:, :-1], base)[None])
    rows = np.concatenate([left[i], right[j, -1:]], 1)
    for drop in range(k - 2):  # the last two projections are the pair that was joined
        held = known.get(space[:drop] + space[drop + 1 :])
        if held is None or not len(rows):
            return rows[:0]
        rows = rows[np.isin(_keys(np.delete(rows, drop, axis=1), base), _keys(held, base))]
    return rows


def with_items(units: DataFrame) -> DataFrame:
    """``items`` array of (dim, bin) next to ``subspace`` and ``bins``."""
    return units.withColumn("items", F.transform(F.arrays_zip("subspace", "bins"), lambda x: F.struct(x["subspace"].cast("int").alias("dim"), x["bins"].cast("int").alias("bin"))))


def join_level(units: DataFrame) -> DataFrame:
    """(items) one level up: an equi-join on the shared prefix, then the last dims in order."""
    left = units.select(F.expr("slice(items, 1, size(items) - 1)").alias("prefix"), F.element_at("items", -1).alias("low"))
    right = left.select("prefix", F.col("low").alias("high"))
    met = left.join(right, "prefix").where(F.col("low.dim") < F.col("high.dim"))
    return met.select(F.concat("prefix", F.array("low"), F.array("high")).alias("items"))


def projections(candidates: DataFrame) -> DataFrame:
    """(items, projection) for every projection one level down."""
    places = F.sequence(F.lit(0), F.size("items") - 1)
    without = F.transform(places, lambda i: F.filter("items", lambda x, j: j != i))
    return candidates.select("items", F.explode(without).alias("projection"))


def prune_level(candidates: DataFrame, known: DataFrame) -> DataFrame:
    """Candidates without a projection missing from ``known`` (items): anti-joins only."""
    missing = projections(candidates).join(known.select(F.col("items").alias("projection")), "projection", "left_anti").select("items").distinct()
    return candidates.join(missing, "items", "left_anti")
