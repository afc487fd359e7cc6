"""Dense units of all subspaces, level by level."""

from __future__ import annotations

import time
from collections import defaultdict
from collections.abc import Iterable
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subgrid.functions.grid import Grid, threshold
from subgrid.operators import candidates as cand
from subgrid.operators import counting, prune

UNIT_SCHEMA = "k int, subspace array<int>, bins array<int>, n long, selectivity double, selected boolean"
LEVEL_SCHEMA = "k int, n_candidates_raw long, n_candidates long, n_dense long, n_subspaces long, n_pruned long, passes int, strategy string, seconds double"
Unit = tuple[tuple[int, int], ...]


@dataclass
class DenseUnits:
    """Dense units by level, as {items: count}, those in pruned subspaces included; ``kept`` are the subspaces that stay."""

    n_rows: int
    levels: dict[int, dict[Unit, int]] = field(default_factory=dict)
    kept: dict[int, set] = field(default_factory=dict)
    stats: list[tuple] = field(default_factory=list)

    def rows(self) -> list[tuple]:
        out = []
        for k, units in self.levels.items():
            for items, n in sorted(units.items()):
                s = tuple(d for d, _ in items)
                out.append((k, list(s), [b for _, b in items], n, n / self.n_rows if self.n_rows else 0.0, s in self.kept[k]))
        return out

    def frame(self, spark) -> DataFrame:
        return spark.createDataFrame(self.rows(), UNIT_SCHEMA)

    def level_frame(self, spark) -> DataFrame:
        return spark.createDataFrame(self.stats, LEVEL_SCHEMA)


def level1(binned: DataFrame, grid: Grid, n_rows: int, tau, scaling: str = "reference_max", strict: bool = True) -> dict[Unit, int]:
    limit = {i: threshold(grid, (i,), tau, n_rows, scaling) for i in range(len(grid))}
    return {((r["dim"], r["bin"]),): r["n"] for r in counting.level_one(binned).collect() if is_dense(r["n"], limit[r["dim"]], tau, n_rows, strict)}


def is_dense(n: int, limit: int, tau, n_rows: int, strict: bool) -> bool:
    """More than the limit; without ``strict`` an exact share of tau is enough."""
    if strict:
        return n > limit
    from subgrid.functions.grid import exact

    return n > limit or (n == limit and n > 0 and exact(tau) * n_rows == limit)


def space_candidates(known: Iterable[Unit], against: Iterable[Unit] | None = None, inside: list[tuple[int, ...]] | None = None, most: int | None = None) -> tuple[int, int, dict[tuple[int, ...], np.ndarray | None]]:
    """How many pairs the plain join makes, how many candidates the next level has, and these by subspace as rows of bins: None beyond ``most`` candidates. ``inside``: only subspaces of these."""
    spaces = cand.by_space(known)
    if not spaces:
        return 0, 0, {}
    checked = spaces if against is None else cand.by_space(against)
    base = 1 + max(int(rows.max()) for rows in [*spaces.values(), *checked.values()])
    n, found = 0, {}
    for s in cand.join_spaces(checked):
        if s[:-1] in spaces and s[:-2] + s[-1:] in spaces and (inside is None or any(set(s) <= set(x) for x in inside)):
            rows = cand.join_units(s, spaces, checked, base)
            n += len(rows)
            if len(rows):
                found[s] = rows if most is None or n <= most else None
    return cand.count_joined(spaces), n, found


def _units(found: dict[tuple[int, ...], np.ndarray]) -> list[Unit]:
    return [tuple(zip(s, map(int, bins), strict=True)) for s, rows in found.items() for bins in rows]


def local_candidates(known: list[Unit], against: set | list[Unit] | None = None) -> tuple[int, list[Unit]]:
    """Raw number and pruned list of the next level's candidates."""
    raw, _, found = space_candidates(known, against)
    return raw, _units(found)


def _spread(rows: DataFrame, least: int = 20_000) -> tuple[int, DataFrame]:
    """Number of rows, and the persisted rows themselves, dealt to as many partitions as there are cores if they lie in fewer: a small file is one partition, and every level would run in one task."""
    own = F.sum("n") if "n" in rows.columns else F.count(F.lit(1))
    n, held, parts = rows.groupBy(F.spark_partition_id()).agg(own.alias("n"), F.count(F.lit(1)).alias("rows")).agg(F.sum("n"), F.sum("rows"), F.count(F.lit(1))).first()
    cores = rows.sparkSession.sparkContext.defaultParallelism
    if (held or 0) < least or parts >= cores:
        return n or 0, rows
    dealt = rows.repartition(cores).persist()
    dealt.count()
    rows.unpersist()
    return n, dealt


def find_dense_units(binned: DataFrame, grid: Grid, tau, *, scaling: str = "reference_max", strict: bool = True, max_k: int | None = None, prune_how: str | None = None, prune_from_level: int = 2, prune_against: str = "dense", prune_units: str = "count", bits: str = "zero", counting_how: str = "auto", batch: int | None = None, levels_per_pass: int = 1, subspaces: list[tuple[int, ...]] | None = None, max_candidates: int = 5_000_000) -> DenseUnits:
    """All dense units of ``binned`` rows.

    One pass over the rows a level (``levels_per_pass`` > 1 counts candidates of candidates in the same pass). ``prune_how``: None,
    ``mdl`` or ``top:q`` (the best share q of subspaces). ``batch`` counts that many candidates at a time. ``counting_how='cells'`` first merges rows with equal
    bins and drops bins that no unit uses. ``'histogram'`` counts all cells of the candidate subspaces, and ``'auto'`` does so on levels where these hold so many candidates that listing them costs more.
    The driver holds dense units and listed candidates only; too many raise ValueError.
    """
    if prune_against not in ("dense", "candidates"):
        raise ValueError(f"prune_against {prune_against}")
    t0 = time.time()
    rows = counting.build_cells(binned) if counting_how == "cells" else binned
    rows = rows.persist()
    try:
        n_rows, rows = _spread(rows)
        out = DenseUnits(n_rows)
        found = level1(rows, grid, n_rows, tau, scaling, strict)
        _close(out, 1, found, (len(found), len(found)), 1, "one", t0, prune_how, prune_from_level, prune_units, bits)
        k, candidates_below = 1, list(found)
        limits: dict[tuple, int] = {}
        n_bins = [d.n_bins for d in grid.dims]
        while found and (max_k is None or k < max_k):
            live = [u for u in found if tuple(d for d, _ in u) in out.kept[k]]
            if subspaces is not None:
                live = [u for u in live if any({d for d, _ in u} <= set(s) for s in subspaces)]
            t0, pending, base, against = time.time(), [], live, (candidates_below if prune_against == "candidates" and k > 1 else None)
            sizes = []
            cells = max((counting.histogram_cells(s, n_bins) for s in cand.join_spaces(cand.by_space(live))), default=0) if levels_per_pass == 1 and against is None and prune_against == "dense" and batch is None and counting_how in ("auto", "histogram") else 0
            if cells and (cells <= counting.CELLS or counting_how == "histogram"):
                raw, n_wanted, spaces = space_candidates(live, None, subspaces, 0 if counting_how == "histogram" else counting.LISTED)
                if not spaces:
                    break
                if n_wanted > counting.LISTED or counting_how == "histogram":
                    if len(spaces) > max_candidates:
                        raise ValueError(f"{len(spaces)} candidate subspaces at level {k + 1} exceed max_candidates={max_candidates}: raise tau or prune")
                    k, found = k + 1, {}
                    limits |= {s: threshold(grid, s, tau, n_rows, scaling) for s in spaces if s not in limits}
                    n_passes, dense_cells = counting.count_spaces(rows, list(spaces), n_bins, [limits[s] + strict for s in spaces])
                    for s, cell, n in dense_cells:
                        if is_dense(n, limits[s], tau, n_rows, strict):
                            found[tuple(zip(s, cell, strict=True))] = n
                    _close(out, k, found, (raw, n_wanted), n_passes, "histogram", t0, prune_how, prune_from_level, prune_units, bits)
                    continue
            for step in range(levels_per_pass):
                if not base or (max_k is not None and k + step >= max_k):
                    break
                raw, wanted = local_candidates(base, against)
                if subspaces is not None:
                    wanted = [u for u in wanted if any({d for d, _ in u} <= set(s) for s in subspaces)]
                if len(wanted) > max_candidates:
                    raise ValueError(f"{len(wanted)} candidates at level {k + step + 1} exceed max_candidates={max_candidates}: raise tau or prune")
                sizes.append((raw, len(wanted)))
                pending.append(wanted)
                base, against = wanted, None
            if not pending or not pending[0]:
                break
            how = counting_how
            counts: dict[Unit, int] = {}
            passes = 0
            for wanted in pending:
                if not wanted:
                    continue
                if how == "auto":
                    how_now = counting.choose(len(wanted), len({tuple(d for d, _ in u) for u in wanted}), len(grid), "n" in rows.columns)
                else:
                    how_now = how
                for part in counting.count_batched(rows, wanted, batch or max(1, len(wanted)), how_now):
                    counts |= {wanted[c]: n for c, n in part}
                    passes += 1
            candidates_below = pending[-1]
            for step, wanted in enumerate(pending):
                k += 1
                found = {}
                for u in wanted:
                    s = tuple(d for d, _ in u)
                    if s not in limits:
                        limits[s] = threshold(grid, s, tau, n_rows, scaling)
                    if is_dense(n := counts.get(u, 0), limits[s], tau, n_rows, strict):
                        found[u] = n
                _close(out, k, found, sizes[step], passes if not step else 0, how_now, t0, prune_how, prune_from_level, prune_units, bits)
                if not found:
                    break
            if counting_how == "cells" and found:
                useful: dict[int, set] = defaultdict(set)
                for u in found:
                    for d, b in u:
                        useful[d].add(b)
                smaller = counting.build_cells(rows, {d: sorted(b) for d, b in useful.items()}).persist()
                smaller.count()
                rows.unpersist()
                rows = smaller
        return out
    finally:
        rows.unpersist()


def _close(out: DenseUnits, k: int, found: dict[Unit, int], sizes: tuple[int, int], passes: int, how: str, t0: float, prune_how: str | None, first: int, unit: str, reading: str) -> None:
    """Record a level and select its subspaces."""
    covered: dict[tuple, int] = defaultdict(int)
    for u, n in found.items():
        covered[tuple(d for d, _ in u)] += n
    ranked = sorted(covered, key=lambda s: (-covered[s], s))
    keep = len(ranked)
    if prune_how and k >= first and ranked:
        if prune_how == "mdl":
            keep = prune.best_cut(prune.in_units([covered[s] for s in ranked], out.n_rows, unit), reading)
        elif prune_how.startswith("top:"):
            keep = max(1, round(float(prune_how[4:]) * len(ranked)))
        else:
            raise ValueError(f"prune {prune_how}")
    if found:
        out.levels[k], out.kept[k] = found, set(ranked[:keep])
    out.stats.append((k, sizes[0], sizes[1], len(found), len(ranked), len(ranked) - keep, passes, how, round(time.time() - t0, 3)))


def two_pass_local(binned: DataFrame, grid: Grid, tau, chunk: int = 1 << 20, max_units: int = 5_000_000, **options) -> DenseUnits:
    """Two passes: each chunk of a partition finds its own dense units with the same share, then all of these are counted once.

    A unit with more than tau of all rows has more than tau of the rows of some chunk, so none is missed. A task holds ``chunk`` rows at most; more than ``max_units`` distinct local units raise ValueError.
    """
    cols = counting.bin_columns(binned)
    strict, scaling = options.get("strict", True), options.get("scaling", "reference_max")
    kind = pa.list_(pa.struct([("dim", pa.int32()), ("bin", pa.int32())]))

    def found_in(held: list[pa.RecordBatch]) -> list[Unit]:
        table = pa.Table.from_batches(held)
        bins = np.stack([table.column(c).fill_null(-1).to_numpy().astype(np.int32) for c in cols], 1)
        n = len(bins)
        limit = lambda s: threshold(grid, s, tau, n, scaling)
        masks = {(d, b): bins[:, d] == b for d in range(bins.shape[1]) for b in np.unique(bins[:, d]).tolist() if b >= 0}
        level = {(x,): m for x, m in masks.items() if is_dense(int(m.sum()), limit((x[0],)), tau, n, strict)}
        found = list(level)
        while level:
            _, wanted = local_candidates(list(level))
            level = {u: m for u in wanted if is_dense(int((m := level[u[:-1]] & masks[u[-1]]).sum()), limit(tuple(d for d, _ in u)), tau, n, strict)}
            found += list(level)
        return found

    def local(batches):
        held, size = [], 0
        known: set[Unit] = set()
        for batch in batches:
            held.append(batch)
            size += batch.num_rows
            if size >= chunk:
                known.update(found_in(held))
                held, size = [], 0
        if size:
            known.update(found_in(held))
        yield pa.RecordBatch.from_arrays([pa.array([[{"dim": d, "bin": b} for d, b in u] for u in sorted(known)], kind)], names=["items"])

    units = binned.select(*cols).mapInArrow(local, "items array<struct<dim:int,bin:int>>").distinct().limit(max_units + 1).collect()
    if len(units) > max_units:
        raise ValueError(f"more than {max_units} locally dense units: raise tau")
    return _recount(binned, grid, tau, sorted((tuple((x["dim"], x["bin"]) for x in r["items"]) for r in units), key=lambda u: (len(u), u)), strict, scaling)


def sample_then_verify(binned: DataFrame, grid: Grid, tau, fraction: float = 0.1, seed: int = 0, slack: float = 0.8, **options) -> DenseUnits:
    """Search a sample at a lowered threshold, then count what it found on all rows: no false unit, and a unit whose share in the sample falls below slack x tau is missed."""
    from subgrid.functions.grid import exact

    sample = find_dense_units(binned.sample(fraction=fraction, seed=seed), grid, exact(tau) * exact(str(slack)), **options)
    wanted = sorted((u for level in sample.levels.values() for u in level), key=lambda u: (len(u), u))
    return _recount(binned, grid, tau, wanted, options.get("strict", True), options.get("scaling", "reference_max"))


def _recount(binned: DataFrame, grid: Grid, tau, wanted: list[Unit], strict: bool, scaling: str) -> DenseUnits:
    t0 = time.time()
    out = DenseUnits(binned.count())
    by_k: dict[int, list[Unit]] = defaultdict(list)
    for u in wanted:
        by_k[len(u)].append(u)
    for k, units in sorted(by_k.items()):
        got = {units[r["candidate"]]: r["n"] for r in counting.count_candidates(binned, units).collect()}
        found = {u: n for u, n in got.items() if is_dense(n, threshold(grid, tuple(d for d, _ in u), tau, out.n_rows, scaling), tau, out.n_rows, strict)}
        _close(out, k, found, (len(units), len(units)), int(k == 1), "recount", t0, None, 2, "count", "zero")
        if not found:
            break
    return out


def maximal_only(binned: DataFrame, grid: Grid, tau, **options) -> DataFrame:
    """Dense units that are no projection of another dense unit: long candidates, whose pairs are all dense, are counted first; what they settle isn't expanded level by level. More than ``max_cliques`` of them: all units are found level by level instead."""
    spark, max_cliques = binned.sparkSession, options.pop("max_cliques", 20_000)
    strict, scaling = options.get("strict", True), options.get("scaling", "reference_max")
    two = find_dense_units(binned, grid, tau, max_k=2, **options)
    pairs = set(two.levels.get(2, {}))
    near: dict[tuple, set] = defaultdict(set)
    for a, b in pairs:
        near[a].add(b)
        near[b].add(a)
    known: dict[Unit, int] = dict(two.levels.get(1, {})) | dict(two.levels.get(2, {}))
    cliques: set[Unit] = set()

    def grow(held: tuple, open_: set, done: set) -> None:
        if len(cliques) > max_cliques:
            return
        if not open_ and not done:
            if len(held) > 2:
                cliques.add(tuple(sorted(held)))
            return
        pivot = max(open_ | done, key=lambda x: len(near[x] & open_))
        for x in sorted(open_ - near[pivot]):
            grow((*held, x), open_ & near[x], done & near[x])
            open_, done = open_ - {x}, done | {x}

    grow((), set(near), set())
    if len(cliques) > max_cliques:
        known = {u: n for level in find_dense_units(binned, grid, tau, **options).levels.values() for u, n in level.items()}
        cliques.clear()
    dense: dict[Unit, int] = dict(known)
    todo = sorted(cliques, key=lambda u: (-len(u), u))
    seen: set[Unit] = set(known)
    while todo:
        size = len(todo[0])
        now = [u for u in todo if len(u) == size and u not in seen]
        rest = {u for u in todo if len(u) < size}
        now = [u for u in now if not any(set(u) < set(v) for v in dense if len(v) > size)]
        if now:
            got = {now[r["candidate"]]: r["n"] for r in counting.count_candidates(binned, now).collect()}
            for u in now:
                seen.add(u)
                if is_dense(got.get(u, 0), threshold(grid, tuple(d for d, _ in u), tau, two.n_rows, scaling), tau, two.n_rows, strict):
                    dense[u] = got[u]
                elif size > 3:
                    rest |= {u[:i] + u[i + 1 :] for i in range(size)}
        todo = sorted(rest, key=lambda u: (-len(u), u))
    best: list[Unit] = []
    for u in sorted(dense, key=lambda u: (-len(u), u)):
        if not any(set(u) < set(v) for v in best):
            best.append(u)
    rows = [(len(u), [d for d, _ in u], [b for _, b in u], dense[u], dense[u] / two.n_rows, True) for u in best]
    return spark.createDataFrame(rows, UNIT_SCHEMA)


def selectivity(units: DataFrame, n_rows: int) -> DataFrame:
    return units.withColumn("selectivity", F.col("n") / F.lit(n_rows))
