"""Counting candidate units over binned rows. All strategies give the same counts."""

from __future__ import annotations

import math
from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

STRATEGIES = ("cells", "subspace", "bitmap", "cube", "histogram")
ROWS = 1 << 16
#: Counters of one pass of the histogram strategy in a task, and cells of a subspace that it takes.
COUNTERS, CELLS = 32_000_000, 20_000
#: Candidates that are listed one by one; with more, the strategy that needs no list is chosen.
LISTED = 300_000


def bin_columns(binned: DataFrame) -> list[str]:
    return [c for c in binned.columns if c[0] == "b" and c[1:].isdigit()]


def build_cells(binned: DataFrame, useful: dict[int, list[int]] | None = None) -> DataFrame:
    """(b.., n): rows with equal bins as one. Bins that no dense unit uses become null, dims without any are left out."""
    cols = bin_columns(binned) if useful is None else [f"b{i}" for i in sorted(useful)]
    n = F.sum("n") if "n" in binned.columns else F.count(F.lit(1))
    kept = [F.col(c) if useful is None else F.when(F.col(c).isin(useful[int(c[1:])]), F.col(c)).alias(c) for c in cols]
    weight = ["n"] if "n" in binned.columns else []
    return binned.select(*kept, *weight).groupBy(*cols).agg(n.cast("long").alias("n"))


def level_one(binned: DataFrame) -> DataFrame:
    """(dim, bin, n) of every non-empty interval: one pass, dims x xi counters a task."""
    cols = bin_columns(binned)
    items = F.array(*[F.struct(F.lit(int(c[1:])).alias("dim"), F.col(c).cast("int").alias("bin")) for c in cols])
    weight = F.col("n") if "n" in binned.columns else F.lit(1)
    exploded = binned.select(F.explode(items).alias("x"), weight.cast("long").alias("w"))
    return exploded.where(F.col("x.bin").isNotNull()).groupBy(F.col("x.dim").alias("dim"), F.col("x.bin").alias("bin")).agg(F.sum("w").alias("n"))


def _by_subspace(candidates: list[tuple]) -> dict[tuple, list[int]]:
    out: dict[tuple, list[int]] = defaultdict(list)
    for i, items in enumerate(candidates):
        out[tuple(d for d, _ in items)].append(i)
    return out


def count_subspaces(binned: DataFrame, candidates: list[tuple]) -> DataFrame:
    """Per row, one key for every candidate subspace, met with the broadcast candidates; only their partial counts are shuffled."""
    spark = binned.sparkSession
    groups = _by_subspace(candidates)
    table, keys = [], []
    for sid, (subspace, members) in enumerate(groups.items()):
        size = [1 + max(candidates[i][p][1] for i in members) for p in range(len(subspace))]
        step = [1] * len(size)
        for p in range(len(size) - 2, -1, -1):
            step[p] = step[p + 1] * size[p + 1]
        if step[0] * size[0] >= 1 << 62:
            raise ValueError("a unit's key exceeds 62 bits; use the bitmap strategy")
        key = F.lit(0).cast("long")
        inside = F.lit(True)
        for d, s, w in zip(subspace, size, step, strict=True):
            key = key + F.col(f"b{d}").cast("long") * F.lit(w)
            inside = inside & (F.col(f"b{d}") < s)
        keys.append(F.struct(F.lit(sid).alias("sid"), F.when(inside, key).alias("key")))
        table += [(sid, sum(b * w for (_, b), w in zip(candidates[i], step, strict=True)), i) for i in members]
    small = F.broadcast(spark.createDataFrame(table, "sid int, key long, candidate long"))
    weight = F.col("n") if "n" in binned.columns else F.lit(1)
    rows = binned.select(F.explode(F.array(*keys)).alias("x"), weight.cast("long").alias("w")).select("x.sid", "x.key", "w").where("key IS NOT NULL")
    return rows.join(small, ["sid", "key"]).groupBy("candidate").agg(F.sum("w").alias("n"))


def count_bitmap(binned: DataFrame, candidates: list[tuple]) -> DataFrame:
    """Arrow batches as one bit vector per (dim, bin); candidates are ANDs along shared prefixes. Counts are summed by candidate."""
    items = sorted({x for c in candidates for x in c})
    number = {x: i for i, x in enumerate(items)}
    rows = np.array([[number[x] for x in c] for c in candidates], np.int32)
    order = np.lexsort(rows.T[::-1])
    rows = rows[order]
    dims = sorted({d for d, _ in items})
    weighted = "n" in binned.columns
    cols = [f"b{d}" for d in dims]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(len(rows), np.int64)
        k = rows.shape[1]
        fresh = np.concatenate([[True], (rows[1:, :-1] != rows[:-1, :-1]).any(1)]) if k > 1 else np.arange(len(rows)) == 0
        starts = np.concatenate([np.flatnonzero(fresh), [len(rows)]])

        def add(parts: list[pa.RecordBatch]) -> None:
            table = pa.Table.from_batches(parts)
            column = {d: table.column(c).fill_null(-1).to_numpy() for d, c in zip(dims, cols, strict=True)}
            n = table.num_rows
            if weighted:
                weight = table.column("n").to_numpy().astype(np.float64)
                masks = np.stack([column[d] == b for d, b in items])
            pad = -n % 64
            if not weighted:
                masks = np.stack([np.packbits(np.concatenate([column[d] == b, np.zeros(pad, bool)])).view(np.uint64) for d, b in items])
            stack: list[tuple[int, np.ndarray]] = []
            for a, z in zip(starts[:-1], starts[1:], strict=True):
                prefix = rows[a, :-1]
                same = 0
                while same < len(stack) and same < len(prefix) and stack[same][0] == prefix[same]:
                    same += 1
                del stack[same:]
                for p in prefix[same:]:
                    stack.append((p, masks[p] & stack[-1][1] if stack else masks[p]))
                last = masks[rows[a:z, -1]]
                both = last & stack[-1][1] if stack else last
                total[a:z] += np.rint(both @ weight).astype(np.int64) if weighted else np.bitwise_count(both).sum(1, dtype=np.int64)

        held: list[pa.RecordBatch] = []
        size = 0
        for batch in batches:
            held.append(batch)
            size += batch.num_rows
            if size >= ROWS:
                add(held)
                held, size = [], 0
        if size:
            add(held)
        seen = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(order[seen].astype(np.int64)), pa.array(total[seen])], names=["candidate", "n"])

    return binned.select(*cols, *(["n"] if weighted else [])).mapInArrow(run, "candidate long, n long").groupBy("candidate").agg(F.sum("n").alias("n"))


def count_cube(binned: DataFrame, candidates: list[tuple]) -> DataFrame:
    """Grouping sets over the candidate subspaces, then a join with the candidates: an oracle for few dims."""
    spark, groups = binned.sparkSession, _by_subspace(candidates)
    dims = sorted({d for s in groups for d in s})
    cols = [f"b{d}" for d in dims]
    n = F.sum("n") if "n" in binned.columns else F.count(F.lit(1))
    sets = [[F.col(f"b{d}") for d in s] for s in groups]
    counted = binned.groupingSets(sets, *cols).agg(n.cast("long").alias("n"), F.grouping_id().alias("gid"))
    width = len(cols)
    table = []
    for s, members in groups.items():
        gid = sum(1 << (width - 1 - p) for p, d in enumerate(dims) if d not in s)
        for i in members:
            at = dict(candidates[i])
            table.append((gid, *[at.get(d) for d in dims], i))
    small = F.broadcast(spark.createDataFrame(table, "g long, " + ", ".join(f"c{d} int" for d in dims) + ", candidate long"))
    same = F.col("gid") == F.col("g")
    for d in dims:
        same = same & F.col(f"b{d}").eqNullSafe(F.col(f"c{d}"))
    return counted.join(small, same).select("candidate", "n")


def choose(n_candidates: int, n_subspaces: int, d: int, weighted: bool) -> str:
    """Cheapest strategy by how much each row costs: explode one key a subspace, or AND a bit a candidate."""
    if weighted:
        return "subspace" if n_subspaces <= 512 else "bitmap"
    return "subspace" if n_subspaces <= 24 else "bitmap"


def count_candidates(binned: DataFrame, candidates: list[tuple], how: str = "auto") -> DataFrame:
    """(candidate, n) for every candidate that holds a row; ``binned`` may have counts ``n`` of its own."""
    if how == "auto":
        how = choose(len(candidates), len(_by_subspace(candidates)), len(bin_columns(binned)), "n" in binned.columns)
    counters = {"cells": count_subspaces, "subspace": count_subspaces, "bitmap": count_bitmap, "cube": count_cube}
    if how not in counters:
        raise ValueError(f"counting {how}")
    return counters[how](binned, candidates)


def count_batched(binned: DataFrame, candidates: list[tuple], batch_units: int, how: str = "auto") -> Iterator[list[tuple[int, int]]]:
    """(candidate, n) lists, one pass over the rows for every ``batch_units`` candidates: memory holds one batch."""
    for start in range(0, len(candidates), batch_units):
        got = count_candidates(binned, candidates[start : start + batch_units], how).collect()
        yield [(start + r["candidate"], r["n"]) for r in got]


def histogram_cells(space: tuple[int, ...], sizes: list[int]) -> int:
    """Counters of a subspace: one per cell, and one slot a dimension for missing bins."""
    return math.prod(sizes[d] + 1 for d in space)


def count_histograms(binned: DataFrame, spaces: list[tuple[int, ...]], sizes: list[int], limits: list[int]) -> DataFrame:
    """(space, cell, n): cells with at least ``limits`` rows of whole subspaces, for levels where most cells are candidates.

    A task counts every cell of every subspace in arrays and sends one array a subspace; they meet by subspace. ``cell`` is the position in the subspace's array, the last dimension fastest. ``sizes``: bins by dimension.
    """
    weighted = "n" in binned.columns
    dims = sorted({d for s in spaces for d in s})
    cols = [f"b{d}" for d in dims]
    kind = "<i8" if weighted else "<i4"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = [np.zeros(histogram_cells(s, sizes), kind) for s in spaces]
        held: list[pa.RecordBatch] = []
        size = seen = 0

        def add() -> None:
            table = pa.Table.from_batches(held)
            column = {d: table.column(c).cast(pa.int64()).fill_null(sizes[d]).to_numpy() for d, c in zip(dims, cols, strict=True)}
            weight = table.column("n").to_numpy() if weighted else None
            stack: list[np.ndarray] = []
            before: tuple[int, ...] = ()
            for s, out in zip(spaces, total, strict=True):
                same = next((i for i, (a, b) in enumerate(zip(s[:-1], before[:-1], strict=False)) if a != b), min(len(s), len(before)) - 1 if before else 0)
                del stack[same:]
                for d in s[same:-1]:
                    stack.append(stack[-1] * (sizes[d] + 1) + column[d] if stack else column[d])
                key = stack[-1] * (sizes[s[-1]] + 1) + column[s[-1]] if stack else column[s[-1]]
                out += np.bincount(key, weight, len(out)).astype(kind)
                before = s

        for batch in batches:
            held.append(batch)
            size += batch.num_rows
            seen += batch.num_rows
            if size >= ROWS:
                add()
                held, size = [], 0
        if size:
            add()
        for at in range(0, len(spaces) if seen else 0, 256):
            part = total[at : at + 256]
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(at, at + len(part), dtype=np.int32)), pa.array([x.tobytes() for x in part], pa.binary())], names=["space", "counts"])

    def summed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        space, total = None, np.zeros(0, np.int64)

        def found() -> pa.RecordBatch:
            shape = [sizes[d] + 1 for d in spaces[space]]
            whole = np.ones(shape, bool)
            for axis in range(len(shape)):
                whole[(slice(None),) * axis + (-1,)] = False
            at = np.flatnonzero((total >= max(1, limits[space])) & whole.ravel())
            cell = np.ravel_multi_index(np.unravel_index(at, shape), [n - 1 for n in shape])
            return pa.RecordBatch.from_arrays([pa.array(np.full(len(at), space, np.int32)), pa.array(cell.astype(np.int64)), pa.array(total[at])], names=["space", "cell", "n"])

        for batch in batches:
            for s, counts in zip(batch.column("space").to_pylist(), batch.column("counts").to_pylist(), strict=True):
                if s != space:
                    if space is not None:
                        yield found()
                    space, total = s, np.zeros(len(counts) // np.dtype(kind).itemsize, np.int64)
                total += np.frombuffer(counts, kind)
        if space is not None:
            yield found()

    parts = binned.select(*cols, *(["n"] if weighted else [])).mapInArrow(run, "space int, counts binary")
    return parts.repartition("space").sortWithinPartitions("space").mapInArrow(summed, "space int, cell long, n long")


def count_spaces(binned: DataFrame, spaces: list[tuple[int, ...]], sizes: list[int], limits: list[int]) -> tuple[int, Iterator[tuple[tuple[int, ...], tuple[int, ...], int]]]:
    """Passes over the rows, as many as COUNTERS asks for, and (subspace, bins, n) of the cells with at least ``limits`` rows."""
    starts, held = [0], 0
    for i, s in enumerate(spaces):
        held += (own := histogram_cells(s, sizes))
        if held > COUNTERS and i > starts[-1]:
            starts.append(i)
            held = own

    def found() -> Iterator[tuple[tuple[int, ...], tuple[int, ...], int]]:
        for start, stop in zip(starts, [*starts[1:], len(spaces)], strict=True):
            got = count_histograms(binned, spaces[start:stop], sizes, limits[start:stop]).toArrow()
            for space, cell, n in zip(*(got.column(c).to_pylist() for c in ("space", "cell", "n")), strict=True):
                s = spaces[start + space]
                yield s, tuple(map(int, np.unravel_index(cell, [sizes[d] for d in s]))), n

    return len(starts), found()
