"""Planted clusters with values that are a fixed function of a row's id.

Ten of eleven rows belong to a cluster, which is uniform in its box and spread over the whole range elsewhere; the
eleventh is noise. md5 makes the same numbers on any engine; ``hash_how='xx'`` is cheaper and for large tables.
"""

from __future__ import annotations

import random
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from subgrid.functions.grid import Dimension, Grid

Box = dict[int, tuple[int, int]]
#: The ten-dimensional fixture's boxes.
P10: list[Box] = [
    {0: (10, 30), 3: (40, 60), 4: (20, 30), 5: (70, 80), 7: (50, 60)},
    {1: (60, 80), 4: (50, 70), 5: (10, 20), 7: (20, 30), 8: (80, 90)},
    {0: (50, 70), 2: (10, 30), 3: (80, 90), 6: (30, 40), 7: (0, 10)},
    {0: (80, 100), 2: (60, 80), 4: (0, 10), 8: (40, 50), 9: (20, 30)},
    {1: (20, 40), 3: (0, 20), 5: (40, 50), 6: (90, 100), 9: (70, 80)},
]


@dataclass(frozen=True)
class Planted:
    d: int
    boxes: tuple
    seed: int = 42

    def grid(self, xi: int = 10) -> Grid:
        return Grid(tuple(Dimension(f"a{j}", "numeric", 0.0, 100.0, xi, False) for j in range(self.d)))


def family(d: int, clusters: int = 5, k: int = 5, wide: int = 2, seed: int = 42) -> Planted:
    """``clusters`` boxes of ``k`` of ``d`` dims from a seeded draw: the first ``wide`` dims 20 wide, the others 10."""
    if d == 10 and (clusters, k, wide, seed) == (5, 5, 2, 42):
        return Planted(10, tuple(tuple(b.items()) for b in P10))
    rng, boxes = random.Random(1000 * d + 10 * k + seed), []
    for _ in range(clusters):
        dims = sorted(rng.sample(range(d), k))
        box = {}
        for i, j in enumerate(dims):
            w = 20 if i < wide else 10
            lo = 10 * rng.randrange(0, (100 - w) // 10 + 1)
            box[j] = (lo, lo + w)
        boxes.append(tuple(box.items()))
    return Planted(d, tuple(boxes))


def uniform(id_: Column, j: int, seed: int = 42, how: str = "md5") -> Column:
    """A number in [0, 1) from an id and a column number."""
    if how == "xx":
        return F.shiftrightunsigned(F.xxhash64(id_, F.lit(j), F.lit(seed)), 11).cast("double") / F.lit(float(1 << 53))
    text = F.concat_ws("|", id_.cast("string"), F.lit(str(j)), F.lit(str(seed)))
    return F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("double") / F.lit(4294967296.0)


def plant(ids: DataFrame, planted: Planted, id_column: str = "id", how: str = "md5", missing: float = 0.0) -> DataFrame:
    """(id, cluster, a0..): cluster is null for noise. ``missing`` is the share of values that are null."""
    id_ = F.col(id_column)
    n = len(planted.boxes)
    cluster = F.when(id_ % 11 < 10, ((F.floor(id_ / 11) * 10 + id_ % 11) % n).cast("int"))
    # Numbers first, values after: a projection that repeats a number's expression in every box is too much code to be compiled.
    base = ids.select(id_.alias("id"), cluster.alias("cluster"))
    base = base.select("id", "cluster", *[uniform(F.col("id"), j, planted.seed, how).alias(f"u{j}") for j in range(planted.d)])
    columns = []
    for j in range(planted.d):
        u = F.col(f"u{j}")
        value = F.lit(100.0) * u
        for c, box in enumerate(planted.boxes):
            if j in dict(box):
                lo, hi = dict(box)[j]
                value = F.when(F.col("cluster") == c, F.lit(float(lo)) + F.lit(float(hi - lo)) * u).otherwise(value)
        if missing:
            value = F.when(uniform(F.col("id"), j + 1000, planted.seed, how) >= missing, value)
        columns.append(value.alias(f"a{j}"))
    return base.select("id", "cluster", *columns)


def replicate(ids: DataFrame, id_column: str, times: int, n: int) -> DataFrame:
    """``times`` copies of a contiguous key of ``n`` rows, ids shifted by n each."""
    return ids.select(F.explode(F.sequence(F.lit(0), F.lit(times - 1))).alias("r"), id_column).select((F.col(id_column) + F.col("r") * F.lit(n)).alias("id"))


def centres(planted: Planted, n_rows: int) -> tuple[list[list[float]], list[float]]:
    """Centres of the boxes in the whole space, and how many of ``n_rows`` rows each has."""
    out = []
    for box in planted.boxes:
        own = dict(box)
        out.append([sum(own[j]) / 2 if j in own else 50.0 for j in range(planted.d)])
    return out, [n_rows * 10 / 11 / len(planted.boxes)] * len(planted.boxes)


def truth(spark: SparkSession, planted: Planted, xi: int = 10) -> DataFrame:
    """(truth_id, subspace, lo_bins, hi_bins) of the boxes."""
    rows = []
    for c, box in enumerate(planted.boxes):
        dims = sorted(box)
        rows.append((c, [j for j, _ in dims], [b[0] * xi // 100 for _, b in dims], [-(-b[1] * xi // 100) for _, b in dims]))
    return spark.createDataFrame(rows, "truth_id int, subspace array<int>, lo_bins array<int>, hi_bins array<int>")


def sql_uniform(id_: str, j: int, seed: int = 42) -> str:
    return f"(('0x' || substr(md5({id_} || '|{j}|{seed}'), 1, 8))::BIGINT / 4294967296.0::DOUBLE)"


def sql_plant(table: str, key: str, planted: Planted, missing: float = 0.0) -> str:
    """The same rows as SQL for DuckDB."""
    n = len(planted.boxes)
    out = []
    for j in range(planted.d):
        u = sql_uniform("id", j, planted.seed)
        cases = "".join(f" WHEN cluster = {c} THEN {float(dict(box)[j][0])}::DOUBLE + {float(dict(box)[j][1] - dict(box)[j][0])}::DOUBLE * {u}" for c, box in enumerate(planted.boxes) if j in dict(box))
        value = f"CASE{cases} ELSE 100.0::DOUBLE * {u} END" if cases else f"100.0::DOUBLE * {u}"
        if missing:
            value = f"CASE WHEN {sql_uniform('id', j + 1000, planted.seed)} >= {missing}::DOUBLE THEN {value} END"
        out.append(f"{value} AS a{j}")
    return f"SELECT id, cluster, {', '.join(out)} FROM (SELECT {key} AS id, CASE WHEN {key} % 11 < 10 THEN CAST((({key} // 11) * 10 + {key} % 11) % {n} AS INTEGER) END AS cluster FROM {table})"


class PlantedSource(DataSource):
    """``spark.read.format("planted").option("rows", n).option("d", 10).load()``: rows of a planted family, made on the executors."""

    @classmethod
    def name(cls) -> str:
        return "planted"

    def schema(self) -> str:
        return "id long, cluster int, " + ", ".join(f"a{j} double" for j in range(int(self.options.get("d", "10"))))

    def reader(self, schema):
        return _PlantedReader(int(self.options.get("rows", "1000")), int(self.options.get("d", "10")), int(self.options.get("parts", "4")))


class _Range(InputPartition):
    def __init__(self, start: int, stop: int) -> None:
        self.start, self.stop = start, stop


class _PlantedReader(DataSourceReader):
    def __init__(self, rows: int, d: int, parts: int) -> None:
        self.rows, self.planted, self.parts = rows, family(d), parts

    def partitions(self):
        return [_Range(self.rows * p // self.parts, self.rows * (p + 1) // self.parts) for p in range(self.parts)]

    def read(self, partition):
        import hashlib

        n = len(self.planted.boxes)
        for i in range(partition.start, partition.stop):
            cluster = (i // 11 * 10 + i % 11) % n if i % 11 < 10 else None
            box = dict(self.planted.boxes[cluster]) if cluster is not None else {}
            values = []
            for j in range(self.planted.d):
                u = int(hashlib.md5(f"{i}|{j}|{self.planted.seed}".encode()).hexdigest()[:8], 16) / 4294967296.0
                lo, hi = box.get(j, (0, 100))
                values.append(lo + (hi - lo) * u if j in box else 100.0 * u)
            yield (i, cluster, *values)
