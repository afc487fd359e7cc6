"""Unit counts of unbounded tables: declared grids, windows, watermarks, and clusters of the running state."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subgrid.functions.grid import Grid, assign_bins
from subgrid.operators import components, dense


def declared_only(grid: Grid) -> None:
    """A stream's grid can't follow its data: last intervals must be open and bounds declared."""
    for d in grid.dims:
        if d.closed_last and d.kind != "categorical":
            raise ValueError(f"dimension {d.name}: streams need declared bounds")


def windowed_units(stream: DataFrame, grid: Grid, time: str, window: str, slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """(start, dim, bin, n): one-dimensional unit counts by event-time window; rows later than ``late`` are dropped."""
    declared_only(grid)
    binned = assign_bins(stream.withWatermark(time, late), grid, [time])
    items = F.array(*[F.struct(F.lit(i).alias("dim"), F.col(f"b{i}").cast("int").alias("bin")) for i in range(len(grid))])
    span = F.window(time, window, slide) if slide else F.window(time, window)
    rows = binned.select(time, F.explode(items).alias("x")).where("x.bin IS NOT NULL")
    return rows.groupBy(span.alias("w"), F.col("x.dim").alias("dim"), F.col("x.bin").alias("bin")).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "dim", "bin", "n")


def sessions(stream: DataFrame, time: str, key: str, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    """(key, start, end, n): bursts of rows of a key with no gap longer than ``gap``."""
    return stream.withWatermark(time, late).groupBy(F.session_window(time, gap).alias("w"), key).agg(F.count(F.lit(1)).alias("n")).select(key, F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def once(stream: DataFrame, keys: list[str], time: str, late: str = "1 hour") -> DataFrame:
    """Each key once within the watermark."""
    return stream.withWatermark(time, late).dropDuplicatesWithinWatermark(keys)


def state_cells(stream: DataFrame, grid: Grid) -> DataFrame:
    """(b.., n): running counts of all cells, for update or complete output. State is at most the number of cells."""
    declared_only(grid)
    binned = assign_bins(stream, grid)
    return binned.groupBy(*binned.columns).agg(F.count(F.lit(1)).alias("n"))


def cluster_each_batch(grid: Grid, tau, sink: Callable[[DataFrame, int], None]) -> Callable[[DataFrame, int], None]:
    """``foreachBatch`` function for complete ``state_cells``: the batch search on the state, clusters to ``sink``."""

    def run(cells: DataFrame, epoch: int) -> None:
        found = dense.find_dense_units(cells, grid, tau)
        sink(components.connected(found.frame(cells.sparkSession)), epoch)

    return run


def drain(stream: DataFrame, mode: str = "complete", **options) -> DataFrame:
    """Run a streaming query over what is there now and return its rows from memory."""
    name = f"drained_{uuid.uuid4().hex}"
    query = stream.writeStream.format("memory").queryName(name).outputMode(mode).options(**options).trigger(availableNow=True).start()
    query.awaitTermination()
    out = stream.sparkSession.table(name)
    return out
