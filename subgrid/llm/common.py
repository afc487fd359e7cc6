"""Helpers that the corpus operators share."""

from __future__ import annotations

import atexit
import ctypes
import shutil
import sys
import tempfile
import types
import uuid
from contextlib import contextmanager

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

#: A join side is broadcast only if it has been counted and stays below this many estimated bytes.
BROADCAST_BYTES = 32 << 20


def shared_dir(spark: SparkSession) -> str:
    """Folder that driver and executors share: ``spark.checkpoint.dir``; where that is unset, a temporary one in local mode, else RuntimeError."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if found:
        return found
    if not spark.sparkContext.master.split("[")[0] == "local":
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    held = worker_cache()
    if "shared_dir" not in held:
        held["shared_dir"] = tempfile.mkdtemp(prefix="subgrid-")
        atexit.register(shutil.rmtree, held["shared_dir"], True)
    return "file://" + held["shared_dir"]


def worker_cache() -> dict:
    """A dictionary that outlives single tasks of a Python process."""
    name = "_subgrid_process_cache"
    module = sys.modules.setdefault(name, types.ModuleType(name))
    return module.__dict__.setdefault("held", {})


@contextmanager
def small_batches(spark: SparkSession, rows: int = 1000):
    """While this holds, whole texts go to Python in Arrow batches of at most ``rows``: buffers outside the heap stay small."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(name)
    spark.conf.set(name, str(min(rows, int(before)) if int(before) > 0 else rows))
    try:
        yield
    finally:
        spark.conf.set(name, before)


def cut(df: DataFrame, tag: str, rows: int = 1000) -> DataFrame:
    """Write ``df`` as Parquet into the shared folder and read it back: lineage ends here and lost executors cost nothing.

    ``rows``: the most that an Arrow batch has, small where whole texts go to Python.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark).rstrip('/')}/subgrid-{tag}-{uuid.uuid4().hex}"
    with small_batches(spark, rows):
        df.write.option("compression", "zstd").option("mapreduce.fileoutputcommitter.marksuccessfuljobs", "false").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def bounded_join(big: DataFrame, small: DataFrame, on: list[str], how: str, row_bytes: int, rows: int | None = None) -> DataFrame:
    """Join with ``small`` broadcast if its counted rows fit ``BROADCAST_BYTES``, else by shuffle (AQE splits skewed keys)."""
    rows = small.count() if rows is None else rows
    if rows * row_bytes <= BROADCAST_BYTES:
        return big.join(F.broadcast(small), on, how)
    return big.join(small, on, how)


def slices(batches, rows: int = 1000):
    """Arrow batches in slices, so that Python holds few whole texts at a time; freed memory goes back at the end."""
    for batch in batches:
        for a in range(0, batch.num_rows, rows):
            yield batch.slice(a, rows)
    trim()


def trim() -> None:
    """Give freed memory of this process back to the system, where its C library can."""
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):
        pass


def text_bytes(text: Column) -> Column:
    """UTF-8 bytes of a text; null counts as empty."""
    return F.coalesce(text, F.lit("")).cast("binary")


def ranked(df: DataFrame, group: list[str], order: list[str], out: str, buckets: int = 512, bucket: Column | None = None) -> DataFrame:
    """Gapless positions from 0 inside each group without ever putting a whole group into one task.

    Rows are dealt to ``buckets`` hash ranges of ``order``, or by ``bucket``; positions run bucket by bucket. The
    table of bucket sizes has at most groups x buckets rows. Rows that tie in ``order`` take
    neighbouring positions in any order.
    """
    b, n, before, at = f"__{out}_b", f"__{out}_n", f"__{out}_before", f"__{out}_at"
    dealt = df.withColumn(b, F.pmod(F.xxhash64(*order), F.lit(buckets)).cast("int") if bucket is None else bucket)
    sizes = dealt.groupBy(*group, b).agg(F.count(F.lit(1)).alias(n))
    starts = Window.partitionBy(*group).orderBy(b).rowsBetween(Window.unboundedPreceding, -1)
    sizes = sizes.withColumn(before, F.coalesce(F.sum(n).over(starts), F.lit(0))).drop(n)
    inside = Window.partitionBy(*group, b).orderBy(*order)
    dealt = dealt.withColumn(at, F.row_number().over(inside))
    same = F.lit(True)
    sizes = sizes.select(*[F.col(c).alias(f"__r_{c}") for c in [*group, b]], before)
    for c in [*group, b]:
        same = same & dealt[c].eqNullSafe(sizes[f"__r_{c}"])
    joined = dealt.join(sizes, same, "left")
    return joined.withColumn(out, F.col(before) + F.col(at) - 1).select(*df.columns, out)
