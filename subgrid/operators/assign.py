"""Which points belong to which clusters."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Units are broadcast to find members up to this many; beyond, both sides are shuffled by subspace and bins.
MAX_UNITS = 500_000


def members(binned: DataFrame, clusters: DataFrame, key: list[str]) -> DataFrame:
    """(key.., subspace, cluster_id): one row for every cluster that a point is in, so a point may have several or none.

    Every row makes one small array of bins per subspace that holds clusters, met with the units: broadcast if they are few, else by shuffle.
    """
    spaces = [tuple(r["subspace"]) for r in clusters.select("subspace").distinct().collect()]
    if not spaces:
        return binned.select(*key, F.lit(None).cast("array<int>").alias("subspace"), F.lit(None).cast("int").alias("cluster_id")).limit(0)
    whole = [F.struct(F.array(*[F.lit(d) for d in s]).alias("subspace"), F.array(*[F.col(f"b{d}").cast("int") for d in s]).alias("bins")) for s in sorted(spaces)]
    rows = binned.select(*key, F.explode(F.array(*whole)).alias("x")).select(*key, "x.subspace", "x.bins").where(~F.exists("bins", lambda b: b.isNull()))
    units = clusters.select("subspace", "bins", "cluster_id")
    return rows.join(F.broadcast(units) if clusters.count() <= MAX_UNITS else units, ["subspace", "bins"]).select(*key, "subspace", "cluster_id")
