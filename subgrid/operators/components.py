"""Clusters: units of one subspace joined through common faces."""

from __future__ import annotations

from collections.abc import Iterable

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from subgrid.session import settle

CLUSTER_SCHEMA = "k int, subspace array<int>, cluster_id int, bins array<int>, n long"


def label_units(units: Iterable[tuple[int, ...]]) -> tuple[dict[tuple[int, ...], int], int]:
    """Cluster number of every unit, numbered by their smallest unit from 0, and the number of lookups (two a dimension and unit)."""
    label: dict[tuple[int, ...], int] = {}
    waiting, lookups, number = set(units), 0, 0
    for first in sorted(waiting):
        if first in label:
            continue
        label[first], open_ = number, [first]
        while open_:
            unit = open_.pop()
            for axis, place in enumerate(unit):
                for beside in (place - 1, place + 1):
                    lookups += 1
                    other = (*unit[:axis], beside, *unit[axis + 1 :])
                    if other in waiting and other not in label:
                        label[other] = number
                        open_.append(other)
        number += 1
    return label, lookups


def face_edges(units: DataFrame) -> DataFrame:
    """(k, subspace, bins_a, bins_b, dim): pairs that share a face, each once, from right neighbours by an equi-join."""
    steps = F.transform(F.sequence(F.lit(0), F.col("k") - 1), lambda i: F.struct(F.element_at("subspace", (i + 1).cast("int")).alias("dim"), F.transform("bins", lambda b, j: F.when(j == i, b + 1).otherwise(b)).alias("next")))
    shifted = units.select("k", "subspace", F.col("bins").alias("bins_a"), F.explode(steps).alias("s"))
    shifted = shifted.select("k", "subspace", "bins_a", F.col("s.dim").alias("dim"), F.col("s.next").alias("bins_b"))
    return shifted.join(units.select("subspace", F.col("bins").alias("bins_b")), ["subspace", "bins_b"]).select("k", "subspace", "bins_a", "bins_b", "dim")


def connected(units: DataFrame, how: str = "dfs") -> DataFrame:
    """``units`` (k, subspace, bins, n) with ``cluster_id``, numbered in each subspace by the clusters' smallest units.

    ``dfs`` visits each subspace in one task: it holds fewer than 1/tau units. ``labels`` spreads smallest labels over faces, for any size.
    """
    units = units.select("k", "subspace", "bins", "n")
    if how == "dfs":

        def visit(group: pd.DataFrame) -> pd.DataFrame:
            label, _ = label_units(map(tuple, group["bins"]))
            return group.assign(cluster_id=[label[tuple(b)] for b in group["bins"]])[["k", "subspace", "cluster_id", "bins", "n"]]

        return units.groupBy("subspace").applyInPandas(visit, CLUSTER_SCHEMA)
    if how != "labels":
        raise ValueError(f"components {how}")
    half = face_edges(units)
    faces = settle(half.select("subspace", F.col("bins_a").alias("bins"), F.col("bins_b").alias("other")).unionByName(half.select("subspace", F.col("bins_b").alias("bins"), F.col("bins_a").alias("other"))))
    labels = settle(units.withColumn("label", F.col("bins")))
    while True:
        near = faces.join(labels.select("subspace", F.col("bins").alias("other"), "label"), ["subspace", "other"]).groupBy("subspace", "bins").agg(F.min("label").alias("low"))
        low = labels.join(near, ["subspace", "bins"], "left").withColumn("low", F.least("label", F.coalesce("low", "label")))
        # jump: take the label of the label
        jump = low.select("subspace", F.col("bins").alias("low"), F.col("low").alias("further"))
        after = settle(low.join(jump, ["subspace", "low"], "left").select("k", "subspace", "bins", "n", F.least("low", F.coalesce("further", "low")).alias("label"), (F.least("low", F.coalesce("further", "low")) != F.col("label")).alias("moved")))
        moved = after.where("moved").limit(1).count()
        labels = after.drop("moved")
        if not moved:
            break
    ids = F.dense_rank().over(Window.partitionBy("subspace").orderBy("label")) - 1
    return labels.select("k", "subspace", ids.cast("int").alias("cluster_id"), "bins", "n")


def islands(units: DataFrame) -> DataFrame:
    """Clusters of one-dimensional units without a graph: bin minus row number is constant along a run."""
    one = units.where("k = 1").withColumn("bin", F.element_at("bins", 1))
    run = F.col("bin") - F.row_number().over(Window.partitionBy("subspace").orderBy("bin"))
    runs = one.withColumn("run", run)
    ids = F.dense_rank().over(Window.partitionBy("subspace").orderBy("run")) - 1
    return runs.select("k", "subspace", ids.cast("int").alias("cluster_id"), "bins", "n")
