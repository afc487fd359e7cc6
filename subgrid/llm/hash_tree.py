"""Sharding by a hierarchical weighted hash tree, with DataFrame functions only.

A key descends region, rack and shard. At each node every child draws
``-ln(u) / weight`` with ``u`` hashed from key, node and child, and the smallest
draw wins: a child is met with probability weight / sum, and a changed weight
moves keys only into or out of the changed subtree. A new shard opens a
region of its own, so growth moves keys to that shard and nowhere else.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from subgrid.llm.common import ranked, text_bytes


@dataclass(frozen=True)
class HashTree:
    """``regions[r][k]`` is rack k of region r: a tuple of (shard, weight)."""

    regions: tuple[tuple[tuple[tuple[int, float], ...], ...], ...]

    def __post_init__(self) -> None:
        leaves = [leaf for region in self.regions for rack in region for leaf in rack]
        if not leaves or any(not region or any(not rack for rack in region) for region in self.regions):
            raise ValueError("every region needs a rack and every rack a shard")
        if len({s for s, _ in leaves}) != len(leaves) or any(w <= 0 for _, w in leaves):
            raise ValueError("shards must be distinct and weights positive")

    @staticmethod
    def even(shards: int, racks: int = 2, per_rack: int = 5, base: int = 40) -> "HashTree":
        """``base`` shards fill regions of ``racks`` x ``per_rack``; each later shard opens a region."""
        if shards < 1:
            raise ValueError("shards must be at least 1")
        regions: list[list[list[tuple[int, float]]]] = []
        for s in range(min(shards, base)):
            r, k = s // (racks * per_rack), s // per_rack % racks
            if r == len(regions):
                regions.append([])
            if k == len(regions[r]):
                regions[r].append([])
            regions[r][k].append((s, 1.0))
        tree = HashTree(tuple(tuple(tuple(rack) for rack in region) for region in regions))
        for s in range(base, shards):
            tree = tree.grown(s)
        return tree

    def grown(self, shard: int, weight: float = 1.0) -> "HashTree":
        return HashTree((*self.regions, (((shard, weight),),)))

    def with_weight(self, shard: int, weight: float) -> "HashTree":
        return HashTree(tuple(tuple(tuple((s, weight if s == shard else w) for s, w in rack) for rack in region) for region in self.regions))


def _draw(key: Column, level: str, node: Column, weights: Column) -> Column:
    """Index of the child with the smallest weighted draw; equal draws go to the lower index."""

    def scored(w: Column, i: Column) -> Column:
        h = F.xxhash64(key, F.lit(level), node, i)
        u = (F.shiftrightunsigned(h, 11).cast("double") + F.lit(0.5)) / F.lit(float(1 << 53))
        return F.struct((-F.log(u) / w).alias("score"), i.alias("child"))

    return F.array_min(F.transform(weights, scored))["child"]


def tree_shard(key: Column, tree: HashTree) -> tuple[Column, Column, Column]:
    """Region, rack and shard of a key. A null key is a key like any other."""

    def nested(value, leaf) -> Column:
        return F.array(*[nested(x, leaf) for x in value]) if isinstance(value, list) else F.lit(leaf(value))

    in_region = [[sum(w for _, w in rack) for rack in region] for region in tree.regions]
    region = _draw(key, "region", F.lit(0), nested([sum(racks) for racks in in_region], float))
    rack = _draw(key, "rack", region, F.get(nested(in_region, float), region))
    leaves = [[list(rack) for rack in region] for region in tree.regions]
    weights = F.get(F.get(nested([[[w for _, w in k] for k in r] for r in leaves], float), region), rack)
    shards = F.get(F.get(nested([[[s for s, _ in k] for k in r] for r in leaves], int), region), rack)
    return region.cast("int"), rack.cast("int"), F.get(shards, _draw(key, "shard", region * 4096 + rack, weights)).cast("int")


def shard_documents(docs: DataFrame, tree: HashTree, grown: HashTree | None = None, buckets: int = 512, along: tuple[Column, Column] | None = None) -> DataFrame:
    """One row per row of ``docs``: doc_id, size, text_crc32, law, region, rack, shard, slot, grown_shard.

    ``size`` is UTF-8 bytes plus 16. ``slot`` numbers each shard's rows from 0 without gaps, in
    the order of ``along`` if given: (bucket, place inside the bucket) of columns of ``docs``, with few rows a bucket.
    Null text: no bytes; null doc_id: placed as one key; repeated rows: each gets a slot of
    its own; empty table: no rows. Other columns are ignored.
    """
    raw = text_bytes(F.col("text"))
    region, rack, shard = tree_shard(F.col("doc_id"), tree)
    order = {} if along is None else {"__along_b": along[0], "__along": along[1]}
    base = docs.select(*[c.alias(name) for name, c in order.items()], "doc_id", (F.length(raw) + 16).cast("long").alias("size"), F.crc32(raw).alias("text_crc32"), F.lit("key").alias("law"), region.alias("region"), rack.alias("rack"), shard.alias("shard"))
    grown_shard = tree_shard(F.col("doc_id"), grown)[2] if grown else F.lit(None).cast("int")
    placed = ranked(base, ["shard"], ["__along"], "slot", bucket=F.col("__along_b")) if along else ranked(base, ["shard"], ["doc_id", "text_crc32"], "slot", buckets)
    return placed.select("doc_id", "size", "text_crc32", "law", "region", "rack", "shard", "slot", grown_shard.alias("grown_shard"))


def movement(docs: DataFrame, before: HashTree, after: HashTree) -> DataFrame:
    """Rows that move between two trees, by old and new shard."""
    a, b = tree_shard(F.col("doc_id"), before)[2], tree_shard(F.col("doc_id"), after)[2]
    return docs.select(a.alias("shard_before"), b.alias("shard_after")).groupBy("shard_before", "shard_after").agg(F.count(F.lit(1)).alias("n"))


def op9_hash_tree_shards(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return shard_documents(docs, HashTree.even(40), HashTree.even(41))
