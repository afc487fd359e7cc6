"""Connected components of a table of links, by alternating large and small stars."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subgrid.llm.common import BROADCAST_BYTES, cut


#: Parts that the links of one node are dealt to where both sides are shuffled.
SALTS = 16


def _met(links: DataFrame, labels: DataFrame, n: int) -> DataFrame:
    """``links`` (a, b) with the one label (a, m) of their a. Few labels are broadcast; else a node's links are dealt to SALTS tasks, as a node may have very many."""
    if n * 64 <= BROADCAST_BYTES:
        return links.join(F.broadcast(labels), "a")
    salted = labels.withColumn("salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(SALTS - 1).cast("long"))))
    return links.withColumn("salt", F.pmod(F.xxhash64("b"), F.lit(SALTS))).join(salted, ["a", "salt"]).drop("salt")


def components(links: DataFrame, most: int = 60, tidy: bool = False) -> DataFrame:
    """(node, component) for every node of ``links`` (a, b): component is the smallest node reachable.

    Rounds grow with the logarithm of the longest chain; each is written to the shared folder, and only a
    count and a checksum come to the driver. Nulls and loops are ignored. ``tidy``: ``links`` is a written table
    without them and without repeated rows.
    """
    edges = links if tidy else cut(links.where("a != b").select("a", "b").distinct(), "links")
    n = edges.count()
    if not n:
        return edges.select(F.col("a").alias("node"), F.col("b").alias("component"))
    seen = None
    for _ in range(most):
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = _met(both.where("b > a"), least, n).select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        low = large.groupBy("a").agg(F.min("b").alias("m"))
        small = _met(large, low, n).where("b != m").select(F.col("b").alias("a"), F.col("m").alias("b"))
        edges = cut(small.unionByName(low.select("a", F.col("m").alias("b"))).where("a != b").distinct(), "stars")
        now = edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if now == seen:
            roots = edges.select(F.col("b").alias("node")).distinct()
            return edges.select(F.col("a").alias("node"), F.col("b").alias("component")).unionByName(roots.select("node", F.col("node").alias("component")))
        seen, n = now, now[0]
    raise RuntimeError(f"components did not settle in {most} rounds")
