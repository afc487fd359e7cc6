"""Connected components of a table of links of any size, by alternating large and small stars."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subgrid.session import settle


def components(links: DataFrame, most: int = 60) -> DataFrame:
    """(node, component) for every node of ``links`` (a, b): component is the smallest node reachable.

    Rounds grow with the logarithm of the longest chain, and each is cut off from what came before; a count and a checksum come to the driver.
    """
    edges = settle(links.where("a > b").select("a", "b").unionByName(links.where("a < b").select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct())
    seen = None
    for _ in range(most):
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = both.where("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        low = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(low, "a").where("b != m").select(F.col("b").alias("a"), F.col("m").alias("b"))
        edges = settle(small.unionByName(low.select("a", F.col("m").alias("b"))).where("a != b").distinct())
        now = edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if now == seen:
            roots = edges.select(F.col("b").alias("node")).distinct()
            return edges.select(F.col("a").alias("node"), F.col("b").alias("component")).unionByName(roots.select("node", F.col("node").alias("component")))
        seen = now
    raise RuntimeError(f"components did not settle in {most} rounds")
