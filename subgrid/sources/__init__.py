"""Reading the given tables, other formats, and planted clusters."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def load(spark: SparkSession, folder: str, name: str, fmt: str = "parquet") -> DataFrame:
    """A table of ``folder`` by name; only Spark opens files, so any store that it reads will do."""
    return spark.read.format(fmt).load(f"{folder.rstrip('/')}/{name}.{fmt}")
