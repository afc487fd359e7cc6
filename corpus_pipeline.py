"""Corpus pipeline: language, near duplicates, benchmark passages, source mixture, shards.

Each stage takes (spark, docs, sf_dir), works on all that the one before kept, and is written as Parquet
and read again. All but the last return the columns of ``documents``.
"""

from __future__ import annotations

from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from subgrid.llm import decontaminate, hash_tree, jaccard_join, language, pfair_mix
from subgrid.llm.common import cut

#: Language ID and the tree's hashes can't be expressed in SQL: tests/llm/test_brute.py holds each stage against a plain version.
ORACLE_SQL = None
#: Target weights of the sources in the mixture; None: equal.
TARGETS: dict[str | None, float] | None = None


def _in_small_batches(spark: SparkSession, rows: int = 500) -> None:
    """Whole texts go to Python in small Arrow batches from here on, also when a stage's result is written: a session setting that may change at any time."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(name)) <= rows:
        spark.conf.set(name, str(rows))


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows whose language can be told: texts without letters (or null) and texts between two codewords go.

    The model learns from the stage's own rows with a language. Repeated rows are judged alike; empty table: no rows; columns may have any names.
    """
    _in_small_batches(spark)
    model = language.fit(docs.where(~language.is_held_out(F.col("doc_id"))))
    prefix = next(p for p in ("_" * i for i in range(len(docs.columns) + 1)) if not any(c.startswith(f"{p}lang_") for c in docs.columns))
    found = language.identify(docs, model, prefix=prefix)
    return found.where((F.col(f"{prefix}lang_pred") != "und") & ~F.col(f"{prefix}lang_ambiguous")).select(*docs.columns)


def one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group of near duplicates (five-word shingles, similarity 0.8): see ``jaccard_join.one_of_each``."""
    _in_small_batches(spark)
    return jaccard_join.one_of_each(docs, 5, "0.8")


def without_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in which no window of ten words of a benchmark item occurs; clean ones are left as they are. Null and empty texts stay; repeated rows are judged alike; empty table: no rows."""
    _in_small_batches(spark)
    return decontaminate.decontaminate(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All rows, laid out in the order of the mixture with the target weights ``TARGETS``. Null sources are a source of their own; rows that repeat a doc_id stand together; empty table: no rows."""
    return pfair_mix.in_mixed_order(docs, TARGETS)


def shard(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Shard and slot of every row: the columns of ``hash_tree.shard_documents``. Slots of a shard follow the mixture, which is the order of rows in the files of the stage before."""
    try:
        docs.select("_metadata.row_index")
    except AnalysisException:  # not from files: in the order of partitions
        docs = cut(docs.select("doc_id", "text"), "mixture")
    name, row = F.col("_metadata.file_name"), F.col("_metadata.row_index")
    part, piece = (F.coalesce(F.regexp_extract(name, p, 1).try_cast("long"), F.lit(0)) for p in (r"^part-(\d+)", r"-c(\d+)\."))
    bucket = F.shiftleft(part * 1000 + piece, 20) + F.shiftright(row, 16)
    return hash_tree.shard_documents(docs, hash_tree.HashTree.even(40), hash_tree.HashTree.even(41), along=(bucket, row))


STAGES = [
    ("language ID", identify_language),
    ("n-gram Jaccard join", one_of_each_group),
    ("benchmark decontamination", without_benchmark),
    ("mixing sources to target weights", mix_sources),
    ("sharding", shard),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The last stage's rows for the documents in ``sf_dir``."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for i, (_, stage) in enumerate(STAGES):
        docs = cut(stage(spark, docs, sf_dir), f"stage{i}")
    return docs
