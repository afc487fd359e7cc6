"""Experiment tables: profiles of the given tables, and the planted families, each with its SQL twin."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from subgrid.sources import load
from subgrid.sources.planted import Planted, family, plant, replicate, sql_plant


@dataclass(frozen=True)
class Profile:
    """Named numeric dims of a table or join: ``select`` makes them with Spark, ``sql`` with DuckDB, both in the order of ``dims``."""

    dims: tuple[str, ...]
    select: object
    sql: str

    def rows(self, spark: SparkSession, folder: str) -> DataFrame:
        return self.select(lambda name: load(spark, folder, name)).select(*self.dims)


def _micros(name: str):
    return F.unix_micros(F.col(name).cast("timestamp")).cast("double")


def _lineitem(t) -> DataFrame:
    return t("lineitem").select(F.col("l_quantity").alias("quantity"), F.col("l_extendedprice").alias("price"), F.col("l_discount").alias("discount"), F.col("l_tax").alias("tax"), _micros("l_shipdate").alias("ship"))


def _lineorder(t) -> DataFrame:
    both = t("lineitem").join(t("orders"), F.col("l_orderkey") == F.col("o_orderkey"))
    return both.select(F.col("l_quantity").alias("quantity"), F.col("l_extendedprice").alias("price"), F.col("l_discount").alias("discount"), F.col("l_tax").alias("tax"), F.col("l_linenumber").cast("double").alias("line"), _micros("l_shipdate").alias("ship"), _micros("o_orderdate").alias("ordered"), F.col("o_totalprice").alias("total"), (_micros("l_shipdate") - _micros("o_orderdate")).alias("lag"))


_LINEORDER_SQL = "SELECT l_quantity AS quantity, l_extendedprice AS price, l_discount AS discount, l_tax AS tax, l_linenumber::DOUBLE AS line, epoch_us(l_shipdate)::DOUBLE AS ship, epoch_us(o_orderdate)::DOUBLE AS ordered, o_totalprice AS total, epoch_us(l_shipdate)::DOUBLE - epoch_us(o_orderdate)::DOUBLE AS lag FROM lineitem JOIN orders ON l_orderkey = o_orderkey"


def _events(t) -> DataFrame:
    return t("events").select(_micros("ts").alias("moment"), F.hour(F.col("ts").cast("timestamp")).cast("double").alias("hour"), "value", F.col("user_id").cast("double").alias("user"), F.get_json_object("props", "$.k").cast("double").alias("k"))


def _customer(t) -> DataFrame:
    own = t("orders").groupBy("o_custkey").agg(F.count(F.lit(1)).alias("n"), F.sum(F.round(F.col("o_totalprice") * 100).cast("long")).alias("cents"), F.max(F.unix_micros(F.col("o_orderdate").cast("timestamp"))).alias("last"))
    both = t("customer").join(own, F.col("c_custkey") == F.col("o_custkey"), "left")
    return both.select(F.col("c_acctbal").alias("balance"), F.coalesce(F.col("n"), F.lit(0)).cast("double").alias("orders"), (F.col("cents").cast("double") / F.col("n").cast("double")).alias("mean_cents"), F.col("last").cast("double").alias("last"))


def _docs(t) -> DataFrame:
    n = F.length("text").cast("double")
    share = lambda pattern: F.when(F.length("text") > 0, (F.length("text") - F.length(F.regexp_replace("text", pattern, ""))).cast("double") / n)
    both = t("documents").join(t("labels"), "doc_id", "left")
    return both.select(F.col("n_chars").cast("double").alias("chars"), (F.length("text") - F.length(F.replace("text", F.lit(" "), F.lit(""))) + 1).cast("double").alias("words"), (F.length("text") - F.length(F.replace("text", F.lit("\n"), F.lit(""))) + 1).cast("double").alias("lines"), share("[0-9]").alias("digits"), share("[A-Z]").alias("upper"), F.col("quality").cast("double").alias("quality"), F.col("toxic").cast("double").alias("toxic"))


_DOCS_SQL = """SELECT n_chars::DOUBLE AS chars, (length(text) - length(replace(text, ' ', '')) + 1)::DOUBLE AS words, (length(text) - length(replace(text, chr(10), '')) + 1)::DOUBLE AS lines,
CASE WHEN length(text) > 0 THEN (length(text) - length(regexp_replace(text, '[0-9]', '', 'g')))::DOUBLE / length(text)::DOUBLE END AS digits,
CASE WHEN length(text) > 0 THEN (length(text) - length(regexp_replace(text, '[A-Z]', '', 'g')))::DOUBLE / length(text)::DOUBLE END AS upper,
quality::DOUBLE AS quality, toxic::DOUBLE AS toxic FROM documents LEFT JOIN labels USING (doc_id)"""


def _embeddings(n: int) -> Profile:
    names = tuple(f"e{i}" for i in range(1, n + 1))
    return Profile(names, lambda t: t("embeddings").select(*[F.element_at("embedding", i + 1).cast("double").alias(c) for i, c in enumerate(names)]), "SELECT " + ", ".join(f"embedding[{i + 1}]::DOUBLE AS {c}" for i, c in enumerate(names)) + " FROM embeddings")


def _part_profile(t) -> DataFrame:
    years = range(1992, 1999)
    year = F.year(F.col("l_shipdate").cast("timestamp"))
    own = t("lineitem").groupBy("l_partkey").agg(
        *[F.sum(F.when(year == y, F.col("l_quantity"))).alias(f"quantity_{y}") for y in years],
        *[F.sum(F.when(year == y, F.round(F.col("l_extendedprice") * 100).cast("long"))).cast("double").alias(f"cents_{y}") for y in years],
        F.avg("l_discount").alias("discount"), F.avg("l_tax").alias("tax"), F.avg("l_extendedprice").alias("price"), F.count(F.lit(1)).cast("double").alias("lines"),
        *[(F.count_if(F.col("l_returnflag") == f) / F.count(F.lit(1))).alias(f"flag_{f}") for f in "ANR"], (F.count_if(F.col("l_linestatus") == "O") / F.count(F.lit(1))).alias("open"),
    )
    return own.join(t("part"), F.col("l_partkey") == F.col("p_partkey")).withColumns({"size": F.col("p_size").cast("double"), "retail": F.col("p_retailprice").cast("double")})


_PART_DIMS = (*(f"quantity_{y}" for y in range(1992, 1999)), *(f"cents_{y}" for y in range(1992, 1999)), "discount", "tax", "price", "lines", "flag_A", "flag_N", "flag_R", "open", "size", "retail")
_SUB = {"lineorder": ("quantity", "discount", "ship", "ordered", "total", "lag")}
PROFILES: dict[str, Profile] = {
    "lineitem": Profile(("quantity", "price", "discount", "tax", "ship"), _lineitem, "SELECT l_quantity AS quantity, l_extendedprice AS price, l_discount AS discount, l_tax AS tax, epoch_us(l_shipdate)::DOUBLE AS ship FROM lineitem"),
    "lineorder": Profile(_SUB["lineorder"], _lineorder, f"SELECT {', '.join(_SUB['lineorder'])} FROM ({_LINEORDER_SQL})"),
    "lineorder9": Profile(("quantity", "price", "discount", "tax", "line", "ship", "ordered", "total", "lag"), _lineorder, _LINEORDER_SQL),
    "events": Profile(("moment", "hour", "value", "user", "k"), _events, "SELECT epoch_us(ts)::DOUBLE AS moment, hour(ts)::DOUBLE AS hour, value, user_id::DOUBLE AS user, CAST(json_extract_string(props, '$.k') AS DOUBLE) AS k FROM events"),
    "customer": Profile(("balance", "orders", "mean_cents", "last"), _customer, "SELECT c_acctbal AS balance, coalesce(n, 0)::DOUBLE AS orders, cents::DOUBLE / n::DOUBLE AS mean_cents, last::DOUBLE AS last FROM customer LEFT JOIN (SELECT o_custkey, count(*) AS n, sum(CAST(round(o_totalprice * 100) AS BIGINT)) AS cents, max(epoch_us(o_orderdate)) AS last FROM orders GROUP BY o_custkey) ON c_custkey = o_custkey"),
    "orders": Profile(("total", "ordered"), lambda t: t("orders").select(F.col("o_totalprice").alias("total"), _micros("o_orderdate").alias("ordered")), "SELECT o_totalprice AS total, epoch_us(o_orderdate)::DOUBLE AS ordered FROM orders"),
    "part": Profile(("size", "retail"), lambda t: t("part").select(F.col("p_size").cast("double").alias("size"), F.col("p_retailprice").cast("double").alias("retail")), "SELECT p_size::DOUBLE AS size, p_retailprice::DOUBLE AS retail FROM part"),
    "supplier": Profile(("balance", "nation"), lambda t: t("supplier").select(F.col("s_acctbal").cast("double").alias("balance"), F.col("s_nationkey").cast("double").alias("nation")), "SELECT s_acctbal::DOUBLE AS balance, s_nationkey::DOUBLE AS nation FROM supplier"),
    "docs": Profile(("chars", "words", "lines", "digits", "upper", "quality", "toxic"), _docs, _DOCS_SQL),
    "emb8": _embeddings(8),
    "emb52": _embeddings(52),
    "part24": Profile(_PART_DIMS, _part_profile, ""),
}
PLANTED: dict[str, Planted] = {"p10": family(10), "p5": family(5), "p20": family(20), "p30": family(30), "p40": family(40), "p50": family(50), "p100": family(100)}
#: Tables of the comparison with full-space techniques. Up to 8 dims, where boxes share most of their dims, the draw is one whose boxes lie at least 20 apart: boxes that touch are one cluster in full space.
COMPARED: dict[int, Planted] = {5: family(5, seed=48), 7: family(7, seed=54), 8: family(8, seed=48), **{d: PLANTED[f"p{d}"] for d in (10, 20, 30, 40, 50)}}
#: Three thin boxes, each long in one axis of three, that only faces show; and one uniform axis beside three bands.
PLANTED["thin"] = Planted(3, (((0, (10, 20)), (1, (10, 20))), ((1, (70, 80)), (2, (20, 30))), ((0, (50, 60)), (2, (80, 90)))))
PLANTED["bands"] = Planted(2, (((1, (10, 20)),), ((1, (50, 60)),), ((1, (80, 90)),)))
PLANTED["axis"] = Planted(2, (((0, (10, 30)), (1, (10, 30))), ((0, (60, 80)), (1, (60, 80)))))


def _ids(spark: SparkSession, folder: str, spread: bool) -> DataFrame:
    ids, cores = load(spark, folder, "events").select(F.col("event_id").alias("id")), spark.sparkContext.defaultParallelism
    return ids.repartition(cores) if spread and ids.rdd.getNumPartitions() < cores else ids


def planted_rows(spark: SparkSession, folder: str, name: str, replicas: int = 1, missing: float = 0.0, how: str = "md5", spread: bool = False) -> DataFrame:
    """A planted family on the events' key, ``replicas`` times as many rows. ``spread``: made on all cores, however small the file."""
    ids = _ids(spark, folder, spread)
    if replicas > 1:
        ids = replicate(ids, "id", replicas, ids.count())
    return plant(ids, PLANTED[name] if name in PLANTED else hidden(int(name[2:])), how=how, missing=missing)


def compared_rows(spark: SparkSession, folder: str, d: int, spread: bool = False) -> DataFrame:
    """The table of ``COMPARED`` on the events' key."""
    return plant(_ids(spark, folder, spread), COMPARED[d], how="xx")


def planted_sql(name: str, missing: float = 0.0) -> str:
    return sql_plant("events", "event_id", PLANTED[name] if name in PLANTED else hidden(int(name[2:])), missing)


def hidden(k: int, d: int = 50) -> Planted:
    """One cluster of k of d dims."""
    return family(d, 1, k)


#: tau for a hidden cluster of k dims.
HIDDEN_TAU = {3: "0.01", 4: "0.005", 5: "0.005", 6: "0.005", 7: "0.005", 8: "0.001", 9: "0.001", 10: "0.001"}
