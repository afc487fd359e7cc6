"""Queries of the relational and streaming operators around the methods, each with its SQL twin."""

from __future__ import annotations

import uuid

import pandas as pd

from pyspark.sql import functions as F
from pyspark.sql.window import Window

from subgrid import streaming, workloads
from subgrid import sqltext as S
from subgrid.functions.domains import infer_grid
from subgrid.functions.grid import Dimension, Grid, assign_bins
from subgrid.operators import counting, dense
from subgrid.session import shared_folder
from subgrid.sources import load
from subgrid.sources.planted import PlantedSource
from subgrid.workloads import PROFILES

QUERIES: dict = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return add


def _folder(spark) -> str:
    """A folder for written tables: the shared one where it is set."""
    return f"{shared_folder(spark).rstrip('/')}/{uuid.uuid4().hex}"


def _csv(c):
    return F.concat_ws(",", F.transform(c, lambda x: x.cast("string")))


_CUSTOMER = S.units_ctes(PROFILES["customer"].sql, list(PROFILES["customer"].dims), "0.02")


def _customer(spark, folder):
    df = PROFILES["customer"].rows(spark, folder)
    grid = infer_grid(df, list(PROFILES["customer"].dims))
    return dense.find_dense_units(assign_bins(df, grid), grid, "0.02").frame(spark)


# -- sources and sinks --------------------------------------------------------------------------------------------------


@query("scan_prune_lineitem", "SELECT count(*) AS n, CAST(sum(l_quantity) AS BIGINT) AS quantity FROM lineitem WHERE l_shipdate >= TIMESTAMP '1996-01-01'")
def scan_prune_lineitem(spark, folder):
    return load(spark, folder, "lineitem").where(F.col("l_shipdate") >= F.lit("1996-01-01").cast("timestamp")).agg(F.count(F.lit(1)).alias("n"), F.sum("l_quantity").cast("long").alias("quantity"))


@query("scan_multi_union", "SELECT CAST(quarter(o_orderdate) AS BIGINT) AS quarter, count(*) AS n FROM orders GROUP BY 1")
def scan_multi_union(spark, folder):
    to = _folder(spark)
    load(spark, folder, "orders").withColumn("quarter", F.quarter("o_orderdate")).write.partitionBy("quarter").parquet(to)
    return spark.read.parquet(to).groupBy(F.col("quarter").cast("long").alias("quarter")).agg(F.count(F.lit(1)).alias("n"))


def _roundtrip(fmt: str) -> None:
    @query(f"scan_{fmt}_roundtrip", "SELECT CAST(c_nationkey AS BIGINT) AS nation, count(*) AS n FROM customer GROUP BY 1")
    def run(spark, folder):
        to = _folder(spark)
        load(spark, folder, "customer").select("c_custkey", "c_nationkey").write.format(fmt).save(to)
        rows = spark.read.schema("c_custkey long, c_nationkey int").format(fmt).load(to)
        return rows.groupBy(F.col("c_nationkey").cast("long").alias("nation")).agg(F.count(F.lit(1)).alias("n"))


for _fmt in ("csv", "json", "orc"):
    _roundtrip(_fmt)


@query("sink_partitioned_units", f"WITH {_CUSTOMER} SELECT CAST(k AS BIGINT) AS k, count(*) AS n_units FROM u GROUP BY k")
def sink_partitioned_units(spark, folder):
    to = _folder(spark)
    _customer(spark, folder).write.partitionBy("k").parquet(to)
    return spark.read.parquet(to).groupBy(F.col("k").cast("long").alias("k")).agg(F.count(F.lit(1)).alias("n_units"))


@query("source_planted", f"SELECT CAST(cluster AS BIGINT) AS cluster, count(*) AS n, round(sum(a3), 3) AS a3 FROM ({workloads.planted_sql('p10')}) WHERE id < 1000 GROUP BY cluster")
def source_planted(spark, folder):
    spark.dataSource.register(PlantedSource)
    df = spark.read.format("planted").option("rows", 1000).option("d", 10).load()
    return df.groupBy(F.col("cluster").cast("long").alias("cluster")).agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("a3"), 3).alias("a3"))


# -- filters -------------------------------------------------------------------------------------------------------------


@query("filter_unit_predicate", "SELECT count(*) AS n FROM lineitem WHERE l_quantity >= 10 AND l_quantity < 20 AND l_discount >= 0.02 AND l_discount < 0.05")
def filter_unit_predicate(spark, folder):
    return load(spark, folder, "lineitem").where("l_quantity >= 10D AND l_quantity < 20D AND l_discount >= 0.02D AND l_discount < 0.05D").agg(F.count(F.lit(1)).alias("n"))


@query("filter_region_dnf", "SELECT count(*) AS n FROM lineitem WHERE (l_quantity >= 10 AND l_quantity < 30 AND l_linenumber BETWEEN 2 AND 4) OR (l_quantity >= 20 AND l_quantity < 40 AND l_linenumber BETWEEN 1 AND 3)")
def filter_region_dnf(spark, folder):
    return load(spark, folder, "lineitem").where("(l_quantity >= 10D AND l_quantity < 30D AND l_linenumber BETWEEN 2 AND 4) OR (l_quantity >= 20D AND l_quantity < 40D AND l_linenumber BETWEEN 1 AND 3)").agg(F.count(F.lit(1)).alias("n"))


@query("filter_null_safe", "SELECT count(*) AS n, count(quality) AS known FROM documents LEFT JOIN labels USING (doc_id) WHERE toxic IS DISTINCT FROM 1")
def filter_null_safe(spark, folder):
    both = load(spark, folder, "documents").join(load(spark, folder, "labels"), "doc_id", "left")
    return both.where(~F.col("toxic").eqNullSafe(1)).agg(F.count(F.lit(1)).alias("n"), F.count("quality").alias("known"))


@query("filter_in_subspace", f"WITH {_CUSTOMER} SELECT count(*) AS n FROM u WHERE sub IN ([0], [0, 1])")
def filter_in_subspace(spark, folder):
    return _customer(spark, folder).where(_csv("subspace").isin("0", "0,1")).agg(F.count(F.lit(1)).alias("n"))


# -- joins --------------------------------------------------------------------------------------------------------------


@query("join_bin_edges_range", "SELECT CAST(b AS BIGINT) AS bin, count(*) AS n FROM lineitem JOIN range(5) t(b) ON l_quantity >= b * 10 AND l_quantity < b * 10 + 10 GROUP BY b")
def join_bin_edges_range(spark, folder):
    edges = spark.range(5).select("id", (F.col("id") * 10).alias("lo"), (F.col("id") * 10 + 10).alias("hi"))
    rows = load(spark, folder, "lineitem").select("l_quantity")
    return rows.join(F.broadcast(edges), (F.col("l_quantity") >= F.col("lo")) & (F.col("l_quantity") < F.col("hi"))).groupBy(F.col("id").alias("bin")).agg(F.count(F.lit(1)).alias("n"))


@query("join_candidates_semi", "SELECT count(*) AS n FROM orders WHERE o_custkey IN (SELECT c_custkey FROM customer WHERE c_acctbal > 5000)")
def join_candidates_semi(spark, folder):
    rich = load(spark, folder, "customer").where("c_acctbal > 5000")
    orders = load(spark, folder, "orders")
    return orders.join(rich, orders.o_custkey == rich.c_custkey, "left_semi").agg(F.count(F.lit(1)).alias("n"))


@query("join_closure_anti", "SELECT count(*) AS n FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders)")
def join_closure_anti(spark, folder):
    c, o = load(spark, folder, "customer"), load(spark, folder, "orders")
    return c.join(o, c.c_custkey == o.o_custkey, "left_anti").agg(F.count(F.lit(1)).alias("n"))


@query("join_prefix_theta", "SELECT count(*) AS n FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")
def join_prefix_theta(spark, folder):
    n = load(spark, folder, "nation").select("n_regionkey", "n_nationkey")
    return n.alias("a").join(n.alias("b"), (F.col("a.n_regionkey") == F.col("b.n_regionkey")) & (F.col("a.n_nationkey") < F.col("b.n_nationkey"))).agg(F.count(F.lit(1)).alias("n"))


@query("join_labels_left", "SELECT lang, count(*) AS n, count(quality) AS labelled FROM documents LEFT JOIN labels USING (doc_id) GROUP BY lang")
def join_labels_left(spark, folder):
    return load(spark, folder, "documents").join(load(spark, folder, "labels"), "doc_id", "left").groupBy("lang").agg(F.count(F.lit(1)).alias("n"), F.count("quality").alias("labelled"))


@query("join_nation_broadcast", "SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name")
def join_nation_broadcast(spark, folder):
    c, n = load(spark, folder, "customer"), load(spark, folder, "nation")
    return c.join(F.broadcast(n), c.c_nationkey == n.n_nationkey).groupBy("n_name").agg(F.count(F.lit(1)).alias("n"))


@query("join_cross_triangle", "SELECT count(*) AS n FROM region a JOIN region b ON a.r_regionkey <= b.r_regionkey")
def join_cross_triangle(spark, folder):
    r = load(spark, folder, "region").select("r_regionkey")
    return r.alias("a").join(r.alias("b"), F.col("a.r_regionkey") <= F.col("b.r_regionkey")).agg(F.count(F.lit(1)).alias("n"))


@query("join_asof_event_order", "SELECT e.event_id, max(o.o_orderkey) AS last_order FROM events e JOIN orders o ON o.o_custkey = e.user_id AND o.o_orderkey <= e.event_id GROUP BY e.event_id")
def join_asof_event_order(spark, folder):
    """Latest earlier order of the event's user by key order: union of both sides and a running last value."""
    events = load(spark, folder, "events").select(F.col("user_id").alias("who"), F.col("event_id").alias("at"), F.lit(1).alias("kind"), F.lit(None).cast("long").alias("order"))
    orders = load(spark, folder, "orders").select(F.col("o_custkey").alias("who"), F.col("o_orderkey").alias("at"), F.lit(0).alias("kind"), F.col("o_orderkey").cast("long").alias("order"))
    last = F.last("order", ignorenulls=True).over(Window.partitionBy("who").orderBy("at", "kind").rowsBetween(Window.unboundedPreceding, 0))
    return events.unionByName(orders).withColumn("last_order", last).where("kind = 1 AND last_order IS NOT NULL").select(F.col("at").alias("event_id"), "last_order")


@query("join_full_outer_counts", "SELECT coalesce(a.k, b.k) AS nation, coalesce(customers, 0) AS customers, coalesce(suppliers, 0) AS suppliers FROM (SELECT CAST(c_nationkey AS BIGINT) AS k, count(*) AS customers FROM customer GROUP BY 1) a FULL JOIN (SELECT CAST(s_nationkey AS BIGINT) AS k, count(*) AS suppliers FROM supplier GROUP BY 1) b ON a.k = b.k")
def join_full_outer_counts(spark, folder):
    c = load(spark, folder, "customer").groupBy(F.col("c_nationkey").cast("long").alias("nation")).agg(F.count(F.lit(1)).alias("customers"))
    s = load(spark, folder, "supplier").groupBy(F.col("s_nationkey").cast("long").alias("nation")).agg(F.count(F.lit(1)).alias("suppliers"))
    return c.join(s, "nation", "full").fillna(0, ["customers", "suppliers"])


# -- aggregates ---------------------------------------------------------------------------------------------------------


@query("agg_cube_units", "SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(grouping_id(l_returnflag, l_linestatus) AS BIGINT) AS g FROM lineitem GROUP BY CUBE(l_returnflag, l_linestatus)")
def agg_cube_units(spark, folder):
    return load(spark, folder, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().cast("long").alias("g"))


@query("agg_rollup_levels", "SELECT lang, source, count(*) AS n FROM documents GROUP BY ROLLUP(lang, source)")
def agg_rollup_levels(spark, folder):
    return load(spark, folder, "documents").rollup("lang", "source").agg(F.count(F.lit(1)).alias("n"))


@query("agg_grouping_sets", "SELECT l_returnflag, CAST(l_linenumber AS BIGINT) AS line, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linenumber))")
def agg_grouping_sets(spark, folder):
    df = load(spark, folder, "lineitem").select("l_returnflag", F.col("l_linenumber").cast("long").alias("line"))
    return df.groupingSets([[F.col("l_returnflag")], [F.col("line")]], "l_returnflag", "line").agg(F.count(F.lit(1)).alias("n"))


@query("agg_distinct_cells", f"WITH {S.bins_ctes(PROFILES['lineitem'].sql, list(PROFILES['lineitem'].dims))} SELECT count(*) AS n FROM (SELECT DISTINCT b0, b1, b2 FROM c)")
def agg_distinct_cells(spark, folder):
    df = PROFILES["lineitem"].rows(spark, folder)
    return assign_bins(df, infer_grid(df, list(PROFILES["lineitem"].dims))).select("b0", "b1", "b2").distinct().agg(F.count(F.lit(1)).alias("n"))


@query("agg_approx_distinct", "SELECT count(DISTINCT l_partkey) AS parts, true AS near FROM lineitem")
def agg_approx_distinct(spark, folder):
    """Distinct parts, and whether the sketch with a standard error of 2% is within three of them."""
    exact, near = F.count_distinct("l_partkey"), F.approx_count_distinct("l_partkey", 0.02)
    return load(spark, folder, "lineitem").agg(exact.alias("parts"), (F.abs(near - exact) <= 0.06 * exact).alias("near"))


@query("agg_pivot_part_years", "SELECT l_returnflag, count(*) FILTER (year(l_shipdate) = 1994) AS y1994, count(*) FILTER (year(l_shipdate) = 1995) AS y1995 FROM lineitem GROUP BY l_returnflag")
def agg_pivot_part_years(spark, folder):
    df = load(spark, folder, "lineitem").withColumn("y", F.year(F.col("l_shipdate").cast("timestamp")))
    return df.groupBy("l_returnflag").pivot("y", [1994, 1995]).count().fillna(0).withColumnsRenamed({"1994": "y1994", "1995": "y1995"})


@query("agg_covariance", "SELECT round(covar_pop(l_quantity, l_discount), 4) AS c, round(corr(l_quantity, l_extendedprice), 6) AS r FROM lineitem")
def agg_covariance(spark, folder):
    return load(spark, folder, "lineitem").agg(F.round(F.covar_pop("l_quantity", "l_discount"), 4).alias("c"), F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("r"))


@query("agg_count_if", "SELECT l_returnflag, count(*) FILTER (l_discount > 0.05) AS n FROM lineitem GROUP BY 1")
def agg_count_if(spark, folder):
    return load(spark, folder, "lineitem").groupBy("l_returnflag").agg(F.count_if(F.col("l_discount") > 0.05).alias("n"))


@query("agg_percentile_bounds", "SELECT quantile_cont(l_quantity, 0.5) AS median FROM lineitem")
def agg_percentile_bounds(spark, folder):
    return load(spark, folder, "lineitem").agg(F.percentile("l_quantity", F.lit(0.5)).alias("median"))


# -- windows, sorts, sets --------------------------------------------------------------------------------------------------

_COV = f"WITH {_CUSTOMER}, v AS (SELECT k, sub, CAST(sum(n) AS BIGINT) AS c FROM u GROUP BY k, sub)"


def _covered(spark, folder):
    return _customer(spark, folder).groupBy("k", "subspace").agg(F.sum("n").alias("c"))


@query("win_coverage_rank", f"{_COV} SELECT array_to_string(sub, ',') AS subspace, c, rank() OVER (ORDER BY c DESC) AS r FROM v")
def win_coverage_rank(spark, folder):
    return _covered(spark, folder).select(_csv("subspace").alias("subspace"), "c", F.rank().over(Window.orderBy(F.desc("c"))).cast("long").alias("r"))


@query("win_cumulative_mean", f"{_COV} SELECT array_to_string(sub, ',') AS subspace, round(avg(c) OVER (PARTITION BY k ORDER BY c DESC, sub ROWS UNBOUNDED PRECEDING), 6) AS m FROM v")
def win_cumulative_mean(spark, folder):
    w = Window.partitionBy("k").orderBy(F.desc("c"), "subspace").rowsBetween(Window.unboundedPreceding, 0)
    return _covered(spark, folder).select(_csv("subspace").alias("subspace"), F.round(F.avg("c").over(w), 6).alias("m"))


@query("win_suffix_mean", f"{_COV} SELECT array_to_string(sub, ',') AS subspace, CAST(sum(c) OVER (PARTITION BY k ORDER BY c DESC, sub ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS BIGINT) AS rest FROM v")
def win_suffix_mean(spark, folder):
    w = Window.partitionBy("k").orderBy(F.desc("c"), "subspace").rowsBetween(0, Window.unboundedFollowing)
    return _covered(spark, folder).select(_csv("subspace").alias("subspace"), F.sum("c").over(w).alias("rest"))


@query("win_lag_bins", f"WITH {_CUSTOMER} SELECT array_to_string(sub, ',') AS subspace, CAST(bins[1] AS BIGINT) AS bin, coalesce(bins[1] - lag(bins[1]) OVER (PARTITION BY sub ORDER BY bins[1]) = 1, false) AS joined FROM u WHERE k = 1")
def win_lag_bins(spark, folder):
    one = _customer(spark, folder).where("k = 1").withColumn("bin", F.element_at("bins", 1))
    w = Window.partitionBy("subspace").orderBy("bin")
    return one.select(_csv("subspace").alias("subspace"), F.col("bin").cast("long").alias("bin"), F.coalesce(F.col("bin") - F.lag("bin").over(w) == 1, F.lit(False)).alias("joined"))


@query("win_ntile_batches", f"WITH {_CUSTOMER}, t AS (SELECT ntile(4) OVER (ORDER BY k, sub, bins) AS batch FROM u) SELECT batch, count(*) AS n FROM t GROUP BY batch")
def win_ntile_batches(spark, folder):
    return _customer(spark, folder).select(F.ntile(4).over(Window.orderBy("k", "subspace", "bins")).cast("long").alias("batch")).groupBy("batch").agg(F.count(F.lit(1)).alias("n"))


@query("win_running_density", f"WITH {_CUSTOMER} SELECT array_to_string(sub, ',') AS subspace, array_to_string(bins, ',') AS bins, CAST(sum(n) OVER (PARTITION BY sub ORDER BY bins) AS BIGINT) AS running FROM u")
def win_running_density(spark, folder):
    w = Window.partitionBy("subspace").orderBy("bins")
    return _customer(spark, folder).select(_csv("subspace").alias("subspace"), _csv("bins").alias("bins"), F.sum("n").over(w).alias("running"))


@query("win_first_last", f"WITH {_CUSTOMER} SELECT array_to_string(sub, ',') AS subspace, array_to_string(min(bins), ',') AS first_bins, array_to_string(max(bins), ',') AS last_bins FROM u GROUP BY sub")
def win_first_last(spark, folder):
    w = Window.partitionBy("subspace").orderBy("bins").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return _customer(spark, folder).select(_csv("subspace").alias("subspace"), _csv(F.first("bins").over(w)).alias("first_bins"), _csv(F.last("bins").over(w)).alias("last_bins")).distinct()


@query("topk_units_per_subspace", f"WITH {_CUSTOMER}, t AS (SELECT *, row_number() OVER (PARTITION BY sub ORDER BY n DESC, bins) AS r FROM u) SELECT array_to_string(sub, ',') AS subspace, array_to_string(bins, ',') AS bins, n FROM t WHERE r <= 3")
def topk_units_per_subspace(spark, folder):
    r = F.row_number().over(Window.partitionBy("subspace").orderBy(F.desc("n"), "bins"))
    return _customer(spark, folder).withColumn("r", r).where("r <= 3").select(_csv("subspace").alias("subspace"), _csv("bins").alias("bins"), "n")


@query("topk_subspaces", f"{_COV} SELECT array_to_string(sub, ',') AS subspace, c FROM v ORDER BY c DESC, sub LIMIT 5")
def topk_subspaces(spark, folder):
    return _covered(spark, folder).orderBy(F.desc("c"), "subspace").limit(5).select(_csv("subspace").alias("subspace"), "c")


@query("argmin_code_length", f"{_COV} SELECT CAST(k AS BIGINT) AS k, array_to_string(arg_min(sub, c), ',') AS least FROM v GROUP BY k")
def argmin_code_length(spark, folder):
    return _covered(spark, folder).groupBy(F.col("k").cast("long").alias("k")).agg(_csv(F.min_by("subspace", "c")).alias("least"))


_SETS = f"WITH {_CUSTOMER} SELECT array_to_string(sub, ',') AS subspace FROM u WHERE k = 1"


@query("set_intersect_strategies", f"{_SETS} INTERSECT SELECT array_to_string(sub, ',') AS subspace FROM u")
def set_intersect_strategies(spark, folder):
    u = _customer(spark, folder).select("k", _csv("subspace").alias("subspace"))
    return u.where("k = 1").select("subspace").intersect(u.select("subspace"))


@query("set_except_pruned", f"WITH {_CUSTOMER} SELECT array_to_string(sub, ',') AS subspace FROM u EXCEPT SELECT array_to_string(sub, ',') AS subspace FROM u WHERE k = 1")
def set_except_pruned(spark, folder):
    u = _customer(spark, folder).select("k", _csv("subspace").alias("subspace"))
    return u.select("subspace").subtract(u.where("k = 1").select("subspace"))


@query("set_union_levels", f"WITH {_CUSTOMER} SELECT array_to_string(sub, ',') AS subspace FROM u WHERE k = 1 UNION SELECT array_to_string(sub, ',') AS subspace FROM u WHERE k = 2")
def set_union_levels(spark, folder):
    u = _customer(spark, folder).select("k", _csv("subspace").alias("subspace"))
    return u.where("k = 1").select("subspace").union(u.where("k = 2").select("subspace")).distinct()


# -- functions ------------------------------------------------------------------------------------------------------------


@query("fn_math_bins", "SELECT CAST(floor(l_quantity / 5) AS BIGINT) AS b, count(*) AS n, round(max(log2(l_quantity)), 6) AS m FROM lineitem GROUP BY 1")
def fn_math_bins(spark, folder):
    return load(spark, folder, "lineitem").groupBy(F.floor(F.col("l_quantity") / 5).alias("b")).agg(F.count(F.lit(1)).alias("n"), F.round(F.max(F.log2("l_quantity")), 6).alias("m"))


@query("fn_string_profile", f"SELECT CAST(sum(chars) AS BIGINT) AS chars, CAST(sum(words) AS BIGINT) AS words, CAST(sum(lines) AS BIGINT) AS lines FROM ({PROFILES['docs'].sql})")
def fn_string_profile(spark, folder):
    return PROFILES["docs"].rows(spark, folder).agg(*[F.sum(c).cast("long").alias(c) for c in ("chars", "words", "lines")])


@query("fn_date_lag", "SELECT CAST(date_diff('day', CAST(o_orderdate AS DATE), CAST(l_shipdate AS DATE)) AS BIGINT) AS days, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
def fn_date_lag(spark, folder):
    both = load(spark, folder, "lineitem").join(load(spark, folder, "orders"), F.col("l_orderkey") == F.col("o_orderkey"))
    return both.groupBy(F.datediff("l_shipdate", "o_orderdate").cast("long").alias("days")).agg(F.count(F.lit(1)).alias("n"))


@query("fn_array_projections", f"WITH {_CUSTOMER} SELECT array_to_string([x FOR x IN items IF x <> i], ',') AS projection, count(*) AS n FROM (SELECT items, unnest(items) AS i FROM u WHERE k = 2) GROUP BY 1")
def fn_array_projections(spark, folder):
    from subgrid.operators.candidates import projections, with_items

    p = projections(with_items(_customer(spark, folder)).where("k = 2").select("items"))
    text = F.concat_ws(",", F.transform("projection", lambda x: (x["dim"] * 1000 + x["bin"]).cast("string")))
    return p.groupBy(text.alias("projection")).agg(F.count(F.lit(1)).alias("n"))


@query("fn_map_categories", "SELECT CASE l_returnflag WHEN 'A' THEN 0 WHEN 'N' THEN 2 WHEN 'R' THEN 4 END::BIGINT AS bin, count(*) AS n FROM lineitem GROUP BY 1")
def fn_map_categories(spark, folder):
    bins = F.create_map(*[x for i, c in enumerate("ANR") for x in (F.lit(c), F.lit(2 * i).cast("long"))])
    return load(spark, folder, "lineitem").groupBy(F.try_element_at(bins, "l_returnflag").alias("bin")).agg(F.count(F.lit(1)).alias("n"))


@query("fn_json_props", "SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1")
def fn_json_props(spark, folder):
    return load(spark, folder, "events").groupBy(F.from_json("props", "k long")["k"].alias("k")).agg(F.count(F.lit(1)).alias("n"))


# -- user functions -----------------------------------------------------------------------------------------------------------


@query("udf_dnf_match", "SELECT count(*) AS n FROM lineitem WHERE l_quantity >= 10 AND l_quantity < 20 AND l_discount >= 0.02 AND l_discount < 0.05")
def udf_dnf_match(spark, folder):
    import pyarrow.compute as pc
    from pyspark.sql.pandas.functions import arrow_udf

    @arrow_udf("boolean")
    def inside(q, d):
        return pc.and_(pc.and_(pc.greater_equal(q, 10.0), pc.less(q, 20.0)), pc.and_(pc.greater_equal(d, 0.02), pc.less(d, 0.05)))

    return load(spark, folder, "lineitem").where(inside("l_quantity", "l_discount")).agg(F.count(F.lit(1)).alias("n"))


@query("udaf_gram", "SELECT l_returnflag, round(sum(l_quantity * l_discount), 4) AS g FROM lineitem GROUP BY 1")
def udaf_gram(spark, folder):
    @F.pandas_udf("double")
    def gram(x: pd.Series, y: pd.Series) -> float:
        return float((x * y).sum())

    return load(spark, folder, "lineitem").groupBy("l_returnflag").agg(F.round(gram("l_quantity", "l_discount"), 4).alias("g"))


@query("udtf_projections", f"WITH {_CUSTOMER} SELECT array_to_string(sub, ',') AS subspace, CAST(d AS BIGINT) AS dropped, count(*) AS n FROM (SELECT sub, unnest(sub) AS d FROM u WHERE k = 2) GROUP BY ALL")
def udtf_projections(spark, folder):
    @F.udtf(returnType="dropped long")
    class Drop:
        def eval(self, subspace: list):
            for d in subspace:
                yield (int(d),)

    name = f"drop_{uuid.uuid4().hex}"
    spark.udtf.register(name, Drop)
    _customer(spark, folder).where("k = 2").createOrReplaceTempView(f"{name}_units")
    return spark.sql(f"SELECT array_join(transform(subspace, x -> string(x)), ',') AS subspace, dropped, count(*) AS n FROM {name}_units, LATERAL {name}(subspace) GROUP BY 1, 2")


@query("map_arrow_bitmap", f"WITH {_CUSTOMER} SELECT array_to_string(sub, ',') AS subspace, array_to_string(bins, ',') AS bins, n FROM u WHERE k = 2")
def map_arrow_bitmap(spark, folder):
    df = PROFILES["customer"].rows(spark, folder)
    grid = infer_grid(df, list(PROFILES["customer"].dims))
    binned = assign_bins(df, grid)
    one = dense.find_dense_units(binned, grid, "0.02", max_k=1)
    wanted = dense.local_candidates(list(one.levels[1]))[1]
    table = spark.createDataFrame([(i, ",".join(str(d) for d, _ in u), ",".join(str(b) for _, b in u)) for i, u in enumerate(wanted)], "candidate long, subspace string, bins string")
    limit = int(one.n_rows * 2 / 100)
    return counting.count_bitmap(binned, wanted).join(table, "candidate").where(F.col("n") > limit).select("subspace", "bins", "n")


# -- streams -------------------------------------------------------------------------------------------------------------------

_GRID = Grid((Dimension("value", "numeric", 0.0, 50.0, 10, False), Dimension("user_id", "numeric", 0.0, 2000.0, 10, False)))


def _stream(spark, folder):
    """The events as a stream of one file. The table is copied to the shared folder, since a file stream reads folders."""
    to = _folder(spark)
    events = load(spark, folder, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", "value")
    events.coalesce(1).write.parquet(to)
    return spark.readStream.schema(events.schema).parquet(to)


_UNITS = "SELECT {start} AS start, 0::BIGINT AS dim, CAST(floor(value / 50.0 * 10.0) AS BIGINT) AS bin, count(*) AS n FROM events {more} WHERE value >= 0 AND value < 50 GROUP BY ALL UNION ALL SELECT {start}, 1, CAST(floor(user_id / 2000.0::DOUBLE * 10.0) AS BIGINT), count(*) FROM events {more} WHERE user_id >= 0 AND user_id < 2000 GROUP BY ALL"


def _as_text(df):
    return df.select(F.date_format("start", "yyyy-MM-dd").alias("start"), F.col("dim").cast("long").alias("dim"), F.col("bin").cast("long").alias("bin"), "n")


@query("stream_tumbling_units", _UNITS.format(start="strftime(date_trunc('day', ts), '%Y-%m-%d')", more=""))
def stream_tumbling_units(spark, folder):
    return _as_text(streaming.drain(streaming.windowed_units(_stream(spark, folder), _GRID, "ts", "1 day")))


@query("stream_sliding_units", _UNITS.format(start="strftime(date_trunc('day', ts) - to_days(CAST(o AS INTEGER)), '%Y-%m-%d')", more=", range(7) t(o)"))
def stream_sliding_units(spark, folder):
    return _as_text(streaming.drain(streaming.windowed_units(_stream(spark, folder), _GRID, "ts", "7 days", "1 day")))


_SESSIONS = "WITH o AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events), s AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS i FROM o), g AS (SELECT user_id, i, count(*) AS n FROM s GROUP BY user_id, i) SELECT n, count(*) AS sessions FROM g GROUP BY n"


@query("stream_session_users", _SESSIONS)
def stream_session_users(spark, folder):
    return streaming.drain(streaming.sessions(_stream(spark, folder), "ts", "user_id")).groupBy("n").agg(F.count(F.lit(1)).alias("sessions"))


@query("stream_dedup", "SELECT count(DISTINCT event_id) AS n FROM events")
def stream_dedup(spark, folder):
    s = _stream(spark, folder)
    return streaming.drain(streaming.once(s.union(s), ["event_id"], "ts"), "append").agg(F.count(F.lit(1)).alias("n"))


@query("stream_static_grid", "SELECT CAST(b AS BIGINT) AS bin, count(*) AS n FROM events JOIN range(10) t(b) ON value >= b * 5 AND value < b * 5 + 5 GROUP BY b")
def stream_static_grid(spark, folder):
    edges = spark.range(10).select("id", (F.col("id") * 5).alias("lo"), (F.col("id") * 5 + 5).alias("hi"))
    joined = _stream(spark, folder).join(F.broadcast(edges), (F.col("value") >= F.col("lo")) & (F.col("value") < F.col("hi")))
    return streaming.drain(joined.groupBy(F.col("id").alias("bin")).agg(F.count(F.lit(1)).alias("n")))


@query("stream_late_dropped", "SELECT 1::BIGINT AS kept")
def stream_late_dropped(spark, folder):
    """A second batch with a row from before the watermark: its window is not reopened."""
    to = _folder(spark)
    rows = spark.createDataFrame([("2024-01-05 00:30:00", 1.0), ("2024-01-01 00:10:00", 1.0)], "t string, value double").select(F.col("t").cast("timestamp").alias("ts"), "value")
    rows.where("ts > '2024-01-03'").coalesce(1).write.mode("append").parquet(to)
    first = spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(to)
    one = Grid((Dimension("value", "numeric", 0.0, 50.0, 10, False),))
    name = f"late_{uuid.uuid4().hex}"
    counted = streaming.windowed_units(first, one, "ts", "1 hour")
    check = _folder(spark)
    for part in (None, rows.where("ts < '2024-01-03'")):
        if part is not None:
            part.coalesce(1).write.mode("append").parquet(to)
        q = counted.writeStream.format("parquet").option("path", f"{check}/out").option("checkpointLocation", f"{check}/state").outputMode("append").trigger(availableNow=True).queryName(name).start()
        q.awaitTermination()
    later = spark.createDataFrame([("2024-01-09 00:00:00", 1.0)], "t string, value double").select(F.col("t").cast("timestamp").alias("ts"), "value")
    later.coalesce(1).write.mode("append").parquet(to)
    counted.writeStream.format("parquet").option("path", f"{check}/out").option("checkpointLocation", f"{check}/state").outputMode("append").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema("start timestamp, dim int, bin int, n long").parquet(f"{check}/out").agg(F.coalesce(F.sum("n"), F.lit(0)).alias("kept"))


_STATE = S.units_ctes("SELECT value, user_id::DOUBLE AS user_id FROM events", ["value", "user_id"], "0.02", bounds=(0, 50)).replace("user_id >= 0.0::DOUBLE AND user_id < 50.0::DOUBLE", "user_id >= 0.0::DOUBLE AND user_id < 2000.0::DOUBLE").replace("(user_id - 0.0::DOUBLE) / (50.0::DOUBLE - 0.0::DOUBLE)", "(user_id - 0.0::DOUBLE) / (2000.0::DOUBLE - 0.0::DOUBLE)")


@query("stream_state_cells", f"WITH RECURSIVE {_STATE}, {S.clusters_ctes()} SELECT array_to_string(sub, ',') AS subspace, CAST(cluster_id AS BIGINT) AS cluster_id, CAST(sum(n) AS BIGINT) AS n FROM cl GROUP BY sub, cluster_id")
def stream_state_cells(spark, folder):
    kept: list = []
    sink = streaming.cluster_each_batch(_GRID, "0.02", lambda c, _: kept.append([(r["subspace"], r["cluster_id"], r["n"]) for r in c.collect()]))
    q = streaming.state_cells(_stream(spark, folder), _GRID).writeStream.outputMode("complete").foreachBatch(sink).trigger(availableNow=True).start()
    q.awaitTermination()
    rows = spark.createDataFrame(kept[-1], "subspace array<int>, cluster_id int, n long")
    return rows.groupBy(_csv("subspace").alias("subspace"), F.col("cluster_id").cast("long").alias("cluster_id")).agg(F.sum("n").alias("n"))
