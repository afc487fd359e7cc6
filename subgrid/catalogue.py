"""Registered queries of the clustering engine and their SQL twins.

Arrays come out as comma-joined text, floats rounded to six decimals, whole numbers as long.
"""

from __future__ import annotations

from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from decimal import Decimal

import pyarrow as pa
from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from subgrid import baselines, measures, workloads
from subgrid import sqltext as S
from subgrid.functions.domains import infer_grid
from subgrid.functions.grid import Dimension, Grid, assign_bins
from subgrid.operators import assign, candidates, components, counting, cover, dense, prune, regions
from subgrid.plans import describe
from subgrid.plans.api import SubspaceClusterer
from subgrid.sources import load
from subgrid.workloads import PLANTED, PROFILES

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        if name in QUERIES:
            raise ValueError(name)
        QUERIES[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return add


def csv(c) -> F.Column:
    return F.concat_ws(",", F.transform(c, lambda x: x.cast("string")))


def shown(units: DataFrame, *more: str) -> DataFrame:
    return units.select(F.col("k").cast("long").alias("k"), csv("subspace").alias("subspace"), csv("bins").alias("bins"), *more)


def rows_of(spark, folder, name) -> DataFrame:
    return PROFILES[name].rows(spark, folder)


def search(spark, folder, name, tau, xi=10, **options):
    df = rows_of(spark, folder, name).persist()
    try:
        grid = infer_grid(df, list(PROFILES[name].dims), xi)
        return grid, dense.find_dense_units(assign_bins(df, grid), grid, tau, **options)
    finally:
        df.unpersist()


def units(spark, folder, name, tau, **options) -> DataFrame:
    return search(spark, folder, name, tau, **options)[1].frame(spark)


def u_ctes(name: str, tau, **options) -> str:
    return S.units_ctes(PROFILES[name].sql, list(PROFILES[name].dims), tau, **options)


UNITS_SQL = f"SELECT {S.shown()}, n FROM u"
#: tau of the searches that have a query for every table.
TAU = {"lineitem": "0.01", "lineorder": "0.005", "events": "0.005", "customer": "0.01", "docs": "0.02", "emb8": "0.02", "orders": "0.01", "part": "0.01", "supplier": "0.02"}


# -- grid -------------------------------------------------------------------------------------------------------------


def _bounds(name: str) -> None:
    p = PROFILES[name]
    sql = " UNION ALL ".join(f"SELECT {i}::BIGINT AS dim, '{c}' AS name, min({c})::DOUBLE AS lo, max({c})::DOUBLE AS hi FROM p" for i, c in enumerate(p.dims))

    @query(f"grid_bounds_{name}", f"WITH p AS ({p.sql}) {sql}")
    def run(spark, folder):
        return infer_grid(rows_of(spark, folder, name), list(p.dims)).frame(spark).select(F.col("dim").cast("long").alias("dim"), "name", "lo", "hi")


for _name in ("lineitem", "lineorder", "events", "customer", "docs"):
    _bounds(_name)


def _assign(query_name: str, name: str) -> None:
    p = PROFILES[name]
    names = [f"b{i}" for i in range(len(p.dims))]

    @query(query_name, f"WITH {S.bins_ctes(p.sql, list(p.dims))} SELECT {', '.join(f'CAST({b} AS BIGINT) AS {b}' for b in names)}, count(*) AS n FROM c GROUP BY ALL")
    def run(spark, folder):
        df = rows_of(spark, folder, name)
        cells = counting.build_cells(assign_bins(df, infer_grid(df, list(p.dims))))
        return cells.select(*[F.col(b).cast("long").alias(b) for b in names], "n")


_assign("bin_assign_lineitem", "lineitem")
_assign("bin_temporal", "orders")
_assign("bin_nulls_docs", "docs")


@query("bin_edges", "SELECT CAST(b AS BIGINT) AS bin, round(lo + b * (hi - lo) / 10, 6) AS low, round(lo + (b + 1) * (hi - lo) / 10, 6) AS high FROM (SELECT min(l_quantity)::DOUBLE AS lo, max(l_quantity)::DOUBLE AS hi FROM lineitem), range(10) t(b)")
def bin_edges(spark, folder):
    d = infer_grid(load(spark, folder, "lineitem"), ["l_quantity"]).dims[0]
    return spark.createDataFrame([(b, *(round(x, 6) for x in d.edges(b, b + 1))) for b in range(d.xi)], "bin long, low double, high double")


_CATEGORY_SQL = "SELECT {c} AS value, CAST(2 * (dense_rank() OVER (ORDER BY {c}) - 1) AS BIGINT) AS bin, count(*) AS n FROM {t} GROUP BY {c}"


def _categorical(query_name: str, table: str, column: str) -> None:
    @query(query_name, _CATEGORY_SQL.format(c=column, t=table))
    def run(spark, folder):
        df = load(spark, folder, table)
        grid = infer_grid(df, [column])
        return assign_bins(df, grid, [column]).groupBy(F.col(column).alias("value"), F.col("b0").cast("long").alias("bin")).agg(F.count(F.lit(1)).alias("n"))


_categorical("bin_categorical", "lineitem", "l_returnflag")
_categorical("bin_categorical_events", "events", "event_type")
_categorical("bin_categorical_lang", "documents", "lang")
_categorical("bin_categorical_priority", "orders", "o_orderpriority")


@query("bin_categorical_by_frequency", "SELECT o_orderpriority AS value, CAST(2 * (row_number() OVER (ORDER BY count(*) DESC, o_orderpriority) - 1) AS BIGINT) AS bin, count(*) AS n FROM orders GROUP BY o_orderpriority")
def bin_categorical_by_frequency(spark, folder):
    df = load(spark, folder, "orders")
    return assign_bins(df, infer_grid(df, ["o_orderpriority"], order="frequency"), ["o_orderpriority"]).groupBy(F.col("o_orderpriority").alias("value"), F.col("b0").cast("long").alias("bin")).agg(F.count(F.lit(1)).alias("n"))


# -- dense units -----------------------------------------------------------------------------------------------------------


def _one(name: str) -> None:
    @query(f"dense_1d_{name}", f"WITH {u_ctes(name, TAU[name], max_k=1)} {UNITS_SQL}")
    def run(spark, folder):
        return shown(units(spark, folder, name, TAU[name], max_k=1), "n")


for _name in TAU:
    _one(_name)


def _levels(query_name: str, name: str, tau=None, **options) -> None:
    @query(query_name, f"WITH {u_ctes(name, tau or TAU[name])} {UNITS_SQL}")
    def run(spark, folder):
        return shown(units(spark, folder, name, tau or TAU[name], **options), "n")


for _name in ("lineitem", "lineorder", "events", "customer", "docs", "emb8"):
    _levels(f"dense_units_{_name}", _name)
for _how in ("cells", "subspace", "bitmap", "cube"):
    _levels(f"dense_units_{_how}", "lineorder", counting_how=_how)
_levels("dense_units_batched", "lineorder", batch=2000)
_levels("dense_units_levels2", "events", levels_per_pass=2)
_levels("dense_units_against_candidates", "events", prune_against="candidates")
_levels("dense_units_docs_bitmap", "docs", counting_how="bitmap")


@query("dense_units_two_pass", f"WITH {u_ctes('events', '0.005')} {UNITS_SQL}")
def dense_units_two_pass(spark, folder):
    df = rows_of(spark, folder, "events")
    grid = infer_grid(df, list(PROFILES["events"].dims))
    return shown(dense.two_pass_local(assign_bins(df, grid), grid, "0.005").frame(spark), "n")


@query("dense_units_sampled", "SELECT 0::BIGINT AS n_false, true AS recall_of_95_percent")
def dense_units_sampled(spark, folder):
    """Units found from a sample of half the rows, held against those of all rows."""
    df = rows_of(spark, folder, "events")
    grid = infer_grid(df, list(PROFILES["events"].dims))
    binned = assign_bins(df, grid)
    got, want = ({(u, n) for level in found.levels.values() for u, n in level.items()} for found in (dense.sample_then_verify(binned, grid, "0.01", 0.5), dense.find_dense_units(binned, grid, "0.01")))
    return spark.createDataFrame([(len(got - want), len(got & want) >= 0.95 * len(want))], "n_false long, recall_of_95_percent boolean")


@query("level_counts_events", f"WITH {u_ctes('events', TAU['events'])} SELECT CAST(k AS BIGINT) AS k, count(*) AS n_dense, count(DISTINCT sub) AS n_subspaces, 1::BIGINT AS passes FROM u GROUP BY k")
def level_counts_events(spark, folder):
    """Dense units, subspaces that hold them, and passes over the rows, by level."""
    levels = search(spark, folder, "events", TAU["events"])[1].level_frame(spark)
    return levels.where("n_dense > 0").select(F.col("k").cast("long").alias("k"), "n_dense", "n_subspaces", F.col("passes").cast("long").alias("passes"))


@query("dense_units_maximal", f"WITH {u_ctes('docs', '0.05')} SELECT {S.shown('a.k', 'a.sub', 'a.bins')}, a.n FROM u a WHERE NOT EXISTS (SELECT 1 FROM u b WHERE b.k > a.k AND list_has_all(b.items, a.items))")
def dense_units_maximal(spark, folder):
    df = rows_of(spark, folder, "docs")
    grid = infer_grid(df, list(PROFILES["docs"].dims))
    return shown(dense.maximal_only(assign_bins(df, grid), grid, "0.05"), "n")


@query("full_histogram_lineitem", f"WITH {u_ctes('lineitem', '0.01')} {UNITS_SQL}")
def full_histogram_lineitem(spark, folder):
    df = rows_of(spark, folder, "lineitem")
    grid = infer_grid(df, list(PROFILES["lineitem"].dims))
    return shown(baselines.full_histogram(assign_bins(df, grid), grid, "0.01"), "n")


def _items(column="items"):
    return F.concat_ws(",", F.transform(column, lambda x: (x["dim"] * 1000 + x["bin"]).cast("string"))).alias("items")


def _level_items(spark, folder, name, tau, k):
    return candidates.with_items(units(spark, folder, name, tau, max_k=k).where(F.col("k") == k)).select("items")


@query("candidates_k2", f"WITH {u_ctes('events', '0.01', max_k=1)} SELECT concat_ws(',', a.items[1], b.items[1]) AS items FROM u a JOIN u b ON a.sub[1] < b.sub[1]")
def candidates_k2(spark, folder):
    return candidates.join_level(_level_items(spark, folder, "events", "0.01", 1)).select(_items())


_K3 = "two AS (SELECT * FROM u WHERE k = 2), raw AS (SELECT a.items[1] AS i, a.items[2] AS j, b.items[2] AS l FROM two a JOIN two b ON a.items[1] = b.items[1] AND a.sub[2] < b.sub[2])"


@query("candidates_k3", f"WITH {u_ctes('events', '0.005', max_k=2)}, {_K3} SELECT concat_ws(',', i, j, l) AS items FROM raw")
def candidates_k3(spark, folder):
    return candidates.join_level(_level_items(spark, folder, "events", "0.005", 2)).select(_items())


@query("candidate_prune", f"WITH {u_ctes('events', '0.005', max_k=2)}, {_K3} SELECT concat_ws(',', i, j, l) AS items FROM raw WHERE EXISTS (SELECT 1 FROM two WHERE items = [j, l])")
def candidate_prune(spark, folder):
    two = _level_items(spark, folder, "events", "0.005", 2)
    return candidates.prune_level(candidates.join_level(two), two).select(_items())


@query("closure_violations", "SELECT '' AS items, '' AS projection WHERE false")
def closure_violations(spark, folder):
    found = measures.closure_violations(units(spark, folder, "docs", TAU["docs"]))
    return found.select(_items(), _items("projection").alias("projection"))


@query("unit_members", f"WITH {S.bins_ctes(PROFILES['lineitem'].sql, list(PROFILES['lineitem'].dims))} SELECT count(*) AS n FROM c WHERE b0 = 3 AND b2 = 5")
def unit_members(spark, folder):
    from subgrid.functions.grid import contains

    df = rows_of(spark, folder, "lineitem")
    return assign_bins(df, infer_grid(df, list(PROFILES["lineitem"].dims))).where(contains([0, 2], [3, 5])).agg(F.count(F.lit(1)).alias("n"))


@query("selectivity_lineitem", f"WITH {u_ctes('lineitem', '0.01')} SELECT {S.shown()}, round(n::DOUBLE / (SELECT count(*) FROM p), 6) AS selectivity FROM u")
def selectivity_lineitem(spark, folder):
    return shown(units(spark, folder, "lineitem", "0.01"), F.round("selectivity", 6).alias("selectivity"))


# -- selection of subspaces --------------------------------------------------------------------------------------------------

_COVER = "cov AS (SELECT k, sub, count(*) AS n_units, CAST(sum(n) AS BIGINT) AS coverage FROM u GROUP BY k, sub), rk AS (SELECT *, row_number() OVER (PARTITION BY k ORDER BY coverage DESC, sub) AS i FROM cov)"
_BIT = "CASE WHEN {z} >= 1 THEN log2({z}::DOUBLE) ELSE 0 END"
_CUTS = (
    "hd AS (SELECT *, sum(coverage) OVER (PARTITION BY k ORDER BY i) AS head, sum(coverage) OVER (PARTITION BY k) AS total, count(*) OVER (PARTITION BY k) AS m FROM rk)"
    ", ct AS (SELECT k, i, CAST((head + i - 1) // i AS BIGINT) AS a, CAST((total - head + m - i - 1) // (m - i) AS BIGINT) AS b FROM hd WHERE i < m)"
    f", ln AS (SELECT ct.k, ct.i, ct.a, ct.b, round(sum(CASE WHEN rk.i <= ct.i THEN {_BIT.format(z='abs(rk.coverage - ct.a)')} ELSE {_BIT.format(z='abs(rk.coverage - ct.b)')} END) + {_BIT.format(z='ct.a')} + {_BIT.format(z='ct.b')}, 6) AS code FROM ct JOIN rk ON rk.k = ct.k GROUP BY ct.k, ct.i, ct.a, ct.b)"
    ", bs AS (SELECT *, row_number() OVER (PARTITION BY k ORDER BY code, i DESC) = 1 AS chosen FROM ln)"
)


def _coverage(name: str) -> None:
    base = f"WITH {u_ctes(name, TAU[name])}, {_COVER}"

    @query(f"coverage_{name}", f"{base} SELECT CAST(k AS BIGINT) AS k, array_to_string(sub, ',') AS subspace, n_units, coverage, i AS rank FROM rk")
    def run(spark, folder):
        c = prune.coverage(units(spark, folder, name, TAU[name]))
        return c.select(F.col("k").cast("long").alias("k"), csv("subspace").alias("subspace"), "n_units", "coverage", F.col("rank").cast("long").alias("rank"))

    @query(f"mdl_code_length_{name}", f"{base}, {_CUTS} SELECT CAST(k AS BIGINT) AS k, i, a AS mu_selected, b AS mu_pruned, code AS code_length, chosen FROM bs")
    def cuts(spark, folder):
        c = prune.mdl_cut(prune.coverage(units(spark, folder, name, TAU[name])))
        return c.select(F.col("k").cast("long").alias("k"), F.col("i").cast("long").alias("i"), "mu_selected", "mu_pruned", "code_length", "chosen")

    @query(f"mdl_selected_{name}", f"{base}, {_CUTS} SELECT CAST(rk.k AS BIGINT) AS k, array_to_string(sub, ',') AS subspace, coalesce(rk.i <= c.i, true) AS selected FROM rk LEFT JOIN (SELECT k, i FROM bs WHERE chosen) c ON rk.k = c.k")
    def chosen(spark, folder):
        c = prune.coverage(units(spark, folder, name, TAU[name]))
        return prune.selected(c, prune.mdl_cut(c)).select(F.col("k").cast("long").alias("k"), csv("subspace").alias("subspace"), "selected")


for _name in ("lineitem", "events", "docs"):
    _coverage(_name)


def _pruned_units_sql(name: str, tau: str) -> str:
    """Levels 1 to 3 with the cut from level 2: a level-3 unit needs its two joined parts and the third projection dense, the joined parts in kept subspaces."""
    return (
        f"WITH {u_ctes(name, tau, max_k=3)}, {_COVER.replace('FROM u', 'FROM (SELECT * FROM u WHERE k = 2)')}, {_CUTS}"
        ", keep AS (SELECT rk.sub FROM rk LEFT JOIN (SELECT k, i FROM bs WHERE chosen) c ON rk.k = c.k WHERE coalesce(rk.i <= c.i, true))"
        ", two AS (SELECT * FROM u WHERE k = 2), kept2 AS (SELECT two.* FROM two WHERE sub IN (SELECT sub FROM keep))"
        f", three AS (SELECT u.* FROM u WHERE k = 3 AND items[1:2] IN (SELECT items FROM kept2) AND [items[1], items[3]] IN (SELECT items FROM kept2) AND items[2:3] IN (SELECT items FROM kept2))"
        f" SELECT {S.shown()}, n FROM (SELECT * FROM u WHERE k < 3 UNION ALL SELECT * FROM three)"
    )


@query("dense_units_mdl_events", _pruned_units_sql("events", "0.005"))
def dense_units_mdl_events(spark, folder):
    return shown(units(spark, folder, "events", "0.005", prune_how="mdl", max_k=3), "n")


@query("dense_units_mdl_docs", _pruned_units_sql("docs", "0.02"))
def dense_units_mdl_docs(spark, folder):
    return shown(units(spark, folder, "docs", "0.02", prune_how="mdl", max_k=3), "n")


def _readings_sql(name: str, tau: str) -> str:
    """Shares of pruned subspaces at levels 2 and 3 for all readings of the code length: level 3 is what candidates from kept subspaces leave."""
    parts = []
    for unit in ("count", "percent"):
        for reading in ("zero", "plus1"):
            x = "coverage" if unit == "count" else "100 * coverage // (SELECT count(*) FROM p)"
            b = "log2(1 + {z}::DOUBLE)" if reading == "plus1" else _BIT
            tag = f"{unit[0]}{reading[0]}"

            def cuts(source: str, at: str, x=x, b=b) -> str:
                return (
                    f", cov{at} AS (SELECT sub, sum(n) AS coverage FROM {source} GROUP BY sub), rk{at} AS (SELECT sub, CAST({x} AS BIGINT) AS x, row_number() OVER (ORDER BY coverage DESC, sub) AS i FROM cov{at})"
                    f", hd{at} AS (SELECT *, sum(x) OVER (ORDER BY i) AS head, sum(x) OVER () AS total, count(*) OVER () AS m FROM rk{at})"
                    f", ct{at} AS (SELECT i, CAST((head + i - 1) // i AS BIGINT) AS a, CAST((total - head + m - i - 1) // (m - i) AS BIGINT) AS b FROM hd{at} WHERE i < m)"
                    f", ln{at} AS (SELECT c.i, round(sum(CASE WHEN r.i <= c.i THEN {b.format(z='abs(r.x - c.a)')} ELSE {b.format(z='abs(r.x - c.b)')} END) + {b.format(z='c.a')} + {b.format(z='c.b')}, 6) AS code FROM ct{at} c, rk{at} r GROUP BY c.i, c.a, c.b)"
                    f", keep{at} AS (SELECT sub FROM rk{at} WHERE i <= coalesce((SELECT i FROM ln{at} ORDER BY code, i DESC LIMIT 1), i))"
                    f", share{at} AS (SELECT round(1 - (SELECT count(*) FROM keep{at})::DOUBLE / count(*), 6) AS share FROM rk{at} HAVING count(*) > 0)"
                )

            kept = f"two{tag} AS MATERIALIZED (SELECT items FROM u WHERE k = 2 AND sub IN (SELECT sub FROM keep{tag}2))"
            three = f"three{tag} AS MATERIALIZED (SELECT * FROM u WHERE k = 3 AND items[1:2] IN (SELECT items FROM two{tag}) AND [items[1], items[3]] IN (SELECT items FROM two{tag}) AND items[2:3] IN (SELECT items FROM two{tag}))"
            parts.append((cuts("(SELECT * FROM u WHERE k = 2)", f"{tag}2") + f", {kept}, {three}" + cuts(f"three{tag}", f"{tag}3"), "".join(f" UNION ALL SELECT '{unit}', '{reading}', {k}, share FROM share{tag}{k}" for k in (2, 3)) + f" UNION ALL SELECT '{unit}', '{reading}', 1, 0.0"))
    return f"WITH {u_ctes(name, tau, max_k=3)}{''.join(c for c, _ in parts)} SELECT * FROM (SELECT '' AS units, '' AS bits, 0::BIGINT AS k, 0.0::DOUBLE AS share WHERE false{''.join(q for _, q in parts)})"


@query("pruned_share_readings", _readings_sql("docs", "0.02"))
def pruned_share_readings(spark, folder):
    df = rows_of(spark, folder, "docs")
    grid = infer_grid(df, list(PROFILES["docs"].dims))
    binned = assign_bins(df, grid)
    out = None
    for unit in ("count", "percent"):
        for bits in ("zero", "plus1"):
            got = dense.find_dense_units(binned, grid, "0.02", prune_how="mdl", prune_units=unit, bits=bits, max_k=3)
            part = measures.pruned_share(got.level_frame(spark)).select(F.lit(unit).alias("units"), F.lit(bits).alias("bits"), F.col("k").cast("long").alias("k"), F.round("share", 6).alias("share"))
            out = part if out is None else out.unionByName(part)
    return out


# -- different widths, categories, missing values -----------------------------------------------------------------------------


_MIXED = [5, 10, 20]


@query("mixed_xi_units", "WITH " + S.units_ctes("SELECT quantity, discount, total FROM (" + PROFILES["lineorder"].sql + ")", ["quantity", "discount", "total"], "0.001", xi=_MIXED, limits="((SELECT count(*) FROM p) * (CASE WHEN (gid >> 2) & 1 = 0 THEN 4 ELSE 1 END) * (CASE WHEN (gid >> 1) & 1 = 0 THEN 2 ELSE 1 END)) // 1000") + f" {UNITS_SQL}")
def mixed_xi_units(spark, folder):
    df = rows_of(spark, folder, "lineorder").select("quantity", "discount", "total")
    grid = infer_grid(df, ["quantity", "discount", "total"], dict(zip(("quantity", "discount", "total"), _MIXED, strict=True)))
    return shown(dense.find_dense_units(assign_bins(df, grid), grid, "0.001").frame(spark), "n")


_CATEGORICAL_SQL = """WITH p AS (SELECT 2 * (dense_rank() OVER (ORDER BY event_type) - 1) AS b0, user_id FROM events),
g AS (SELECT min(user_id)::DOUBLE AS lo, max(user_id)::DOUBLE AS hi FROM p),
c AS (SELECT b0, least(9, CAST(floor((user_id::DOUBLE - lo) / (hi - lo) * 10.0::DOUBLE) AS INTEGER)) AS b1 FROM p, g)"""


@query("categorical_units", f"{_CATEGORICAL_SQL} SELECT 2::BIGINT AS k, '0,1' AS subspace, concat_ws(',', b0, b1) AS bins, count(*) AS n FROM c GROUP BY b0, b1 HAVING count(*) > ((SELECT count(*) FROM p) * 2) // 100")
def categorical_units(spark, folder):
    df = load(spark, folder, "events").select("event_type", "user_id")
    grid = infer_grid(df, ["event_type", "user_id"])
    found = dense.find_dense_units(assign_bins(df, grid), grid, "0.02", scaling="none").frame(spark)
    return shown(found.where("k = 2"), "n")


@query("categorical_clusters", "SELECT CAST(count(DISTINCT event_type) AS BIGINT) AS most_categories FROM (SELECT event_type FROM events LIMIT 1)")
def categorical_clusters(spark, folder):
    df = load(spark, folder, "events").select("event_type", "user_id")
    grid = infer_grid(df, ["event_type", "user_id"])
    c = components.connected(dense.find_dense_units(assign_bins(df, grid), grid, "0.01", scaling="none").frame(spark).where("k = 2"))
    return c.groupBy("cluster_id").agg(F.countDistinct(F.element_at("bins", 1)).alias("n")).agg(F.max("n").alias("most_categories"))


_MISSING = S.units_ctes(workloads.planted_sql("p5", 0.2), [f"a{j}" for j in range(5)], "0.01", bounds=(0, 100))


@query("missing_units", f"WITH {_MISSING} {UNITS_SQL}")
def missing_units(spark, folder):
    df = workloads.planted_rows(spark, folder, "p5", missing=0.2)
    grid = PLANTED["p5"].grid()
    return shown(dense.find_dense_units(assign_bins(df, grid), grid, "0.01").frame(spark), "n")


_MEANS = ", ".join(f"coalesce(a{j}, avg(a{j}) OVER ()) AS a{j}" for j in range(10))


def _impute_sql() -> str:
    """F1 of the units of two and more dims: of rows with holes as they are, and with holes filled by the mean, against the complete rows."""
    units = lambda source: f"(WITH {S.units_ctes(source, [f'a{j}' for j in range(10)], '0.02', bounds=(0, 100))} SELECT items FROM u WHERE k > 1)"
    holes = workloads.planted_sql("p10", 0.2)
    made = f"whole AS MATERIALIZED {units(workloads.planted_sql('p10'))}, tolerated AS MATERIALIZED {units(holes)}, mean AS MATERIALIZED {units(f'SELECT {_MEANS} FROM ({holes})')}"
    one = "SELECT '{0}' AS how, count(*) AS n_units, count(*) FILTER (items IN (SELECT items FROM whole)) AS n_shared, round(2.0::DOUBLE * count(*) FILTER (items IN (SELECT items FROM whole)) / (count(*) + (SELECT count(*) FROM whole)), 6) AS f1 FROM {0}"
    return f"WITH {made} {one.format('tolerated')} UNION ALL {one.format('mean')}"


def _impute(query_name: str, hows: tuple[str, ...], sql: str | None) -> None:
    @query(query_name, sql)
    def run(spark, folder):
        """Unit-level F1 against the complete table: missing values tolerated, or filled."""
        grid, dims = PLANTED["p10"].grid(), [f"a{j}" for j in range(10)]
        holes = workloads.planted_rows(spark, folder, "p10", missing=0.2)

        def found(df):
            got = dense.find_dense_units(assign_bins(df, grid), grid, "0.02")
            return {u for level in got.levels.values() for u in level if len(u) > 1}

        whole = found(workloads.planted_rows(spark, folder, "p10"))
        out = []
        for how in hows:
            own = found(holes if how == "tolerated" else baselines.impute(holes, dims, how))
            both = len(own & whole)
            out.append((how, len(own), both, round(2 * both / (len(own) + len(whole)), 6)))
        return spark.createDataFrame(out, "how string, n_units long, n_shared long, f1 double")


_impute("impute_compare", ("tolerated", "mean"), _impute_sql())
_impute("impute_marginal", ("marginal",), None)


# -- clusters, regions, descriptions ------------------------------------------------------------------------------------------

CLUSTER_TAU = {"lineorder": "0.01", "events": "0.01", "docs": "0.05", "customer": "0.02"}


def clusters(spark, folder, name, how="dfs"):
    return components.connected(units(spark, folder, name, CLUSTER_TAU[name]), how)


def c_ctes(name: str) -> str:
    return f"WITH RECURSIVE {u_ctes(name, CLUSTER_TAU[name])}, {S.clusters_ctes()}"


def _clusters(name: str) -> None:
    @query(f"face_edges_{name}", f"{c_ctes(name)} SELECT CAST(a.k AS BIGINT) AS k, array_to_string(a.sub, ',') AS subspace, array_to_string(a.bins, ',') AS bins_a, array_to_string(b.bins, ',') AS bins_b FROM h JOIN v a ON a.id = h.a JOIN v b ON b.id = h.b")
    def edges(spark, folder):
        e = components.face_edges(units(spark, folder, name, CLUSTER_TAU[name]))
        return e.select(F.col("k").cast("long").alias("k"), csv("subspace").alias("subspace"), csv("bins_a").alias("bins_a"), csv("bins_b").alias("bins_b"))

    sql = f"{c_ctes(name)} SELECT {S.shown()}, n, CAST(cluster_id AS BIGINT) AS cluster_id FROM cl"

    @query(f"clusters_{name}", sql)
    def run(spark, folder):
        return shown(clusters(spark, folder, name), "n", F.col("cluster_id").cast("long").alias("cluster_id"))

    @query(f"cluster_sizes_{name}", f"{c_ctes(name)} SELECT CAST(k AS BIGINT) AS k, array_to_string(sub, ',') AS subspace, CAST(cluster_id AS BIGINT) AS cluster_id, count(*) AS n_units, CAST(sum(n) AS BIGINT) AS n_points FROM cl GROUP BY k, sub, cluster_id")
    def sizes(spark, folder):
        c = clusters(spark, folder, name).groupBy("k", "subspace", "cluster_id").agg(F.count(F.lit(1)).alias("n_units"), F.sum("n").alias("n_points"))
        return c.select(F.col("k").cast("long").alias("k"), csv("subspace").alias("subspace"), F.col("cluster_id").cast("long").alias("cluster_id"), "n_units", "n_points")

    if name in ("events", "customer"):

        @query(f"clusters_labels_{name}", sql)
        def labels(spark, folder):
            return shown(clusters(spark, folder, name, "labels"), "n", F.col("cluster_id").cast("long").alias("cluster_id"))


for _name in CLUSTER_TAU:
    _clusters(_name)


@query("clusters_islands_1d", f"WITH {u_ctes('customer', '0.02', max_k=1)}, s AS (SELECT sub, bins, n, bins[1] - row_number() OVER (PARTITION BY sub ORDER BY bins[1]) AS run FROM u) SELECT 1::BIGINT AS k, array_to_string(sub, ',') AS subspace, array_to_string(bins, ',') AS bins, n, dense_rank() OVER (PARTITION BY sub ORDER BY run) - 1 AS cluster_id FROM s")
def clusters_islands_1d(spark, folder):
    return shown(components.islands(units(spark, folder, "customer", "0.02", max_k=1)), "n", F.col("cluster_id").cast("long").alias("cluster_id"))


_BOXES = "box AS (SELECT a.sub, a.cluster_id, a.bins[1] AS l1, a.bins[2] AS l2, b.bins[1] + 1 AS h1, b.bins[2] + 1 AS h2 FROM cl a JOIN cl b ON a.sub = b.sub AND a.cluster_id = b.cluster_id AND a.bins[1] <= b.bins[1] AND a.bins[2] <= b.bins[2] WHERE a.k = 2), full_ AS (SELECT box.* FROM box JOIN cl c ON c.sub = box.sub AND c.cluster_id = box.cluster_id AND c.bins[1] >= l1 AND c.bins[1] < h1 AND c.bins[2] >= l2 AND c.bins[2] < h2 GROUP BY ALL HAVING count(*) = (h1 - l1) * (h2 - l2))"


@query("maximal_boxes_2d_customer", f"{c_ctes('customer')}, {_BOXES} SELECT array_to_string(sub, ',') AS subspace, CAST(cluster_id AS BIGINT) AS cluster_id, concat_ws(',', l1, l2) AS lo_bins, concat_ws(',', h1, h2) AS hi_bins FROM full_ f WHERE NOT EXISTS (SELECT 1 FROM full_ o WHERE o.sub = f.sub AND o.cluster_id = f.cluster_id AND o.l1 <= f.l1 AND o.l2 <= f.l2 AND o.h1 >= f.h1 AND o.h2 >= f.h2 AND (o.l1, o.l2, o.h1, o.h2) <> (f.l1, f.l2, f.h1, f.h2))")
def maximal_boxes_2d_customer(spark, folder):
    found = regions.all_maximal(clusters(spark, folder, "customer").where("k = 2"))
    return found.select(csv("subspace").alias("subspace"), F.col("cluster_id").cast("long").alias("cluster_id"), csv("lo_bins").alias("lo_bins"), csv("hi_bins").alias("hi_bins"))


def _faults(found: DataFrame, held: DataFrame) -> DataFrame:
    """How many units no box holds, cells of boxes outside the cluster, and boxes without a unit of their own."""
    kept = found.where("kept")
    pairs = regions.incidence(kept, held)
    bare = held.join(pairs, ["subspace", "cluster_id", "bins"], "left_anti").agg(F.count(F.lit(1)).alias("uncovered"))
    inside = pairs.groupBy("subspace", "cluster_id", "region_id").agg(F.count(F.lit(1)).alias("c"))
    outside = kept.join(inside, ["subspace", "cluster_id", "region_id"], "left").agg(F.coalesce(F.sum(F.col("n_units") - F.coalesce("c", F.lit(0))), F.lit(0)).alias("outside"))
    spare = kept.join(cover.remove_redundant(kept, held, "once").where("kept"), ["subspace", "cluster_id", "region_id"], "left_anti").agg(F.count(F.lit(1)).alias("redundant"))
    return bare.crossJoin(outside).crossJoin(spare)


def _cover(query_name: str, name: str, how: str, order: str) -> None:
    @query(query_name, "SELECT 0::BIGINT AS uncovered, 0::BIGINT AS outside, 0::BIGINT AS redundant")
    def run(spark, folder):
        held = clusters(spark, folder, name)
        return _faults(cover.describe_clusters(held, how, order), held)


_cover("cover_minimal_docs", "docs", "remove", "seeded")
_cover("cover_minimal_events", "events", "remove", "ascending")
_cover("cover_minimal_customer", "customer", "remove", "ascending")


@query("cover_growth_2d", "SELECT 0::BIGINT AS uncovered, 0::BIGINT AS outside")
def cover_growth_2d(spark, folder):
    held = clusters(spark, folder, "customer").where("k = 2")
    return _faults(regions.grow_cover(held, "ascending"), held).drop("redundant")


#: Two overlapping boxes of the worked example, as (lo, hi) of bins.
EXAMPLE = (((2, 4), (6, 8)), ((4, 2), (8, 6)))


def example_units() -> set:
    return {c for b in EXAMPLE for c in regions.cells_of(b)}


def example_clusters(spark) -> DataFrame:
    rows = [(2, [0, 1], list(u), 1, 0.0, True) for u in sorted(example_units())]
    return components.connected(spark.createDataFrame(rows, dense.UNIT_SCHEMA))


@query("cover_compare_example", "SELECT 3::BIGINT AS grown, 2::BIGINT AS removed, 2::BIGINT AS added, 2::BIGINT AS optimal")
def cover_compare_example(spark, folder):
    r = measures.cover_ratio(example_units())
    return spark.createDataFrame([(r["grown"], r["removed"], r["added"], r["optimal"])], "grown long, removed long, added long, optimal long")


def _example_cover(how: str) -> None:
    @query(f"cover_{how}_example", "SELECT * FROM (VALUES ('2,4', '6,8'), ('4,2', '8,6')) t(lo_bins, hi_bins)")
    def run(spark, folder):
        return cover.describe_clusters(example_clusters(spark), how, "ascending").where("kept").select(csv("lo_bins").alias("lo_bins"), csv("hi_bins").alias("hi_bins"))


for _how in ("remove", "add", "optimal"):
    _example_cover(_how)

EXAMPLE_GRID = Grid((Dimension("a", "numeric", 20.0, 70.0, 10, False), Dimension("s", "numeric", 0.0, 10.0, 10, False)))


@query("dnf_example", "SELECT '(30 <= a < 50 and 4 <= s < 8) or (40 <= a < 60 and 2 <= s < 6)' AS dnf, 28::BIGINT AS n_units")
def dnf_example(spark, folder):
    c = example_clusters(spark)
    return describe.to_dnf(cover.describe_clusters(c, "remove", "ascending"), EXAMPLE_GRID, c).select("dnf", "n_units")


@query("dnf_count", f"{c_ctes('customer')} SELECT array_to_string(sub, ',') AS subspace, CAST(cluster_id AS BIGINT) AS cluster_id, CAST(sum(n) AS BIGINT) AS n_points FROM cl WHERE k = 2 GROUP BY sub, cluster_id")
def dnf_count(spark, folder):
    df = rows_of(spark, folder, "customer")
    result = SubspaceClusterer(list(PROFILES["customer"].dims), tau=Decimal(CLUSTER_TAU["customer"])).run(df)
    found = result.descriptions.where("k = 2").collect()
    sums = df.agg(*[F.count_if(F.expr(r["predicate"])).alias(str(i)) for i, r in enumerate(found)]).first()
    rows = [(",".join(map(str, r["subspace"])), r["cluster_id"], sums[str(i)]) for i, r in enumerate(found)]
    return spark.createDataFrame(rows, "subspace string, cluster_id long, n_points long")


@query("descriptions_lineorder")
def flagship(spark, folder):
    df = rows_of(spark, folder, "lineorder9").persist()
    try:
        return SubspaceClusterer(list(PROFILES["lineorder9"].dims), tau=Decimal("0.01"), report="maximal").run(df).descriptions
    finally:
        df.unpersist()


@query("descriptions_lineorder_counts", f"WITH RECURSIVE {S.units_ctes(PROFILES['lineorder9'].sql, list(PROFILES['lineorder9'].dims), '0.01')}, {S.clusters_ctes()}, t AS (SELECT DISTINCT sub FROM cl) SELECT CAST(any_value(k) AS BIGINT) AS k, array_to_string(sub, ',') AS subspace, CAST(cluster_id AS BIGINT) AS cluster_id, count(*) AS n_units, CAST(sum(n) AS BIGINT) AS n_points FROM cl WHERE NOT EXISTS (SELECT 1 FROM t WHERE len(t.sub) > len(cl.sub) AND list_has_all(t.sub, cl.sub)) GROUP BY sub, cluster_id")
def descriptions_lineorder_counts(spark, folder):
    """Clusters that the flagship describes, with their units and rows."""
    found = flagship(spark, folder)
    return found.select(F.col("k").cast("long").alias("k"), csv("subspace").alias("subspace"), F.col("cluster_id").cast("long").alias("cluster_id"), F.col("n_units").cast("long").alias("n_units"), F.col("n_points").cast("long").alias("n_points"))


def _report(mode: str, condition: str) -> None:
    @query(f"report_{mode}", f"{c_ctes('docs')}, s AS (SELECT DISTINCT k, sub, cluster_id FROM cl) SELECT CAST(k AS BIGINT) AS k, array_to_string(sub, ',') AS subspace, CAST(cluster_id AS BIGINT) AS cluster_id FROM s WHERE {condition}")
    def run(spark, folder):
        return describe.report(clusters(spark, folder, "docs"), mode).select(F.col("k").cast("long").alias("k"), csv("subspace").alias("subspace"), F.col("cluster_id").cast("long").alias("cluster_id")).distinct()


_report("all", "true")
_report("highest", "k = (SELECT max(k) FROM s)")
_report("maximal", "NOT EXISTS (SELECT 1 FROM s o WHERE o.k > s.k AND list_has_all(o.sub, s.sub))")


def _members(name: str) -> None:
    d = len(PROFILES[name].dims)
    bins = ", ".join(f"b{i}" for i in range(d))
    same = " AND ".join(f"(NOT list_contains(cl.sub, {i}) OR c.b{i} = cl.bins[list_position(cl.sub, {i})])" for i in range(d))

    @query(f"members_{name}", f"{c_ctes(name)} SELECT array_to_string(cl.sub, ',') AS subspace, CAST(cl.cluster_id AS BIGINT) AS cluster_id, count(*) AS n FROM (SELECT {bins} FROM c) c JOIN cl ON {same} GROUP BY cl.sub, cl.cluster_id")
    def run(spark, folder):
        df = rows_of(spark, folder, name)
        grid = infer_grid(df, list(PROFILES[name].dims))
        binned = assign_bins(df, grid).withColumn("id", F.monotonically_increasing_id())
        held = components.connected(dense.find_dense_units(assign_bins(df, grid), grid, CLUSTER_TAU[name]).frame(spark))
        return assign.members(binned, held, ["id"]).groupBy("subspace", "cluster_id").agg(F.count(F.lit(1)).alias("n")).select(csv("subspace").alias("subspace"), F.col("cluster_id").cast("long").alias("cluster_id"), "n")


_members("customer")
_members("events")


@query("lift_customer", f"{c_ctes('customer')} SELECT array_to_string(sub, ',') AS subspace, CAST(cluster_id AS BIGINT) AS cluster_id, round(sum(n)::DOUBLE / (SELECT count(*) FROM p) / (count(*) * pow(0.1::DOUBLE, any_value(k))), 6) AS lift FROM cl GROUP BY sub, cluster_id")
def lift_customer(spark, folder):
    grid, found = search(spark, folder, "customer", CLUSTER_TAU["customer"])
    c = components.connected(found.frame(spark))
    return measures.lift(c, grid, found.n_rows).select(csv("subspace").alias("subspace"), F.col("cluster_id").cast("long").alias("cluster_id"), F.round("lift", 6).alias("lift"))


_ONE = " UNION ALL ".join(f"SELECT {i * 1000} + b{i} AS item, count(*) AS m FROM c WHERE b{i} IS NOT NULL GROUP BY b{i}" for i in range(len(PROFILES["customer"].dims)))


@query("lift_independence_customer", f"{c_ctes('customer')}, one AS ({_ONE}), parts AS (SELECT sub, cluster_id, bins, n, unnest([z[1] * 1000 + z[2] FOR z IN list_zip(sub, bins)]) AS item FROM cl), shares AS (SELECT sub, cluster_id, bins, any_value(n) AS n, product(m::DOUBLE / (SELECT count(*) FROM p)) AS e FROM parts JOIN one USING (item) GROUP BY sub, cluster_id, bins) SELECT array_to_string(sub, ',') AS subspace, CAST(cluster_id AS BIGINT) AS cluster_id, round(sum(n)::DOUBLE / (SELECT count(*) FROM p) / sum(e), 6) AS lift FROM shares GROUP BY sub, cluster_id")
def lift_independence_customer(spark, folder):
    df = rows_of(spark, folder, "customer")
    grid = infer_grid(df, list(PROFILES["customer"].dims))
    binned = assign_bins(df, grid)
    found = dense.find_dense_units(binned, grid, CLUSTER_TAU["customer"])
    c = components.connected(found.frame(spark))
    return measures.lift(c, grid, found.n_rows, counting.level_one(binned)).select(csv("subspace").alias("subspace"), F.col("cluster_id").cast("long").alias("cluster_id"), F.round("lift", 6).alias("lift"))


def _sweep_sql() -> str:
    parts = []
    for xi in (5, 10):
        base = u_ctes("customer", "0.01", xi=xi)
        for tau, num in (("0.01", 1), ("0.02", 2), ("0.05", 5)):
            parts.append(f"SELECT {xi}::BIGINT AS xi, '{tau}' AS tau, CAST(k AS BIGINT) AS k, n_dense FROM (WITH {base} SELECT k, count(*) AS n_dense FROM u WHERE n > ({num} * (SELECT count(*) FROM p)) // 100 GROUP BY k)")
    return " UNION ALL ".join(parts)


@query("tau_sweep", _sweep_sql())
def tau_sweep(spark, folder):
    s = measures.sweep(rows_of(spark, folder, "customer"), list(PROFILES["customer"].dims), [5, 10], ["0.01", "0.02", "0.05"])
    return s.select(F.col("xi").cast("long").alias("xi"), "tau", F.col("k").cast("long").alias("k"), "n_dense")


@query("user_subspace", f"WITH {S.bins_ctes('SELECT quantity, lag FROM (' + PROFILES['lineorder'].sql + ')', ['quantity', 'lag'])} SELECT concat_ws(',', b0, b1) AS bins, count(*) AS n FROM c GROUP BY b0, b1 HAVING count(*) > ((SELECT count(*) FROM p) * 1) // 100")
def user_subspace(spark, folder):
    df = rows_of(spark, folder, "lineorder").select("quantity", "lag", "total")
    result = SubspaceClusterer(["quantity", "lag", "total"], tau=Decimal("0.01"), subspaces=[["quantity", "lag"]]).run(df)
    return result.clusters.select(csv("bins").alias("bins"), "n")


@query("dense_sparse_split", f"{c_ctes('customer')} SELECT is_dense, count(*) AS n FROM (SELECT EXISTS (SELECT 1 FROM cl WHERE cl.k = 1 AND list_contains([CASE WHEN b0 IS NOT NULL THEN b0 END, CASE WHEN b1 IS NOT NULL THEN 100 + b1 END], cl.sub[1] * 100 + cl.bins[1])) AS is_dense FROM c) GROUP BY is_dense")
def dense_sparse_split(spark, folder):
    df = rows_of(spark, folder, "customer")
    result = SubspaceClusterer(list(PROFILES["customer"].dims), tau=Decimal(CLUSTER_TAU["customer"])).run(df)
    own = result.descriptions.where("k = 1 AND element_at(subspace, 1) < 2")
    return describe.dense_sparse(df, own).groupBy("is_dense").agg(F.count(F.lit(1)).alias("n"))


# -- planted tables and baselines ---------------------------------------------------------------------------------------------


@query("planted_rows", f"SELECT CAST(cluster AS BIGINT) AS cluster, count(*) AS n, round(sum(a0), 3) AS a0, round(sum(a7), 3) AS a7 FROM ({workloads.planted_sql('p10')}) GROUP BY cluster")
def planted_rows(spark, folder):
    df = workloads.planted_rows(spark, folder, "p10")
    return df.groupBy(F.col("cluster").cast("long").alias("cluster")).agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("a0"), 3).alias("a0"), F.round(F.sum("a7"), 3).alias("a7"))


_P10_DIMS = [f"a{j}" for j in range(10)]


def planted_search(spark, folder, name, tau, **options):
    grid = PLANTED[name].grid() if name in PLANTED else workloads.hidden(int(name[2:])).grid()
    return grid, dense.find_dense_units(assign_bins(workloads.planted_rows(spark, folder, name), grid), grid, tau, **options)


@query("planted_units_d10", f"WITH {S.units_ctes(workloads.planted_sql('p10'), _P10_DIMS, '0.02', bounds=(0, 100))} {UNITS_SQL}")
def planted_units_d10(spark, folder):
    return shown(planted_search(spark, folder, "p10", "0.02")[1].frame(spark), "n")


def _recovery(name: str, tau: str) -> None:
    @query(f"planted_recovery_{name}", f"SELECT {len(PLANTED[name].boxes)}::BIGINT AS n_true, {len(PLANTED[name].boxes)}::BIGINT AS n_found")
    def run(spark, folder):
        from subgrid.sources.planted import truth

        found = planted_search(spark, folder, name, tau)[1].frame(spark)
        r = measures.recovery(components.connected(found), truth(spark, PLANTED[name]))
        return r.agg(F.count(F.lit(1)).alias("n_true"), F.count_if("found").alias("n_found"))


for _name in ("p5", "p10", "p20"):
    _recovery(_name, "0.02")


def _operating_point(d: int) -> None:
    """Five 5-d clusters at tau = 0.5%, where every pair of bins is dense."""
    planted = PLANTED[f"p{d}"]

    @query(f"planted_operating_point_d{d}", "SELECT 5::BIGINT AS n_true, 5::BIGINT AS n_found, 1.0::DOUBLE AS worst_jaccard")
    def run(spark, folder):
        from subgrid.sources.planted import plant, truth

        grid = planted.grid()
        rows = plant(load(spark, folder, "events").select(F.col("event_id").alias("id")), planted, how="xx")
        found = dense.find_dense_units(assign_bins(rows, grid), grid, "0.005").frame(spark)
        r = measures.recovery(components.connected(found.where("k = 5")), truth(spark, planted))
        return r.agg(F.count(F.lit(1)).alias("n_true"), F.count_if("found").alias("n_found"), F.min("jaccard").alias("worst_jaccard"))


for _d in (10, 20, 50):
    _operating_point(_d)

_PLANTED_SPACES = ", ".join(str(sorted(dict(b))) for b in PLANTED["p10"].boxes)


@query("planted_extra_clusters", f"WITH RECURSIVE {S.units_ctes(workloads.planted_sql('p10'), _P10_DIMS, '0.005', bounds=(0, 100))}, {S.clusters_ctes().replace('FROM u)', 'FROM u WHERE k = 5)')}, s AS (SELECT sub, cluster_id, count(*) AS c FROM cl GROUP BY sub, cluster_id) SELECT count(*) FILTER (sub NOT IN ({_PLANTED_SPACES})) AS n_extra, count(*) FILTER (sub NOT IN ({_PLANTED_SPACES}) AND c = 1) AS n_of_one_unit FROM s")
def planted_extra_clusters(spark, folder):
    """Clusters of five dims in no planted subspace, and those of a single unit."""
    found = planted_search(spark, folder, "p10", "0.005")[1].frame(spark).where("k = 5")
    spaces = F.array(*[F.array(*[F.lit(j) for j in sorted(dict(b))]) for b in PLANTED["p10"].boxes])
    own = components.connected(found).groupBy("subspace", "cluster_id").agg(F.count(F.lit(1)).alias("c")).where(~F.array_contains(spaces, F.col("subspace")))
    return own.agg(F.count(F.lit(1)).alias("n_extra"), F.count_if(F.col("c") == 1).alias("n_of_one_unit"))



def _hidden(query_name: str, k: int, d: int, tau: str, highest: int) -> None:
    """One cluster of k of d dims; ``highest``: dims of the highest dense units, as dims of no cluster may add to the cluster's."""

    @query(query_name, f"SELECT {highest}::BIGINT AS highest, 1::BIGINT AS n_found")
    def run(spark, folder):
        from subgrid.sources.planted import plant, truth

        planted = workloads.hidden(k, d)
        grid = planted.grid()
        rows = plant(load(spark, folder, "events").select(F.col("event_id").alias("id")), planted, how="xx")
        found = dense.find_dense_units(assign_bins(rows, grid), grid, tau).frame(spark)
        r = measures.recovery(components.connected(found.where(F.col("k") == k)), truth(spark, planted)).agg(F.count_if("found").alias("n_found"))
        return found.agg(F.max("k").cast("long").alias("highest")).crossJoin(r)


for _k in range(3, 11):
    _hidden(f"hidden_cluster_k{_k}", _k, 15, "0.03", _k)
for _k in (3, 4):
    _hidden(f"hidden_cluster_k{_k}_d50", _k, 50, workloads.HIDDEN_TAU[_k], _k + 1)


def _pruning(d: int, tau: str, max_k: int | None) -> None:
    @query(f"planted_pruning_p{d}")
    def run(spark, folder):
        """Pruned share by level and planted clusters left, for all readings of the description-length cut."""
        from subgrid.sources.planted import truth

        planted = PLANTED[f"p{d}"]
        grid = planted.grid()
        binned = assign_bins(workloads.planted_rows(spark, folder, f"p{d}", how="xx"), grid).persist()
        out = None
        for unit in ("count", "percent"):
            for bits in ("zero", "plus1"):
                got = dense.find_dense_units(binned, grid, tau, prune_how="mdl", prune_units=unit, bits=bits, max_k=max_k)
                left = measures.recovery(components.connected(got.frame(spark).where("k = 5")), truth(spark, planted)).where("found").count()
                part = measures.pruned_share(got.level_frame(spark)).select(F.lit(unit).alias("units"), F.lit(bits).alias("bits"), "k", F.round("share", 6).alias("share"), F.lit(left).alias("n_found"))
                out = part if out is None else out.unionByName(part)
        binned.unpersist()
        return out


_pruning(20, "0.02", None)
_pruning(50, "0.005", None)


@query("planted_thin_boxes", f"WITH {S.units_ctes(workloads.planted_sql('thin'), ['a0', 'a1', 'a2'], '0.1', bounds=(0, 100))} {UNITS_SQL}")
def planted_thin_boxes(spark, folder):
    return shown(planted_search(spark, folder, "thin", "0.1")[1].frame(spark), "n")


@query("planted_bands", f"WITH {S.units_ctes(workloads.planted_sql('bands'), ['a0', 'a1'], '0.12', bounds=(0, 100))} {UNITS_SQL}")
def planted_bands(spark, folder):
    return shown(planted_search(spark, folder, "bands", "0.12")[1].frame(spark), "n")


@query("one_projection_only", f"WITH {S.units_ctes('SELECT value, user_id::DOUBLE AS user FROM events', ['value', 'user'], '0.2')} {UNITS_SQL}")
def one_projection_only(spark, folder):
    df = load(spark, folder, "events").select("value", F.col("user_id").cast("double").alias("user"))
    grid = infer_grid(df, ["value", "user"])
    return shown(dense.find_dense_units(assign_bins(df, grid), grid, "0.2").frame(spark), "n")


_COV = " UNION ALL ".join(f"SELECT '{a}' AS a, '{b}' AS b, round(covar_pop({a}, {b}), 3) AS cov FROM p" for i, a in enumerate(_P10_DIMS[:4]) for b in _P10_DIMS[i:4])


@query("svd_covariance", f"WITH p AS ({workloads.planted_sql('p10')}) {_COV}")
def svd_covariance(spark, folder):
    dims = _P10_DIMS[:4]
    _, mean, second = baselines.covariance(workloads.planted_rows(spark, folder, "p10"), dims)
    rows = [(a, b, round(float(second[i, j + i] - mean[i] * mean[j + i]), 3)) for i, a in enumerate(dims) for j, b in enumerate(dims[i:])]
    return spark.createDataFrame(rows, "a string, b string, cov double")


def _svd(query_name: str, make, dims: list[str]) -> None:
    @query(query_name)
    def run(spark, folder):
        return baselines.svd_ratio(make(spark, folder), dims).select("k", F.round("eigenvalue", 3).alias("eigenvalue"), F.round("r", 6).alias("r"))


for _d in (10, 20, 30, 40, 50):
    _svd(f"svd_ratio_d{_d}", lambda spark, folder, d=_d: workloads.planted_rows(spark, folder, f"p{d}"), [f"a{j}" for j in range(_d)])
_svd("svd_ratio_embeddings", lambda spark, folder: rows_of(spark, folder, "emb52"), list(PROFILES["emb52"].dims))


def _invariants(d: int) -> None:
    dims = [f"a{j}" for j in range(d)]
    trace = " + ".join(f"var_pop({a})" for a in dims)
    square = " + ".join(f"{2 - (i == j)} * covar_pop({a}, {b}) ^ 2" for i, a in enumerate(dims) for j, b in enumerate(dims) if j >= i)

    @query(f"svd_invariants_d{d}", f"SELECT round({trace}, 3) AS trace, round({square}, 0) AS squares FROM ({workloads.planted_sql(f'p{d}')})")
    def run(spark, folder):
        """Sums of the eigenvalues and of their squares: the covariance matrix' trace and its squared norm."""
        value, _ = baselines.principal_axes(workloads.planted_rows(spark, folder, f"p{d}"), dims)
        return spark.createDataFrame([(round(float(value.sum()), 3), float(round((value**2).sum())))], "trace double, squares double")


for _d in (10, 20, 30):
    _invariants(_d)


@query("svd_table")
def svd_table(spark, folder):
    """Variance kept by half the axes, by all but five and by all but one, by dimensionality."""
    out = []
    for d in (10, 20, 30, 40, 50):
        value, _ = baselines.principal_axes(workloads.compared_rows(spark, folder, d), [f"a{j}" for j in range(d)])
        out.append((d, *(round(float(value[:k].sum() / value.sum()), 3) for k in (d // 2, d - 5, d - 1))))
    return spark.createDataFrame(out, "d long, r_half double, r_less_5 double, r_less_1 double")


@query("svd_ratio_uncentred")
def svd_ratio_uncentred(spark, folder):
    return baselines.svd_ratio(workloads.planted_rows(spark, folder, "p10"), _P10_DIMS, centred=False).select("k", F.round("r", 6).alias("r"))


@query("svd_project_kmeans")
def svd_project_kmeans(spark, folder):
    df = workloads.planted_rows(spark, folder, "axis")
    _, axes = baselines.principal_axes(df, ["a0", "a1"])
    return baselines.kmeans(baselines.project(df, ["a0", "a1"], axes, 1), ["p0"], 2).groupBy("cluster_id").agg(F.count(F.lit(1)).alias("n"))


@query("kmeans_planted")
def kmeans_planted(spark, folder):
    return baselines.kmeans(workloads.planted_rows(spark, folder, "p5", spread=True), [f"a{j}" for j in range(5)], 5).groupBy("cluster_id").agg(F.count(F.lit(1)).alias("n"))


@query("bisect_planted")
def bisect_planted(spark, folder):
    return baselines.bisect(workloads.planted_rows(spark, folder, "p5", spread=True), [f"a{j}" for j in range(5)], 5).groupBy("cluster_id").agg(F.count(F.lit(1)).alias("n"))


def _medoids(query_name: str, work) -> None:
    @query(query_name)
    def run(spark, folder):
        centre, cost = work(workloads.planted_rows(spark, folder, "p5", spread=True), [f"a{j}" for j in range(5)], 5)
        return spark.createDataFrame([(i, [float(x) for x in c], float(cost)) for i, c in enumerate(centre)], "medoid int, centre array<double>, mean_distance double")


_medoids("kmedoid_planted", baselines.kmedoid)
_medoids("medoid_search_planted", baselines.medoid_search)


@query("full_space_true_d5", "SELECT unnest(['bisect', 'kmeans', 'kmedoid', 'medoid_search']) AS method, 5::BIGINT AS n_true")
def full_space_true_d5(spark, folder):
    """Planted clusters, by centre and size, that partitional techniques find where the clusters fill the whole space."""
    from subgrid.sources.planted import centres

    dims = [f"a{j}" for j in range(5)]
    df = baselines.dealt(workloads.compared_rows(spark, folder, 5, spread=True))
    n = df.count()
    work = {"kmeans": baselines.kmeans, "bisect": baselines.bisect} | {m: lambda df, dims, k, f=f: baselines.nearest(df, dims, f(df, dims, k)[0]) for m, f in (("kmedoid", baselines.kmedoid), ("medoid_search", baselines.medoid_search))}

    def found(run) -> int:
        got = run(df, dims, 5).groupBy("cluster_id").agg(F.count(F.lit(1)).alias("size"), F.array(*[F.avg(c) for c in dims]).alias("centre")).collect()
        return measures.centre_match([r["centre"] for r in got], [r["size"] for r in got], *centres(workloads.COMPARED[5], n), 100.0)

    # The techniques are many short rounds each: side by side they fill the cores that one leaves idle between its rounds.
    with ThreadPoolExecutor(len(work)) as pool:
        out = list(zip(work, pool.map(inheritable_thread_target(spark)(found), work.values()), strict=True))
    return spark.createDataFrame(pa.table({"method": [name for name, _ in out], "n_true": [n_true for _, n_true in out]}))


@query("agglomerate_planted")
def agglomerate_planted(spark, folder):
    merges = baselines.agglomerate(workloads.planted_rows(spark, folder, "p5"), [f"a{j}" for j in range(5)], max_leaves=100)
    return spark.createDataFrame([(n, i, j, c) for n, (i, j, c) in enumerate(merges)], "step int, i int, j int, cost double")


def _tree(name: str) -> None:
    @query(f"summary_tree_{name}")
    def run(spark, folder):
        d = PLANTED[name].d
        return baselines.summary_tree(workloads.planted_rows(spark, folder, name), [f"a{j}" for j in range(d)], 5, radius=4.0 * d**0.5, max_leaves=300)


for _name in ("p5", "p10", "p20"):
    _tree(_name)


def _tree_table(d: int, sql: str | None) -> None:
    @query(f"summary_tree_true_d{d}", sql)
    def run(spark, folder):
        """Clusters that summary-tree clustering reports given the right number, and planted ones among them by centre and size."""
        from subgrid.sources.planted import centres

        df = workloads.compared_rows(spark, folder, d)
        got = baselines.summary_tree(df, [f"a{j}" for j in range(d)], 5, radius=2.0 * d**0.5, outliers=0.25).collect()
        n = measures.centre_match([r["centre"] for r in got], [r["size"] for r in got], *centres(workloads.COMPARED[d], df.count()), 100.0)
        return spark.createDataFrame([(d, len(got), n)], "d long, n_found long, n_true long")


for _d in (5, 10, 20, 30, 40, 50):
    _tree_table(_d, f"SELECT {_d}::BIGINT AS d, 5::BIGINT AS n_found, 5::BIGINT AS n_true" if _d <= 10 else None)

_REACH = """WITH RECURSIVE x AS (SELECT event_id AS id, value * 10 AS a, user_id::DOUBLE AS b, floor(user_id / 5.0) AS c FROM events),
n AS MATERIALIZED (SELECT p.id AS a, q.id AS b FROM x p JOIN (SELECT *, unnest([c - 1, c, c + 1]) AS cc FROM x) q ON p.c = q.cc WHERE (p.a - q.a) * (p.a - q.a) + (p.b - q.b) * (p.b - q.b) <= 25.0),
core AS MATERIALIZED (SELECT a AS id FROM n GROUP BY a HAVING count(*) >= 4),
e AS MATERIALIZED (SELECT n.a, n.b FROM n JOIN core p ON p.id = n.a JOIN core q ON q.id = n.b),
lab(id, label) USING KEY (id) AS (SELECT id, id FROM core UNION SELECT e.b, min(l.label) FROM lab l JOIN e ON e.a = l.id JOIN recurring.lab o ON o.id = e.b WHERE l.label < o.label GROUP BY e.b),
bord AS (SELECT n.a AS id, min(lab.label) AS label FROM n JOIN lab ON lab.id = n.b WHERE n.a NOT IN (SELECT id FROM core) GROUP BY n.a)
SELECT x.id, coalesce(lab.label, bord.label) AS cluster_id, CASE WHEN lab.id IS NOT NULL THEN 'core' WHEN bord.id IS NOT NULL THEN 'border' ELSE 'noise' END AS role FROM x LEFT JOIN lab ON lab.id = x.id LEFT JOIN bord ON bord.id = x.id"""


@query("density_reach_2d", _REACH)
def density_reach_2d(spark, folder):
    df = load(spark, folder, "events").select("event_id", (F.col("value") * 10).alias("a"), F.col("user_id").cast("double").alias("b"))
    return baselines.density_reach(df, "event_id", ["a", "b"], 5.0, 4)


def _reach(d: int, radii: tuple[float, ...], sql: str | None) -> None:
    @query(f"density_reach_true_d{d}", sql)
    def run(spark, folder):
        """At the radius that finds most planted clusters by centre and size: clusters of a hundredth of the rows, and planted ones among them."""
        from subgrid.sources.planted import centres

        dims = [f"a{j}" for j in range(d)]
        n, found = load(spark, folder, "events").count(), []
        blocks = baselines.density_blocks(workloads.compared_rows(spark, folder, d, spread=True), "id", dims)
        for eps in radii:
            got = baselines.density_clusters(blocks, "bigint", d, eps, 8).where(F.col("size") >= n / 100).collect()
            found.append((measures.centre_match([r["centre"] for r in got], [r["size"] for r in got], *centres(workloads.COMPARED[d], n), 100.0), len(got)))
        best = max(found)
        return spark.createDataFrame(pa.table({"d": [d], "n_found": [best[1]], "n_true": [best[0]]}))


for _d, _radii in ((5, (8.0,)), (7, (14.0,)), (8, (20.0, 26.0)), (10, (30.0, 36.0))):
    _reach(_d, _radii, f"SELECT {_d}::BIGINT AS d, 5::BIGINT AS n_found, 5::BIGINT AS n_true" if _d <= 7 else None)


@query("rules_customer", f"WITH {u_ctes('customer', '0.02')}, hd AS (SELECT items, n, unnest(items) AS head FROM u WHERE k > 1), bd AS (SELECT *, [x FOR x IN items IF x <> head] AS body FROM hd) SELECT array_to_string(bd.body, ',') AS body, CAST(bd.head AS BIGINT) AS head, bd.n, round(bd.n::DOUBLE / u.n, 6) AS confidence FROM bd JOIN u ON u.items = bd.body WHERE bd.n::DOUBLE / u.n >= 0.5")
def rules_customer(spark, folder):
    _, found = search(spark, folder, "customer", "0.02")
    r = baselines.rules(found.frame(spark), 0.5, found.n_rows)
    return r.select(_items("body").alias("body"), (F.col("head.dim") * 1000 + F.col("head.bin")).cast("long").alias("head"), "n", F.round("confidence", 6).alias("confidence"))


@query("peel_box_planted")
def peel_box_planted(spark, folder):
    return baselines.peel_boxes(workloads.planted_rows(spark, folder, "axis"), ["a0", "a1"], steps=30)


@query("cluster_tree_planted")
def cluster_tree_planted(spark, folder):
    grid = PLANTED["axis"].grid()
    return baselines.cluster_tree(assign_bins(workloads.planted_rows(spark, folder, "axis"), grid), grid)


@query("order_insensitive", "SELECT 1::BIGINT AS n_hashes")
def order_insensitive(spark, folder):
    df = rows_of(spark, folder, "lineorder")
    hashes = set()
    for moved in (df, df.orderBy("total"), df.orderBy(F.desc("total")), df.repartition(32), df.coalesce(1)):
        result = SubspaceClusterer(list(PROFILES["lineorder"].dims), tau=Decimal("0.01")).run(moved)
        hashes.add(measures.result_hash(result.descriptions.select("k", "n_units", "n_points", "dnf")))
    return spark.createDataFrame([(len(hashes),)], "n_hashes long")


@query("theorem_cover_ratio")
def theorem_cover_ratio(spark, folder):
    return spark.createDataFrame(measures.theorem_rows([0.05, 0.1, 0.15, 0.24, 0.4], 12, 2, 3), "p double, seed int, clusters long, boxes long, ratio double")


@query("staircase_accesses")
def staircase_accesses(spark, folder):
    rows = []
    for s in range(4, 21, 4):
        u = measures.staircase_units(s)
        a = measures.accesses(u)
        rows.append((s, len(u), a["components"], a["growth"], a["removal"]))
    return spark.createDataFrame(rows, "side int, n long, components long, growth long, removal long")


@query("staircase_components", "SELECT s AS side, count(*) AS n, 4 * count(*) AS lookups FROM range(4, 21, 4) t(s), range(20) a(i), range(20) b(j) WHERE i < s AND j < s AND i + j >= s // 2 AND i + j < s + s // 2 GROUP BY s")
def staircase_components(spark, folder):
    """Units between two staircases, and lookups of the component search: two a unit and dimension."""
    from subgrid.operators.components import label_units

    shapes = [(s, measures.staircase_units(s)) for s in range(4, 21, 4)]
    return spark.createDataFrame([(s, len(u), label_units(u)[1]) for s, u in shapes], "side long, n long, lookups long")


def _summary_sql(name: str, tau: str) -> str:
    """Highest dims of clusters, and clusters there."""
    top = S.clusters_ctes().replace("FROM u)", "FROM u WHERE k = (SELECT max(k) FROM u))")
    return f"WITH RECURSIVE {u_ctes(name, tau)}, {top} SELECT '{name}' AS name, {len(PROFILES[name].dims)} AS dims, max(k) AS highest, count(DISTINCT (sub, cluster_id)) AS clusters FROM cl"


def _summary(name: str, tau: str, sql: bool = False) -> None:
    @query(f"summary_{name}", _summary_sql(name, tau).replace(f"{len(PROFILES[name].dims)} AS dims, max(k) AS highest", f"{len(PROFILES[name].dims)}::BIGINT AS dims, CAST(max(k) AS BIGINT) AS highest") if sql else None)
    def run(spark, folder):
        grid, found = search(spark, folder, name, tau)
        return spark.createDataFrame([measures.summary_row(name, grid, components.connected(found.frame(spark)))], "name string, dims long, highest long, clusters long")


_summary("lineorder9", "0.01", sql=True)
_summary("docs", "0.01", sql=True)
_summary("emb52", "0.02")
_summary("part24", "0.01")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    from subgrid import operator_queries

    return QUERIES | operator_queries.QUERIES


def oracle_sql() -> dict[str, str]:
    from subgrid import operator_queries

    return SQL | operator_queries.SQL
