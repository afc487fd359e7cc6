"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import time

import numpy as np
from pyspark.sql import SparkSession

from subgrid import measures, workloads
from subgrid.functions.grid import assign_bins
from subgrid.operators import components, dense
from subgrid.sources.planted import truth

FOLDER = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
QUERIES = ["descriptions_lineorder", "dense_units_lineorder", "dense_units_docs", "clusters_events", "cover_minimal_docs", "mdl_code_length_docs", "svd_ratio_d10", "summary_tree_p10"]


#: Planted tables of the run-time figures: family and how many times the rows, all at the operating point tau = 0.5%.
PLANTED = [("p10", 1), ("p20", 1), ("p30", 1), ("p50", 1), ("p100", 1), ("p50", 3), ("p50", 5)]


def planted(spark, name: str, tau: str, replicas: int = 1, **options) -> tuple[float, int]:
    """Seconds of a search on a planted table, and planted clusters found at the end."""
    p = workloads.PLANTED[name]
    grid = p.grid()
    rows = assign_bins(workloads.planted_rows(spark, FOLDER, name, replicas, how="xx"), grid).repartition(int(CPUS)).persist()
    rows.count()
    t0 = time.perf_counter()
    found = dense.find_dense_units(rows, grid, tau, **options)
    clusters = components.connected(found.frame(spark).where("k = 5"))
    n = measures.recovery(clusters, truth(spark, p)).where("found").count()
    rows.unpersist()
    return time.perf_counter() - t0, n


def main() -> None:
    from subgrid import catalogue

    spark = SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", "8g").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    times, recovered = {}, {}
    registered = catalogue.queries()
    for q in QUERIES:
        t0 = time.perf_counter()
        registered[q](spark, FOLDER).write.format("noop").mode("overwrite").save()
        times[q] = round(time.perf_counter() - t0, 3)
    for name, replicas in PLANTED:
        key = f"planted_{name}_x{replicas}"
        seconds, recovered[key] = planted(spark, name, "0.005", replicas)
        times[key] = round(seconds, 3)
    rows = measures.fit_scaling([1, 3, 5], [times[f"planted_p50_x{r}"] for r in (1, 3, 5)])
    d = [10, 20, 30, 50, 100]
    seconds = [times[f"planted_p{x}_x1"] for x in d]
    dims = measures.fit_scaling(d, seconds)
    square = np.polyfit(d, seconds, 2)
    rest = np.asarray(seconds) - np.polyval(square, d)
    line = np.polyfit([1, 3, 5], by_rows := [times[f"planted_p50_x{r}"] for r in (1, 3, 5)], 1)
    off = np.asarray(by_rows) - np.polyval(line, [1, 3, 5])
    fit = {"rows_linear_fit": 1 - float((off**2).sum() / np.var(by_rows) / 3), "seconds_per_100k_rows": line[0], "rows_exponent": rows[0], "rows_fit": rows[1], "dims_exponent": dims[0], "dims_fit": dims[1], "dims_quadratic_fit": 1 - float((rest**2).sum() / np.var(seconds) / len(d))}
    print(json.dumps({"metric": "total_seconds", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "sf": os.path.basename(FOLDER.rstrip("/")), "tau_planted": "0.005", "planted_found_of_5": recovered} | {k: round(float(v), 3) for k, v in fit.items()}))
    spark.stop()


if __name__ == "__main__":
    main()
