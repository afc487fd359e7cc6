"""Every registered SQL twin against its query on the smallest tables, a few at a time."""

import duckdb
import pytest

from subgrid import catalogue
from subgrid.sources import TABLES

PICKED = ["dense_units_lineorder", "candidates_k3", "candidate_prune", "mdl_code_length_events", "clusters_customer", "maximal_boxes_2d_customer", "planted_units_d10", "missing_units", "categorical_units", "mixed_xi_units", "join_asof_event_order", "stream_sliding_units", "members_customer", "level_counts_events", "pruned_share_readings", "lift_independence_customer", "rules_customer", "density_reach_2d", "summary_docs", "planted_extra_clusters"]


@pytest.mark.parametrize("name", PICKED)
def test_query_equals_its_sql(spark, sf, name):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"create view {t} as select * from '{sf}/{t}.parquet'")
    got = catalogue.queries()[name](spark, sf)
    want = con.sql(catalogue.oracle_sql()[name])
    cols = sorted(got.columns)
    assert cols == sorted(want.columns)
    a = sorted(map(repr, got.select(*cols).collect()))
    b = [dict(zip(want.columns, r, strict=True)) for r in want.fetchall()]
    b = sorted("Row(" + ", ".join(f"{c}={r[c]!r}" for c in cols) + ")" for r in b)
    assert a == b


def test_entry_points_import():
    import __spark_entry__ as e

    assert set(e.oracle_sql()) <= set(e.queries())
