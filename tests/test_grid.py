from decimal import Decimal

import pytest

from subgrid.functions.domains import infer_grid
from subgrid.functions.grid import Dimension, Grid, assign_bins, exact, threshold


def test_thresholds_are_exact():
    assert exact(0.005) == exact("0.005") == exact(Decimal("0.005"))
    g = Grid((Dimension("a", xi=10), Dimension("b", xi=5)))
    assert threshold(g, (0,), "0.02", 1000) == 20
    assert threshold(g, (0, 1), "0.02", 1000) == 40
    assert threshold(g, (0, 1), "0.02", 1000, "none") == 20
    with pytest.raises(ValueError):
        exact(1.5)


def test_bins_of_edges_nulls_and_nan(spark):
    df = spark.createDataFrame([(0.0,), (9.99,), (10.0,), (None,), (float("nan"),), (float("inf"),), (-1.0,)], "x double")
    grid = Grid((Dimension("x", "numeric", 0.0, 10.0, 10, True),))
    assert [r[0] for r in assign_bins(df, grid).collect()] == [0, 9, 9, None, None, None, None]
    grid = Grid((Dimension("x", "numeric", 0.0, 10.0, 10, False),))
    assert [r[0] for r in assign_bins(df, grid).collect()][:3] == [0, 9, None]


def test_domains(spark):
    df = spark.createDataFrame([(1.0, "a", 5), (3.0, "b", 5), (None, None, 5)], "x double, c string, k int")
    grid = infer_grid(df, ["x", "c", "k"])
    assert (grid.dims[0].lo, grid.dims[0].hi) == (1.0, 3.0)
    assert grid.dims[1].categories == ("a", "b")
    assert [tuple(r) for r in assign_bins(df, grid).collect()] == [(0, 0, 0), (9, 2, 0), (None, None, 0)]
    with pytest.raises(ValueError, match="missing"):
        infer_grid(df, ["missing"])
    with pytest.raises(ValueError, match="twice"):
        infer_grid(df, ["x", "x"])


def test_empty_and_all_null(spark):
    df = spark.createDataFrame([], "x double")
    grid = infer_grid(df, ["x"])
    assert assign_bins(df, grid).count() == 0
    one = spark.createDataFrame([(None,)], "x double")
    assert assign_bins(one, infer_grid(one, ["x"])).first()[0] is None
