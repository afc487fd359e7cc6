"""The clusterer: rows in, described clusters out."""

from __future__ import annotations

import time
from dataclasses import dataclass
from decimal import Decimal

from pyspark.ml import Estimator, Model
from pyspark.sql import DataFrame

from subgrid.functions.domains import infer_grid
from subgrid.functions.grid import Grid, assign_bins, exact
from subgrid.operators import assign, components, cover, dense
from subgrid.plans import describe


@dataclass
class Result:
    """All objects of a run. ``seconds`` by phase."""

    grid: Grid
    found: dense.DenseUnits
    units: DataFrame
    subspaces: DataFrame
    clusters: DataFrame
    regions: DataFrame
    descriptions: DataFrame
    levels: DataFrame
    seconds: dict[str, float]

    def members(self, df: DataFrame, key: list[str]) -> DataFrame:
        return assign.members(assign_bins(df, self.grid, key), self.clusters, key)

    def views(self, prefix: str = "") -> None:
        """Register units, subspaces, clusters, regions and descriptions as temporary views."""
        for name in ("units", "subspaces", "clusters", "regions", "descriptions"):
            getattr(self, name).createOrReplaceTempView(prefix + name)


class SubspaceClusterer(Estimator):
    """Dense units of every subspace, their connected clusters, and minimal descriptions.

    Options are those of the phases; see ``fit`` of the docstrings in ``operators``. Missing values leave a row out of
    the subspaces that use them and nowhere else. Results don't depend on the order of rows.
    """

    def __init__(self, dims: list[str] | None = None, xi: int | dict = 10, tau=Decimal("0.01"), bounds: str = "data", declared: dict | None = None, categorical: tuple = (), strict: bool = True, tau_scaling: str = "reference_max", max_k: int | None = None, prune: str | None = None, prune_from_level: int = 2, prune_against: str = "dense", prune_units: str = "count", bits: str = "zero", counting: str = "auto", candidate_batch: int | None = None, levels_per_pass: int = 1, components: str = "dfs", growth_order: str = "seeded", seed: int = 0, cover: str = "remove", report: str = "all", subspaces: list | None = None, max_candidates: int = 5_000_000) -> None:
        super().__init__()
        exact(tau)
        if report not in ("all", "maximal", "highest"):
            raise ValueError(f"report {report}")
        self.options = {k: v for k, v in locals().items() if k not in ("self", "__class__")}

    def _fit(self, df: DataFrame) -> "SubspaceModel":
        return SubspaceModel(self.run(df))

    def run(self, df: DataFrame, grid: Grid | None = None) -> Result:
        o, spark, clock, seconds = self.options, df.sparkSession, time.time(), {}

        def lap(name: str) -> None:
            nonlocal clock
            seconds[name], clock = round(time.time() - clock, 3), time.time()

        grid = grid or infer_grid(df, o["dims"], o["xi"], o["bounds"], o["declared"], tuple(o["categorical"]))
        lap("domains")
        names = [d.name for d in grid.dims]
        spaces = None
        if o["subspaces"] is not None:
            for s in o["subspaces"]:
                for n in s:
                    if n not in names:
                        raise ValueError(f"no dimension {n}")
            spaces = [tuple(sorted(names.index(n) for n in s)) for s in o["subspaces"]]
        found = dense.find_dense_units(assign_bins(df, grid), grid, o["tau"], scaling=o["tau_scaling"], strict=o["strict"], max_k=o["max_k"], prune_how=o["prune"], prune_from_level=o["prune_from_level"], prune_against=o["prune_against"], prune_units=o["prune_units"], bits=o["bits"], counting_how=o["counting"], batch=o["candidate_batch"], levels_per_pass=o["levels_per_pass"], subspaces=spaces, max_candidates=o["max_candidates"])
        lap("dense units")
        units = found.frame(spark)
        live = units.where("selected")
        if spaces is not None:
            own = {tuple(s) for s in spaces}
            live = spark.createDataFrame([r for r in found.rows() if r[5] and tuple(r[1]) in own], dense.UNIT_SCHEMA)
        from subgrid.operators.prune import coverage

        clusters = describe.report(components.connected(live, o["components"]), o["report"])
        regions = cover.describe_clusters(clusters, o["cover"], o["growth_order"], o["seed"])
        descriptions = describe.to_dnf(regions, grid, clusters)
        lap("plans")
        return Result(grid, found, units, coverage(units), clusters, regions, descriptions, found.level_frame(spark), seconds)


class SubspaceModel(Model):
    """A fitted clustering; ``transform`` adds (subspace, cluster_id) rows for every point in a cluster."""

    def __init__(self, result: Result) -> None:
        super().__init__()
        self.result = result

    def _transform(self, df: DataFrame) -> DataFrame:
        return self.result.members(df, df.columns)
