import itertools
import math
import random
from decimal import Decimal

import numpy as np
import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from subgrid import baselines, catalogue, measures, workloads
from subgrid.functions.grid import Dimension, Grid, assign_bins
from subgrid.operators import components, counting, cover, dense, links, prune, regions
from subgrid.plans import describe
from subgrid.plans.api import SubspaceClusterer
from subgrid.sources.planted import truth


def brute(rows, d, limit):
    out = {}
    for k in range(1, d + 1):
        for s in itertools.combinations(range(d), k):
            for r in rows:
                if all(r[i] is not None for i in s):
                    key = tuple((i, r[i]) for i in s)
                    out[key] = out.get(key, 0) + 1
    return {u: n for u, n in out.items() if n > limit}


@pytest.fixture(scope="module")
def small(spark):
    rng = random.Random(3)
    rows = [tuple(None if rng.random() < 0.1 else rng.choice([0, 0, 1, 2, 3]) for _ in range(4)) for _ in range(300)]
    df = spark.createDataFrame(rows, "b0 int, b1 int, b2 int, b3 int")
    grid = Grid(tuple(Dimension(f"x{i}", xi=4) for i in range(4)))
    return rows, df, grid


@pytest.mark.parametrize("how", ["auto", "cells", "subspace", "bitmap", "cube", "histogram"])
def test_dense_units_equal_brute_force(small, how):
    rows, df, grid = small
    found = dense.find_dense_units(df, grid, "0.05", counting_how=how)
    assert {u: n for level in found.levels.values() for u, n in level.items()} == brute(rows, 4, 15)


@pytest.mark.parametrize("options", [{"batch": 7}, {"levels_per_pass": 2}, {"prune_against": "candidates"}])
def test_variants_of_the_search(small, options):
    rows, df, grid = small
    found = dense.find_dense_units(df, grid, "0.05", **options)
    assert {u: n for level in found.levels.values() for u, n in level.items()} == brute(rows, 4, 15)


def test_histograms_of_many_candidates(small, monkeypatch):
    rows, df, grid = small
    monkeypatch.setattr(counting, "LISTED", 3)
    monkeypatch.setattr(counting, "COUNTERS", 300)
    for data in (df, df.repartition(5), counting.build_cells(df)):
        found = dense.find_dense_units(data, grid, "0.05")
        assert {u: n for level in found.levels.values() for u, n in level.items()} == brute(rows, 4, 15)
        assert "histogram" in {r[7] for r in found.stats} and max(r[6] for r in found.stats) > 1
    listed = [r[:6] for r in dense.find_dense_units(df, grid, "0.05", counting_how="bitmap").stats]
    assert [r[:6] for r in dense.find_dense_units(df, grid, "0.05").stats][: len(listed)] == listed


def test_two_pass_and_maximal(small):
    rows, df, grid = small
    want = brute(rows, 4, 15)
    found = dense.two_pass_local(df.repartition(3), grid, "0.05")
    assert {u: n for level in found.levels.values() for u, n in level.items()} == want
    got = {tuple(zip(r["subspace"], r["bins"], strict=True)) for r in dense.maximal_only(df, grid, "0.05").collect()}
    assert got == {u for u in want if not any(set(u) < set(v) for v in want)}


def test_maximal_units_beyond_the_bound_of_cliques(small):
    rows, df, grid = small
    want = brute(rows, 4, 15)
    got = {tuple(zip(r["subspace"], r["bins"], strict=True)): r["n"] for r in dense.maximal_only(df, grid, "0.05", max_cliques=1).collect()}
    assert got == {u: n for u, n in want.items() if not any(set(u) < set(v) for v in want)}
    assert max(map(len, got)) > 2


def test_candidate_guard(small):
    _, df, grid = small
    with pytest.raises(ValueError, match="max_candidates"):
        dense.find_dense_units(df, grid, "0.01", max_candidates=1)


def test_edges_of_tau(small):
    rows, df, grid = small
    assert dense.find_dense_units(df, grid, "1").levels == {}
    everything = dense.find_dense_units(df, grid, "0")
    assert {u: n for level in everything.levels.values() for u, n in level.items()} == brute(rows, 4, 0)


def test_empty_table(spark):
    df = spark.createDataFrame([], "x double, y double")
    result = SubspaceClusterer(["x", "y"]).run(df)
    assert result.descriptions.count() == 0


def test_code_lengths_of_the_worked_list():
    got = {i: c for i, _, _, c in prune.code_lengths([100, 90, 80, 10, 5])}
    assert got == {1: 33.270875, 2: 31.012993, 3: 18.720672, 4: 26.908848}
    assert prune.best_cut([100, 90, 80, 10, 5]) == 3
    assert prune.best_cut([7]) == 1 and prune.best_cut([]) == 0


units_2d = st.sets(st.tuples(st.integers(0, 4), st.integers(0, 4)), min_size=1, max_size=14)


@settings(max_examples=60, deadline=None)
@given(units_2d)
def test_covers(units):
    grown, lookups = regions.cover_by_growth(units, "ascending")
    assert all(regions.is_maximal(b, units) for b in grown)
    assert {c for b in grown for c in regions.cells_of(b)} == units
    kept, _ = cover.remove_redundant_boxes(grown)
    assert {c for b in kept for c in regions.cells_of(b)} == units
    assert not any(cover.is_redundant(b, [x for x in kept if x != b]) for b in kept)
    assert len(kept) == len(cover.remove_repeatedly(grown))
    best = cover.optimal_boxes(units, 40)
    assert len(best) <= len(kept) and len(best) <= len(cover.add_greedily_boxes(units))
    assert set(grown) <= set(regions.maximal_boxes(units))


@settings(max_examples=40, deadline=None)
@given(st.sets(st.tuples(st.integers(0, 3), st.integers(0, 3), st.integers(0, 3)), max_size=20))
def test_component_labels_and_lookups(units):
    label, lookups = components.label_units(units)
    assert lookups == 2 * 3 * len(units)
    for u in units:
        for axis in range(3):
            v = tuple(x + (i == axis) for i, x in enumerate(u))
            assert v not in units or label[u] == label[v]


def test_labels_equal_depth_first(spark, small):
    _, df, grid = small
    units = dense.find_dense_units(df, grid, "0.02").frame(spark)
    key = lambda d: sorted((tuple(r["subspace"]), tuple(r["bins"]), r["cluster_id"]) for r in d.collect())
    assert key(components.connected(units)) == key(components.connected(units, "labels"))


def test_worked_example(spark):
    c = catalogue.example_clusters(spark)
    boxes = {(tuple(r["lo_bins"]), tuple(r["hi_bins"])) for r in cover.describe_clusters(c, "remove", "ascending").where("kept").collect()}
    assert boxes == set(catalogue.EXAMPLE)
    assert len(regions.maximal_boxes(catalogue.example_units())) == 4


def test_planted_clusters_are_recovered(spark, sf):
    planted = workloads.PLANTED["p5"]
    grid = planted.grid()
    binned = assign_bins(workloads.planted_rows(spark, sf, "p5"), grid)
    clusters = components.connected(dense.find_dense_units(binned, grid, "0.02").frame(spark))
    assert all(r["found"] and r["recall"] == 1.0 for r in measures.recovery(clusters, truth(spark, planted)).collect())


def test_order_does_not_matter(spark, sf):
    df = workloads.PROFILES["lineorder"].rows(spark, sf)
    hashes = {measures.result_hash(SubspaceClusterer(list(df.columns), tau=Decimal("0.02")).run(x).descriptions.select("k", "n_points", "dnf")) for x in (df, df.orderBy("total"), df.repartition(5))}
    assert len(hashes) == 1


def test_predicates_count_their_points(spark, sf):
    df = workloads.PROFILES["customer"].rows(spark, sf)
    result = SubspaceClusterer(list(df.columns), tau=Decimal("0.03"), report="highest").run(df)
    for r in result.descriptions.collect():
        assert df.where(r["predicate"]).count() == r["n_points"]


def test_bounds_of_growth():
    for side in (4, 8, 12):
        u = measures.staircase_units(side)
        a = measures.accesses(u)
        assert a["components"] == 4 * len(u)
        assert a["growth"] <= 9 * len(u) ** 2


def test_weighted_bitmap_counts(spark, small):
    _, df, grid = small
    cells = counting.build_cells(df)
    wanted = [((0, 0), (1, 0)), ((0, 0), (2, 0))]
    a = {r["candidate"]: r["n"] for r in counting.count_candidates(df, wanted, "subspace").collect()}
    b = {r["candidate"]: r["n"] for r in counting.count_candidates(cells, wanted, "bitmap").collect()}
    assert a == b


@pytest.mark.parametrize("how", ["kmedoid", "medoid_search"])
def test_medoids_cost_all_rows(spark, how):
    rng = random.Random(5)
    rows = [(rng.gauss(20.0 * (i % 3), 1.0), rng.gauss(0.0, 1.0)) for i in range(400)] + [(40.0, 3.0)] * 300
    centre, cost = getattr(baselines, how)(spark.createDataFrame(rows, "x double, y double"), ["x", "y"], 3, most=40)
    assert cost == pytest.approx(sum(min(math.dist(r, c) for c in centre) for r in rows) / len(rows))
    assert len(centre) == 3 and cost < 3


@pytest.mark.parametrize("block", [4000, 5])
def test_density_reachability_equals_brute_force(spark, monkeypatch, block):
    monkeypatch.setattr(baselines, "DENSITY_BLOCK", block)
    rng = random.Random(7)
    for d in (1, 2, 3):
        points = [tuple(rng.choice([10.0, 14.0, 30.0]) + rng.gauss(0, 1.5) for _ in range(d)) for _ in range(150)] + [(0.0,) * d] * 6
        df = spark.createDataFrame([(i, *p) for i, p in enumerate(points)] + [(999, *([None] * d))], "id long, " + ", ".join(f"x{j} double" for j in range(d)))
        near = {i: [j for j, q in enumerate(points) if sum((a - b) * (a - b) for a, b in zip(p, q, strict=True)) <= 4.0] for i, p in enumerate(points)}
        core = {i for i, js in near.items() if len(js) >= 4}
        label = {i: i for i in core}
        while True:
            after = {i: min(label[j] for j in near[i] if j in core) for i in core}
            if after == label:
                break
            label = after
        want = {i: (label[i], "core") if i in core else (min(label[j] for j in near[i] if j in core), "border") if set(near[i]) & core else (None, "noise") for i in near} | {999: (None, "noise")}
        got = {r["id"]: (r["cluster_id"], r["role"]) for r in baselines.density_reach(df, "id", [f"x{j}" for j in range(d)], 2.0, 4).collect()}
        assert got == want


def test_links_become_components(spark):
    edges = [(i, i + 1) for i in range(200)] + [(500, 400), (400, 300), (7, 7), (600, 601)]
    got = {r["node"]: r["component"] for r in links.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == dict.fromkeys(range(201), 0) | dict.fromkeys((300, 400, 500), 300) | dict.fromkeys((600, 601), 600)


def test_svd_ratios_equal_numpy(spark, sf):
    df = workloads.planted_rows(spark, sf, "p10")
    dims = [f"a{j}" for j in range(10)]
    x = np.array([[r[c] for c in dims] for r in df.collect()])
    for centred in (True, False):
        m = np.cov(x.T, bias=True) if centred else x.T @ x / len(x)
        value = np.linalg.eigvalsh(m)[::-1]
        got = baselines.svd_ratio(df, dims, centred).orderBy("k").collect()
        assert np.allclose([r["eigenvalue"] for r in got], value) and np.allclose([r["r"] for r in got], np.cumsum(value) / value.sum())


def test_summary_tree_keeps_all_rows(spark):
    rng = np.random.default_rng(2)
    x = np.concatenate([rng.normal(c, 1.0, (300, 3)) for c in (0, 20, 40)])
    df = spark.createDataFrame(x.tolist(), "a double, b double, c double").repartition(3)
    leaves = baselines.summaries(df, ["a", "b", "c"], radius=0.3, max_leaves=40)
    assert leaves["n"].sum() == 900 and np.allclose(np.stack(leaves["ls"]).sum(0), x.sum(0)) and len(leaves) <= 120
    got = baselines.summary_tree(df, ["a", "b", "c"], 3, radius=0.3, max_leaves=60).collect()
    assert sorted(round(r["centre"][0] / 20) for r in got) == [0, 1, 2] and [r["size"] for r in got] == [300, 300, 300]
    assert measures.centre_match([r["centre"] for r in got], [r["size"] for r in got], [[0] * 3, [20] * 3, [40] * 3], [300] * 3, 40.0) == 3


def test_imputation_equals_its_plain_version(spark):
    rows = [(i, None if i % 4 == 0 else float(i % 10)) for i in range(400)]
    df = spark.createDataFrame(rows, "id long, x double")
    held = [v for _, v in rows if v is not None]
    mean = {r["id"]: r["x"] for r in baselines.impute(df, ["x"], "mean").collect()}
    drawn = {r["id"]: r["x"] for r in baselines.impute(df, ["x"], "marginal").collect()}
    for i, v in rows:
        assert mean[i] == pytest.approx(v if v is not None else sum(held) / len(held)) and (drawn[i] == v if v is not None else drawn[i] in held)
    filled = [drawn[i] for i, v in rows if v is None]
    assert abs(sum(filled) / len(filled) - sum(held) / len(held)) < 1.0


def test_small_files_are_dealt_to_all_cores(spark, small):
    _, df, grid = small
    one = df.coalesce(1)
    assert dense._spread(one.persist())[0] == 300
    n, dealt = dense._spread(one.persist(), least=100)
    assert n == 300 and dealt.rdd.getNumPartitions() == spark.sparkContext.defaultParallelism
    for d in (one, dealt):
        d.unpersist()


def test_very_many_predicates(spark):
    df = spark.range(3000).selectExpr("id", "double(id) AS x")
    listed = spark.createDataFrame([(f"x >= {2 * i} AND x < {2 * i + 1}",) for i in range(700)], "predicate string")
    assert describe.dense_sparse(df, listed).where("is_dense").count() == 700
    assert describe.dense_sparse(df, listed.limit(0)).where("is_dense").count() == 0


def test_kmeans_rounds_share_their_passes(spark, monkeypatch):
    rng, passes = random.Random(9), []
    rows = [(i, *(10.0 * (i % 4) + rng.gauss(0, 0.5) for _ in range(2))) for i in range(400)] + [(900, None, 1.0)]
    run = type(spark.range(1)).mapInArrow
    monkeypatch.setattr(type(spark.range(1)), "mapInArrow", lambda *a, **o: passes.append(1) or run(*a, **o))
    got = baselines.kmeans(spark.createDataFrame(rows, "id long, x double, y double"), ["x", "y"], 4).collect()
    by = {}
    for r in got:
        by.setdefault(r["cluster_id"], set()).add(r["id"] % 4)
    assert len(got) == 400 and sorted(map(sorted, by.values())) == [[0], [1], [2], [3]]
    assert 0 < len(passes) < 40


def test_medoid_search_draws_from_all_rows(spark):
    rows, _ = baselines._packed(spark.createDataFrame([(float(i), None if i == 7 else 0.0) for i in range(60)], "x double, y double"), ["x", "y"])
    drawn = {float(p[0]) for seed in range(60) for p in baselines._drawn(rows, 2, 10, seed)}
    assert drawn == {float(i) for i in range(60) if i != 7}


def brute_reach(points, eps, min_pts):
    near = (np.square(points[:, None] - points[None]).sum(2) <= eps * eps)
    core = near.sum(1) >= min_pts
    label = np.where(core, np.arange(len(points)), len(points))
    while True:
        after = np.where(core, np.where(near & core[None], label[None], len(points)).min(1), len(points))
        if (after == label).all():
            break
        label = after
    border = np.where(near & core[None], label[None], len(points)).min(1)
    return [(int(label[i]), "core") if core[i] else (int(border[i]), "border") if border[i] < len(points) else (None, "noise") for i in range(len(points))]


@pytest.mark.parametrize(("d", "eps", "sent"), [(2, 1.5, 25), (5, 6.0, 40), (5, 9.0, 10_000), (10, 14.0, 60)])
def test_density_blocks_are_linked_as_by_brute_force(spark, monkeypatch, d, eps, sent):
    monkeypatch.setattr(baselines, "DENSITY_BLOCK", 25)
    monkeypatch.setattr(baselines, "DENSITY_SENT", sent)
    rng = np.random.default_rng(d)
    points = np.concatenate([rng.uniform(0, 40, (150, d)), *(rng.normal(c, 2.0, (150, d)) for c in (5, 16, 27)), np.tile(rng.uniform(0, 40, d), (60, 1)), np.repeat(np.arange(80.0)[:, None], d, 1)])
    df = spark.createDataFrame([(f"{i:05d}", *map(float, p)) for i, p in enumerate(points)] + [("x", *([math.inf] * d)), ("y", *([math.nan] * d))], "id string, " + ", ".join(f"x{j} double" for j in range(d)))
    got = {r["id"]: (r["cluster_id"] and int(r["cluster_id"]), r["role"]) for r in baselines.density_reach(df, "id", [f"x{j}" for j in range(d)], eps, 6).collect()}
    want = brute_reach(points, eps, 6)
    assert {i for i, _ in want} != {None} and len(got) == len(points) + 2
    assert [got[f"{i:05d}"] for i in range(len(points))] == want
    assert got["x"] == got["y"] == (None, "noise")


def test_density_reachability_lists_no_pairs(spark, monkeypatch):
    sizes, settle = [], baselines.settle
    monkeypatch.setattr(baselines, "settle", lambda df: (lambda out: sizes.append(out.count()) or out)(settle(df)))
    df = spark.createDataFrame([(i, float(i % 3)) for i in range(600)], "id long, x double")
    assert {(r["cluster_id"], r["role"]) for r in baselines.density_reach(df, "id", ["x"], 0.5, 4).collect()} == {(0, "core"), (1, "core"), (2, "core")}
    assert max(sizes) <= 600


def test_density_blocks_are_one_packed_row_each(spark, monkeypatch):
    monkeypatch.setattr(baselines, "DENSITY_BLOCK", 40)
    rng = np.random.default_rng(4)
    points = np.concatenate([rng.uniform(0, 40, (500, 3)), np.tile(rng.uniform(0, 40, 3), (90, 1))])
    df = spark.createDataFrame([(f"{i:03d}", *map(float, p)) for i, p in enumerate(points)] + [("x", 1.0, None, 1.0)], "id string, a double, b double, c double")
    rows = baselines.density_blocks(df, "id", ["a", "b", "c"]).collect()
    assert len(rows) == len({r["block"] for r in rows}) and 15 < len(rows) < 60
    got = {}
    for r in rows:
        table = pa.ipc.open_stream(r["points"]).read_all()
        ids = table.column("id").to_pylist()
        assert len(ids) == r["n"] and ids == sorted(ids)
        got |= dict(zip(ids, table.column("x").to_pylist(), strict=True))
    assert got == {f"{i:03d}": list(p) for i, p in enumerate(points)}


def test_density_clusters_are_summed_up_without_a_join(spark, monkeypatch):
    monkeypatch.setattr(baselines, "DENSITY_BLOCK", 60)
    rng = np.random.default_rng(6)
    points = np.concatenate([rng.uniform(0, 60, (120, 2)), *(rng.normal(c, 1.5, (150, 2)) for c in (8, 30, 50))])
    df = spark.createDataFrame([(i, *map(float, p)) for i, p in enumerate(points)] + [(9999, None, 1.0), (9998, math.inf, 1.0)], "id long, x double, y double")
    want = {}
    for (label, _), p in zip(brute_reach(points, 2.0, 5), points, strict=True):
        if label is not None:
            want.setdefault(label, []).append(p)
    found = baselines.density_clusters(baselines.density_blocks(df, "id", ["x", "y"]), "bigint", 2, 2.0, 5)
    got = {r["cluster_id"]: (r["size"], r["centre"]) for r in found.collect()}
    assert {c: n for c, (n, _) in got.items()} == {c: len(p) for c, p in want.items()} and len(want) > 2
    assert all(np.allclose(centre, np.mean(want[c], 0)) for c, (_, centre) in got.items())
    assert "Join" not in found._jdf.queryExecution().toString()
    assert baselines.density_clusters(baselines.density_blocks(df.where("id > 9000"), "id", ["x", "y"]), "bigint", 2, 2.0, 5).collect() == []


def test_medoid_search_rounds_share_their_passes(spark, monkeypatch):
    rng, passes = random.Random(3), []
    rows = [tuple(15.0 * (i % 4) + rng.gauss(0, 0.5) for _ in range(2)) for i in range(400)] + [(None, 1.0)]
    run = type(spark.range(1)).mapInArrow
    monkeypatch.setattr(type(spark.range(1)), "mapInArrow", lambda *a, **o: passes.append(1) or run(*a, **o))
    rounds, costs = [], baselines._costs_of_swaps
    monkeypatch.setattr(baselines, "_costs_of_swaps", lambda rows, tries: rounds.append(len(tries)) or costs(rows, tries))
    centre, cost = baselines.medoid_search(spark.createDataFrame(rows, "x double, y double"), ["x", "y"], 4)
    assert sorted(round(x / 15) for x, _ in centre) == [0, 1, 2, 3] and cost < 1.5
    assert rounds[0] == 2 and len(passes) <= 3 + len(rounds) + len(rounds) // 4


def test_swap_costs_equal_plain_sums(spark):
    rng = np.random.default_rng(11)
    x = np.concatenate([rng.normal(c, 2.0, (90, 3)) for c in (0, 9)] + [np.full((20, 3), 4.0)])
    rows, _ = baselines._packed(spark.createDataFrame(x.tolist(), "a double, b double, c double").repartition(3), ["a", "b", "c"])
    plain = lambda m: np.sqrt(np.square(x[:, None] - m[None]).sum(2)).min(1).sum()
    tries = []
    for medoid in (x[:0], x[:1], x[[0, 0, 95, 185]]):
        places, news = rng.integers(len(medoid) + 1, size=40), x[rng.integers(len(x), size=40)]
        tries.append((medoid, places, news))
    for (medoid, places, news), got in zip(tries, baselines._costs_of_swaps(rows, tries), strict=True):
        want = [plain(np.vstack([np.delete(medoid, p, 0), q])) if p < len(medoid) else plain(np.vstack([medoid, q])) for p, q in zip(places, news, strict=True)]
        assert np.allclose(got, want)


def test_dealt_rows_are_not_copied_again(spark, monkeypatch):
    once = baselines.dealt(spark.range(100).coalesce(1))
    monkeypatch.setattr(baselines, "settle", lambda df: pytest.fail("copied"))
    assert baselines.dealt(once) is once and once.rdd.getNumPartitions() == spark.sparkContext.defaultParallelism
