"""Worked examples and repaired readings, on hand-made rows."""

import math

import numpy as np
import pytest

from corrjoin.operators import compare, geometry, grouping, measures, series, transforms
from corrjoin.plans import baselines, metrics
from corrjoin.plans.engine import PivotAffine, Plan, threshold_pairs


def units(rng, n, h):
    z = rng.standard_normal((n, h))
    z -= z.mean(axis=1, keepdims=True)
    return z / np.linalg.norm(z, axis=1, keepdims=True)


def as_unit(spark, z, ids=None):
    rows = [(int(i), [float(v) for v in w]) for i, w in zip(ids if ids is not None else range(len(z)), z, strict=True)]
    return spark.createDataFrame(rows, "series_id long, z array<double>").selectExpr("timestamp '2024-01-01' AS tick", "series_id", "z")


def brute(z, eps):
    rho = z @ z.T
    return {(i, j) for i in range(len(z)) for j in range(i + 1, len(z)) if rho[i, j] >= eps}


def found(df):
    return {(r.i, r.j) for r in df.select("i", "j").collect()}


def test_radius_and_distance():
    assert measures.delta(0.95) == pytest.approx(math.sqrt(0.1))
    assert measures.delta(1.0) == 0


def test_rolling_stats_follow_the_window():
    rng, stats, seen = np.random.default_rng(1), series.RollingStats(5), []
    for x in rng.standard_normal(40):
        stats.push(float(x))
        seen.append(x)
        if len(seen) >= 5:
            assert stats.mean() == pytest.approx(np.mean(seen[-5:]))
            assert stats.std() == pytest.approx(np.std(seen[-5:], ddof=1))
            assert stats.values == pytest.approx(seen[-5:][::-1])


def test_incremental_pairs_match_recomputation():
    rng = np.random.default_rng(2)
    data, inc = rng.standard_normal((60, 6)), baselines.IncrementalPairs(6, 10, rebuild=7)
    for t, row in enumerate(data):
        got = inc.push(row)
        if t >= 9:
            assert got == pytest.approx(np.corrcoef(data[t - 9 : t + 1].T), abs=1e-9)


def test_neighbour_cells():
    assert len(geometry.neighbour_cells([0, 0, 0])) == 27
    assert [0, -1] in geometry.neighbour_cells([1, 0])
    with pytest.raises(ValueError):
        geometry.neighbour_cells([0] * 9)


def test_boundary_cells_include_zero(spark):
    """A pivot just above the border is copied across it: cells 0, 1 and -1 are boundary, 2 and -2 are not."""
    df = spark.createDataFrame([([c],) for c in (-2, -1, 0, 1, 2)], "cell array<int>")
    got = [r.m for r in df.select(geometry.boundary_mask("cell", 1).alias("m")).collect()]
    assert got == [0, 1, 1, 1, 0]


def test_one_dimensional_counter_example(spark):
    """Groups 0.3 with member -0.3 and -1.5 with member -0.6, radius 1: the members match and must meet."""
    groups = spark.createDataFrame(
        [(1, [0.3], [0], 0), (2, [-1.5], [-2], 1)], "gid long, pivot_y array<double>, cell array<int>, task int"
    ).selectExpr("timestamp '2024-01-01' AS tick", "*")
    pairs = compare.group_pairs(compare.replicate(groups, 2, 1))
    assert pairs.count() == 1


def test_four_orthants_of_a_corner_group(spark):
    df = spark.createDataFrame([([0.1, 0.1], [0, 0]), ([0.1, 5.0], [0, 5]), ([5.0, 5.0], [5, 5])], "y array<double>, cell array<int>")
    got = [len(r.o) for r in df.select(geometry.replicas(geometry.orthant("y", 2), geometry.boundary_mask("cell", 2), 2).alias("o")).collect()]
    assert got == [4, 2, 1]


def test_greedy_on_a_double_star():
    """Two adjacent centres with q leaves each: removal makes q + 1 groups, set cover two."""
    q = 20
    n = 2 + 2 * q
    near = np.zeros((n, n), bool)
    near[0, 1] = near[1, 0] = True
    for k in range(q):
        for centre, leaf in ((0, 2 + k), (1, 2 + q + k)):
            near[centre, leaf] = near[leaf, centre] = True
    assert len(grouping.greedy(near)) == q + 1
    assert len(grouping.greedy(near, candidates="all")) == 2


def test_greedy_invariants_and_bound():
    rng = np.random.default_rng(3)
    for _ in range(10):
        z = units(rng, 14, 4)
        near = grouping.adjacency(z, measures.delta(0.6))
        for candidates in ("uncovered", "all"):
            groups = grouping.greedy(near, candidates=candidates)
            covered = {p for p, _ in groups} | {m for _, ms in groups for m in ms}
            assert covered == set(range(14))
            assert all(near[p, m] for p, ms in groups for m in ms)
        assert len(grouping.greedy(near, candidates="all")) <= (1 + math.log(14)) * grouping.fewest_pivots(near)


def test_closed_form_of_the_fit():
    rng = np.random.default_rng(4)
    a, b = units(rng, 2, 9)
    slope, intercept, resid = grouping.fit(a, b)
    assert (slope, intercept, resid) == pytest.approx((a @ b, 0, math.sqrt(1 - (a @ b) ** 2)), abs=1e-9)


@pytest.mark.parametrize("kind", ["dct", "dft", "haar", "random_rotation"])
@pytest.mark.parametrize("h", [1, 2, 7, 16])
def test_bases_keep_lengths(kind, h):
    m = transforms.basis(kind, h)
    z = np.random.default_rng(5).standard_normal((4, h))
    assert np.linalg.norm(z @ m, axis=1) == pytest.approx(np.linalg.norm(z, axis=1))


def test_truncated_dft_is_a_lower_bound():
    z = units(np.random.default_rng(6), 10, 12)
    y = z @ transforms.basis("dft", 12, 5)
    assert np.linalg.norm(y[0] - y[1]) <= np.linalg.norm(z[0] - z[1]) + 1e-12


@pytest.mark.parametrize("options", [{}, {"transform": "dct"}, {"prune": "cells+ball"}, {"owner": False}, {"parallelism": 1}, {"parallelism": 3}, {"parallelism": 64}, {"n_tasks": 1}, {"degree": "initial"}, {"candidates": "all"}, {"transform": "dct", "k": 2}])
def test_pivot_affine_is_exact(spark, options):
    rng = np.random.default_rng(7)
    z = units(rng, 60, 5)
    z[40:] = z[:20] + 0.05 * rng.standard_normal((20, 5))
    z -= z.mean(axis=1, keepdims=True)
    z /= np.linalg.norm(z, axis=1, keepdims=True)
    run = PivotAffine(as_unit(spark, z), Plan(**({"h": 5, "eps": 0.9, "n_tasks": 4, "parallelism": 8} | options)))
    rows = run.pairs().select("i", "j").collect()
    assert len(rows) == len({(r.i, r.j) for r in rows})
    assert {(r.i, r.j) for r in rows} == brute(z, 0.9)


def test_identical_negated_and_zero_entries(spark):
    a = np.array([1.0, 0.0, -1.0]) / math.sqrt(2)
    z = np.stack([a, a, -a, [0.5 / math.sqrt(1.5), 0.5 / math.sqrt(1.5), -1 / math.sqrt(1.5)]])
    unit = as_unit(spark, z)
    assert found(threshold_pairs(unit, 0.999, 3, parallelism=8)) == {(0, 1)}
    assert found(threshold_pairs(unit, 0.999, 3, sign="neg", parallelism=8)) == {(0, 2), (1, 2)}
    assert found(threshold_pairs(unit, 0.999, 3, sign="both", parallelism=8)) == {(0, 1), (0, 2), (1, 2)}


def test_few_or_no_series(spark):
    unit = as_unit(spark, np.zeros((0, 3)))
    assert found(threshold_pairs(unit, 0.9, 3)) == set()
    one = as_unit(spark, units(np.random.default_rng(8), 1, 3))
    for method in ("pivot_affine", "all_pairs", "cell_neighbours"):
        assert found(threshold_pairs(one, 0.9, 3, method)) == set()


def test_flat_windows_take_no_part(spark):
    w = spark.createDataFrame([(1, [2.0, 2.0, 2.0]), (2, [1.0, 2.0, 4.0])], "series_id long, w array<double>").selectExpr("timestamp '2024-01-01' AS tick", "*")
    assert [r.series_id for r in series.unit(w).collect()] == [2]
    assert series.flat_count(w).first().constant_windows == 1


def test_baselines_agree(spark):
    z = units(np.random.default_rng(9), 50, 4)
    unit, want = as_unit(spark, z), brute(z, 0.9)
    for method, options in (("all_pairs", {"plan": "block"}), ("all_pairs", {"plan": "replicate"}), ("all_pairs", {"plan": "sql"}), ("spectral", {}), ("cell_neighbours", {})):
        assert found(threshold_pairs(unit, 0.9, 4, method, **options)) == want, (method, options)
    got = found(threshold_pairs(unit, 0.9, 4, "lsh"))
    assert got <= want
    assert len(got) >= 0.9 * len(want)


def test_lsh_plan_keeps_the_miss_chance():
    for eps in (0.7, 0.95):
        width, k, tables = baselines.lsh_plan(1000, eps)
        assert (1 - baselines.collision(width / measures.delta(eps)) ** k) ** tables <= 0.05


def test_fill_policies(spark):
    long = spark.createDataFrame([(1, "2024-01-01", 5.0), (1, "2024-01-03", 7.0), (2, "2024-01-03", 1.0)], "series_id long, tick string, value double").selectExpr("series_id", "cast(tick AS timestamp) AS tick", "value")
    got = {f: sorted((r.series_id, r.tick.day, r.value) for r in series.densify(long, fill=f).collect()) for f in ("zero", "previous", "drop")}
    assert got["zero"] == [(1, 1, 5.0), (1, 2, 0.0), (1, 3, 7.0), (2, 1, 0.0), (2, 2, 0.0), (2, 3, 1.0)]
    assert got["previous"] == [(1, 1, 5.0), (1, 2, 5.0), (1, 3, 7.0), (2, 3, 1.0)]
    assert got["drop"] == [(1, 1, 5.0), (1, 3, 7.0), (2, 3, 1.0)]


def test_plans_have_no_cartesian_product(spark, sf):
    from corrjoin.plans.method_queries import run16

    text = run16(spark, sf).pairs("bounds")._jdf.queryExecution().toString()
    assert "CartesianProduct" not in text
    assert "BroadcastNestedLoopJoin" not in text.split("Physical Plan")[-1] or "now" in text


def test_spread_and_bottleneck():
    assert metrics.spread([1.0, 3.0]) == pytest.approx((2.0, math.sqrt(2)))
    slow, fast = {"inputRowsPerSecond": 9, "processedRowsPerSecond": 3}, {"inputRowsPerSecond": 3, "processedRowsPerSecond": 9}
    assert metrics.behind([slow, slow, slow])
    assert not metrics.behind([slow, slow, fast, slow])


def test_stateful_windows_keep_the_last_values(spark):
    from corrjoin.streaming import continuous

    rows = spark.createDataFrame([(s, f"2024-01-0{d}", float(10 * s + d)) for s in (1, 2) for d in (1, 2, 3, 4)], "series_id long, tick string, value double").selectExpr("cast(tick AS timestamp) AS tick", "series_id", "value")
    path = continuous.folder(spark, "ticks")
    rows.write.parquet(path)
    got = continuous.run_to_table(continuous.stateful_windows(spark.readStream.schema(rows.schema).parquet(path), 3), "append").collect()
    assert sorted((r.series_id, r.tick.day, r.w) for r in got) == [(s, d, [10.0 * s + d, 10.0 * s + d - 1, 10.0 * s + d - 2]) for s in (1, 2) for d in (3, 4)]
