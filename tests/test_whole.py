"""Queries over whole tables: held against brute force on tables with more series than the SQL fixtures take."""

import numpy as np
import pytest

from corrjoin.operators import series
from corrjoin.plans import method_queries, operator_queries, workloads

SF = "/root/testdata/sf0.01"


def day_pairs(long, h, eps, digits=5):
    """(day, i, j): rho of all pairs at all ticks of a dense table."""
    wide = long.toPandas().pivot(index="series_id", columns="tick", values="value").sort_index()
    ids, v = wide.index.to_numpy(), wide.to_numpy()
    out = {}
    for t in range(h - 1, v.shape[1]):
        w = v[:, t - h + 1 : t + 1]
        w = w - w.mean(axis=1, keepdims=True)
        norm = np.linalg.norm(w, axis=1)
        z = np.where(norm[:, None] > 1e-4, w / np.maximum(norm, 1e-12)[:, None], 0)
        rho = z @ z.T
        out |= {(wide.columns[t].strftime("%Y-%m-%d"), int(ids[i]), int(ids[j])): round(float(rho[i, j]), digits) for i, j in np.argwhere(np.triu(rho >= eps, 1))}
    return out


def got_pairs(df):
    rows = df.collect()
    out = {(r.day, r.i, r.j): r.rho for r in rows}
    assert len(rows) == len(out)
    return out


def test_incremental_over_all_series(spark):
    want = day_pairs(series.densify(workloads.user_day(spark, SF)), method_queries.H, method_queries.EPS)
    got = got_pairs(method_queries.QUERIES["all_pairs_incremental"](spark, SF))
    assert max(j for _, _, j in got) >= 60
    assert got.keys() == want.keys()
    assert all(got[k] == pytest.approx(want[k], abs=2e-5) for k in want)


def test_all_ticks_and_replay_over_all_users(spark):
    dense = series.densify(workloads.user_day(spark, SF))
    got, want = got_pairs(method_queries.QUERIES["pivot_affine_all_ticks"](spark, SF)), day_pairs(dense, method_queries.H, method_queries.EPS)
    assert got.keys() == want.keys()
    got = got_pairs(method_queries.QUERIES["stream_pairs_replay"](spark, SF))
    last = max(day for day, _, _ in day_pairs(dense, 4, -1.1))
    want = {k: v for k, v in day_pairs(dense, 4, 0.95).items() if k[0] != last}
    assert max(j for _, _, j in got) >= 40
    assert got.keys() == want.keys()
    assert all(got[k] == pytest.approx(want[k], abs=2e-5) for k in want)


def test_suppliers_are_a_negative_control(spark):
    assert method_queries.QUERIES["pivot_affine_suppliers"](spark, SF).first().n_pairs == 0


def unit_pairs(unit, eps):
    rows = unit.select("series_id", "z").orderBy("series_id").collect()
    ids, z = [r.series_id for r in rows], np.array([r.z for r in rows])
    return {(ids[i], ids[j]) for i, j in np.argwhere(np.triu(z @ z.T >= eps, 1))}


def test_parts_and_planted_series_follow_the_data(spark):
    from pyspark.sql import functions as F

    dense = series.densify(workloads.part_quarter(spark, SF).withColumn("tick", F.date_trunc("quarter", "tick")), "quarter")
    got = {(r.i, r.j) for r in method_queries.QUERIES["part_quarter_pairs"](spark, SF).collect()}
    assert max(j for _, j in got) > 400
    assert got == unit_pairs(series.unit(series.sliding(dense, 28, "latest")), 0.5)
    seeds = workloads.planted_seeds(spark, SF)
    assert seeds == 8  # of 150 users, 20 series each
    unit = series.unit(series.sliding(workloads.planted(spark, SF, seeds), 14, "latest"))
    got = {(r.i, r.j) for r in method_queries.QUERIES["planted_pairs"](spark, SF).collect()}
    assert got == unit_pairs(unit, 0.9)


def test_rolling_corr_of_all_series(spark):
    sf = "/root/testdata/sf0.001"
    got = operator_queries.QUERIES["udaf_rolling_corr"](spark, sf).collect()
    n = workloads.latest_unit(workloads.user_day(spark, sf), 7).count()
    assert len(got) == n * (n - 1) // 2
    assert max(r.j for r in got) >= 10


def test_grids_are_whole(spark, monkeypatch):
    """Every threshold, length and parallelism of the experiments is run; the runs themselves are stood in for."""
    cells, points = [], []

    class Run:
        def __init__(self, unit, plan):
            cells.append((plan.h, plan.eps))

        def clear(self):
            pass

    class Few:
        def count(self):
            return 2

    monkeypatch.setattr(method_queries, "unit7", lambda *a: Few())
    monkeypatch.setattr(method_queries, "PivotAffine", Run)
    monkeypatch.setattr(method_queries.metrics, "counters", lambda run: {})
    monkeypatch.setattr(method_queries.metrics, "pruning", lambda c: {"strict": 0.0, "bounds_count": 0.0, "shuffle_only": 0.0})
    monkeypatch.setattr(method_queries.metrics, "lsh_pruning", lambda *a: 0.0)
    monkeypatch.setattr(method_queries.metrics, "communication", lambda unit, plan, n: points.append((plan.eps, plan.parallelism)) or {"all_pairs": 1})
    assert method_queries.pruning_grid(spark, "").count() == 30
    assert len(set(cells)) == 30
    method_queries.comm_sensitivity_eps(spark, "")
    method_queries.comm_sensitivity_parallelism(spark, "")
    assert {e for e, _ in points} == set(workloads.GRID_EPS)
    assert {p for _, p in points} == set(workloads.SWEEP_P)


@pytest.mark.parametrize("name, long, h, tick", [("hourly_pairs_100", workloads.user_hour, 100, "hour"), ("hourly_pairs_200", workloads.user_hour, 200, "hour"), ("error_hour_pairs", workloads.error_hour, 100, "hour"), ("nation_month_pairs", workloads.nation_month, 12, "month")])
def test_long_windows(spark, name, long, h, tick):
    sf = "/root/testdata/sf0.001"
    unit = series.unit(series.sliding(series.densify(long(spark, sf), tick), h, "latest"))
    assert {(r.i, r.j) for r in method_queries.QUERIES[name](spark, sf).collect()} == unit_pairs(unit, method_queries.EPS)


def test_exact_vs_greedy_counts_every_window(spark):
    """At 150 users, and where most windows are copies of one."""
    from corrjoin.operators import grouping

    unit = method_queries.unit7(spark, SF)
    rows = method_queries.QUERIES["exact_vs_greedy"](spark, SF).collect()
    assert sum(r.windows for r in rows) == unit.count()
    assert all(r.windows <= 12 and r.fewest <= r.greedy_all and r.fewest <= r.greedy for r in rows)
    same = spark.createDataFrame([(i, [0.6, 0.0, -0.8] if i % 10 else [0.8, -0.6, 0.0]) for i in range(100)], "series_id long, z array<double>").selectExpr("timestamp '2024-01-01' AS tick", "*")
    tasks = grouping.even_tasks(same, 12)
    assert sorted(r["count"] for r in tasks.groupBy("task").count().collect()) == [11] * 8 + [12]
    large = grouping.exact_and_greedy(grouping.assign_tasks(same, 1), 0.5).first()
    assert (large.windows, large.fewest) == (100, None)
