"""Findings of larger tables: each test failed before its change."""

from itertools import combinations

import numpy as np
import pytest

from corrjoin.operators import measures
from corrjoin.plans import method_queries, operator_queries
from corrjoin.plans.engine import PivotAffine, Plan


def unit_of(spark, z, tick="2024-01-01"):
    z = z / np.linalg.norm(z, axis=1, keepdims=True)
    rows = [(int(k), [float(x) for x in row]) for k, row in enumerate(z)]
    return z, spark.createDataFrame(rows, "series_id long, z array<double>").selectExpr(f"timestamp '{tick}' AS tick", "series_id", "z")


def test_set_cover_gives_each_pair_once(spark):
    """A pivot that an earlier group holds is chosen for a window that only it reaches: it is a window of one group."""
    turn = lambda x, d, t: np.cos(t) * x + np.sin(t) * np.eye(9)[d]
    t = np.radians(20)
    hub = np.eye(9)[0]
    arm = turn(hub, 1, t)
    star = [hub, arm, *[turn(hub, d, t) for d in (2, 3, 4, 5)], *[turn(arm, d, t) for d in (6, 7, 8)]]
    z, unit = unit_of(spark, np.repeat(star, 2, axis=0))  # the same star in both tasks
    eps = float(np.cos(np.radians(21)))
    run = PivotAffine(unit, Plan(h=9, eps=eps, n_tasks=2, parallelism=2, candidates="all"))
    assert run.groups.where("pivot_id is null").count() > 0
    got = sorted((r.i, r.j) for r in run.pairs().collect())
    assert got == [(i, j) for i, j in combinations(range(len(z)), 2) if z[i] @ z[j] >= eps]


def test_graph_of_many_windows_is_never_a_matrix():
    """Slices of the graph give what the matrix gives, and a task's memory does not grow with the square of its windows."""
    import tracemalloc

    from corrjoin.operators import grouping

    rng = np.random.default_rng(1)
    z = np.repeat(rng.standard_normal((60, 7)), 5, axis=0) + 0.01 * rng.standard_normal((300, 7))
    z /= np.linalg.norm(z, axis=1, keepdims=True)
    near = grouping.adjacency(z, 0.5)
    start, link = grouping.links(z, 0.5, cells=1000)
    assert [list(np.flatnonzero(n)) for n in near] == [list(link[start[v] : start[v + 1]]) for v in range(len(z))]
    for degree, candidates in (("remaining", "uncovered"), ("initial", "uncovered"), ("remaining", "all")):
        want = grouping.greedy(near, degree, candidates)
        assert [(p, list(m)) for p, m in grouping.greedy_links(start, link, degree, candidates)] == want
        covered = {v for p, m in want for v in (p, *m)}
        assert covered == set(range(len(z)))
    many = rng.standard_normal((8000, 7))
    many /= np.linalg.norm(many, axis=1, keepdims=True)
    tracemalloc.start()
    grouping.links(many, 0.3)
    assert tracemalloc.get_traced_memory()[1] < 200e6  # the matrices of distances took 512 MB each
    tracemalloc.stop()


def test_blocks_give_the_verdicts_of_pairs(spark):
    """Cut into slices and several blocks, with large and single groups: the same rows as one row a pair."""
    from corrjoin.operators import blocks

    rng = np.random.default_rng(2)
    z = np.concatenate([np.repeat(rng.standard_normal((9, 6)), 12, axis=0) + 0.05 * rng.standard_normal((108, 6)), rng.standard_normal((60, 6))])
    z, unit = unit_of(spark, z - z.mean(axis=1, keepdims=True))
    held = blocks.SLICE, blocks.FEW
    for more in ({}, {"prune": "cells+ball"}, {"owner": False}, {"candidates": "all"}, {"transform": "dct", "k": 3}):
        run = PivotAffine(unit, Plan(h=6, eps=0.9, n_tasks=3, parallelism=8, **more))
        want = {(r.kind, r.verdict): r["count"] for r in run.verdicts.groupBy("kind", "verdict").count().collect()} | {("group", "tested"): run.group_pairs.count(), ("group", "kept"): run.kept_pairs.count()}
        try:
            blocks.SLICE, blocks.FEW = 500, 10
            assert {(r.kind, r.verdict): r.n for r in run.counts.collect()} == want
            got = sorted((r.i, r.j) for r in run.pairs().collect())
        finally:
            blocks.SLICE, blocks.FEW = held
        assert got == [(i, j) for i, j in combinations(range(len(z)), 2) if z[i] @ z[j] >= 0.9]


@pytest.mark.parametrize("name", ["delta_table", "cell_neighbour_count", "fn_hash_uniform", "lsh_plan_table", "udtf_neighbour_cells", "udtf_orthant_replicas"])
def test_query_reads_a_table(spark, sf, name):
    assert (method_queries.QUERIES | operator_queries.QUERIES)[name](spark, sf).inputFiles()


def test_exactness_check_holds_one_method_at_a_time(spark, sf):
    """What is returned reads a written row a method; before, one plan held all twelve methods."""
    df = method_queries.exactness_check(spark, sf)
    assert df._jdf.queryExecution().executedPlan().toString().count("FileScan parquet") == len(method_queries.EXACT)
    assert {(r.method, r.missing, r.extra) for r in df.collect()} == {(m, 0, 0) for m in method_queries.EXACT}


def test_spectral_candidates_are_blocks_and_come_once(spark):
    """By matrices of blocks, as one row a pair of windows before; the same pairs."""
    from corrjoin.operators import transforms
    from corrjoin.plans import baselines

    rng = np.random.default_rng(4)
    z = rng.standard_normal((90, 7))
    z, unit = unit_of(spark, z - z.mean(axis=1, keepdims=True))
    got = baselines.spectral_candidates(unit, 0.8, 7, k=3, blocks=3)
    assert "CartesianProduct" not in (plan := got._jdf.queryExecution().executedPlan().toString()) and "Join" not in plan
    y = z @ transforms.basis("dft", 7, 3)
    assert sorted((r.i, r.j) for r in got.collect()) == [(i, j) for i, j in combinations(range(90), 2) if np.linalg.norm(y[i] - y[j]) <= measures.delta(0.8)]


def test_negative_pairs_are_not_grouped_again(spark):
    """Of the two ways in which an exact method finds a pair one counts; before, all went through a shuffle that drops doubles."""
    from corrjoin.plans.engine import threshold_pairs

    rng = np.random.default_rng(5)
    z = rng.standard_normal((60, 5))
    z, unit = unit_of(spark, z - z.mean(axis=1, keepdims=True))
    found = threshold_pairs(unit, 0.8, 5, sign="neg", n_tasks=2, parallelism=4)
    assert "first(" not in found._jdf.queryExecution().executedPlan().toString()
    assert sorted((r.i, r.j) for r in found.collect()) == [(i, j) for i, j in combinations(range(60), 2) if z[i] @ z[j] <= -0.8]


@pytest.mark.parametrize("more", [{}, {"candidates": "all"}, {"assign": "hash", "degree": "initial"}, {"transform": "random_rotation"}, {"owner": False}])
def test_windows_are_recalled_where_groups_meet(spark, more):
    """Only answers leave the compare tasks; before, each pair that no bound rejects was a row, joined with both windows."""
    rng = np.random.default_rng(6)
    z = np.concatenate([np.repeat(rng.standard_normal((5, 12)), 8, axis=0) + 0.3 * rng.standard_normal((40, 12)), rng.standard_normal((40, 12))])
    z, unit = unit_of(spark, z)
    run = PivotAffine(unit, Plan(h=12, eps=0.5, n_tasks=3, parallelism=4, **more))
    assert run.open_pairs.count() > (found := run.pairs()).count()
    assert "Join" not in found._jdf.queryExecution().executedPlan().toString()
    got = sorted((r.i, r.j, pytest.approx(r.rho, abs=1e-12)) for r in found.collect())
    assert got == [(i, j, float(z[i] @ z[j])) for i, j in combinations(range(len(z)), 2) if z[i] @ z[j] >= 0.5]


def test_distances_are_recalled_where_groups_meet(spark):
    """The same for windows that have no unit length."""
    from corrjoin.plans.engine import euclidean_pairs

    rng = np.random.default_rng(7)
    w = rng.standard_normal((90, 8))
    windows = spark.createDataFrame([(k, [float(x) for x in row]) for k, row in enumerate(w)], "series_id long, w array<double>").selectExpr("timestamp '2024-01-01' AS tick", "series_id", "w")
    found = euclidean_pairs(windows, 2.5, 4.0, 8, n_tasks=3, parallelism=4)
    want = {(i, j): np.linalg.norm(w[i] - w[j]) for i, j in combinations(range(90), 2) if np.linalg.norm(w[i] - w[j]) <= 2.5}
    assert {(r.i, r.j): pytest.approx(r.dist, abs=1e-9) for r in found.collect()} == want and want


def test_negative_pairs_leave_out_others_where_they_are_found(spark):
    """Pairs of the same sign and each pair's second find were rows before: here copies, which have no negative pair, gave 2 rows each."""
    z, unit = unit_of(spark, np.array([[1.0, -2, 1], [1, -2, 1], [1, -2, 1], [-1, 2, -1], [2, -1, -1]]))
    both = unit.selectExpr("tick", "series_id * 2 AS series_id", "z").unionByName(unit.selectExpr("tick", "series_id * 2 + 1 AS series_id", "transform(z, x -> -x) AS z"))
    run = PivotAffine(both, Plan(h=3, eps=0.9, n_tasks=2, parallelism=2, crossing=True))
    assert sorted((r.i, r.j) for r in run.pairs().collect()) == [(0, 7), (2, 7), (4, 7)]


def test_pairs_of_a_graph_leave_it_in_batches():
    """A batch is so many links; before, it was the links of 65,536 windows, which are billions where windows are alike."""
    import tracemalloc

    from corrjoin.operators import grouping

    z = np.ones((2500, 4)) / 2
    start, link = grouping.links(z, 0.5)
    tracemalloc.start()
    seen, most = 0, 0
    for a, b in grouping.local_pairs_of(start, link, 10_000):
        assert (a < b).all()
        seen, most = seen + len(a), max(most, len(a))
    assert seen == 2500 * 2499 // 2 and most <= 10_000
    assert tracemalloc.get_traced_memory()[1] < 2e6  # all at once took 190 MB
    tracemalloc.stop()


def test_blocks_of_all_pairs_are_as_large_as_a_task_holds(spark):
    """A window goes to as many tasks as there are blocks: 1.2 million windows of 28 numbers were 586 blocks before, and are 9."""
    from corrjoin.plans import baselines

    rng = np.random.default_rng(8)
    z, unit = unit_of(spark, rng.standard_normal((150, 28)))
    assert baselines.blocks_for(unit) == 8 and baselines.blocks_for(unit, 420, 1) == 10
    assert -(-1_200_000 * 28 // baselines.BLOCK_NUMBERS) == 9
    held = baselines.SLICE, baselines.BATCH
    want = [(i, j) for i, j in combinations(range(150), 2) if z[i] @ z[j] >= 0.2]
    for blocks in (1, 3):
        assert sorted((r.i, r.j) for r in baselines.all_pairs_block(unit, 0.2, blocks).collect()) == want
    # In a task: slices and batches give the same rows, none larger than a batch.
    import pyarrow as pa

    one = [pa.RecordBatch.from_pydict({"tick": [0] * 150, "lo": [0] * 150, "hi": [0] * 150, "own": [0] * 150, "series_id": list(range(150)), "z": [list(x) for x in z]})]
    try:
        baselines.SLICE, baselines.BATCH = 1000, 7
        got = list(baselines.matching_in_block(0.2)(iter(one)))
    finally:
        baselines.SLICE, baselines.BATCH = held
    assert max(len(b) for b in got) <= 7 and sorted((i, j) for b in got for i, j in zip(b["i"].to_pylist(), b["j"].to_pylist())) == want


#: Queries whose tasks held matrices of all their windows before, and whose pairs of windows were rows joined with both windows.
IN_BLOCKS = ["bounds_case1", "pairs_corr_form", "pivot_affine_hash", "pivot_affine_initial_degree", "euclidean_pairs", "pivot_affine_embeddings"]


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


@pytest.mark.parametrize("name", IN_BLOCKS)
def test_query_compares_in_blocks(spark, sf, name):
    """No pair of windows is a row that is joined: groups meet in one grouping by blocks, and answers or counts leave it."""
    plan = plan_of(method_queries.QUERIES[name](spark, sf))
    assert "Join" not in plan and "CartesianProduct" not in plan and plan.count("FlatMapGroupsInArrow") == 1


def test_jaccard_joins_answers_only(spark, sf):
    """The cosine filter has no join; only what it finds meets the original windows, once a side."""
    plan = plan_of(method_queries.QUERIES["jaccard_pairs"](spark, sf))
    assert sum(" Join" in x or "HashJoin" in x or "MergeJoin" in x for x in plan.split("== Initial Plan ==")[0].splitlines()) == 2
    assert plan.count("FlatMapGroupsInArrow") == 1


@pytest.mark.parametrize("assign", ["modulo", "hash"])
@pytest.mark.parametrize("degree", ["remaining", "initial"])
def test_task_of_many_windows_keeps_to_slices(assign, degree):
    """6,000 windows of a task, as the copies of all users give them: a matrix of them was 288 MB, and several were held."""
    import tracemalloc

    import pyarrow as pa

    from corrjoin.operators import grouping

    rng = np.random.default_rng(9)
    z = np.repeat(rng.standard_normal((3000, 7)), 2, axis=0)
    z -= z.mean(axis=1, keepdims=True)
    z /= np.linalg.norm(z, axis=1, keepdims=True)
    ids = np.arange(6000) * (4 if assign == "modulo" else 1)
    rows = pa.table({"tick": pa.array(np.zeros(6000, "datetime64[us]")), "task": pa.array(np.zeros(6000, np.int32)), "series_id": ids, "z": grouping.lists(z)})
    kernel = grouping.group_records(measures.delta(0.95), degree, "uncovered", None)
    windows, copies = 0, 0
    tracemalloc.start()
    for batch in kernel(iter(rows.to_batches())):
        made = pa.Table.from_batches([batch])
        windows += sum(1 + len(m) for m, k in zip(made.column("members").to_pylist(), made.column("kind").to_pylist(), strict=True) if k == "group")
        copies += sum(k == "pair" and j - i == ids[1] and rho > 1 - 1e-9 for k, i, j, rho in zip(*(made.column(c).to_pylist() for c in ("kind", "i", "j", "rho")), strict=True))
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert windows == 6000 and copies == 3000 and peak < 200e6


def test_worker_gives_back_what_a_task_freed():
    """Freed blocks below one that is still held stayed with the worker, task after task."""
    import re
    from pathlib import Path

    import pyarrow as pa

    from corrjoin.llm.common import lean

    held_mb = lambda: sum(map(int, re.findall(r"\nPss_(?:Anon|Shmem):\s+(\d+)", Path("/proc/self/smaps_rollup").read_text()))) / 1024
    pins = []

    def run(batches):
        for batch in batches:
            blocks = [np.ones(12_000) for _ in range(2000)]  # 190 MB in blocks that are not mapped one by one
            pins.append(blocks.pop())
            del blocks
            yield batch

    batch = pa.RecordBatch.from_pydict({"x": [1, 2]})
    list(lean(iter)([]))
    before = held_mb()
    assert list(lean(run)(iter([batch, batch]))) == [batch, batch]
    assert held_mb() < before + 40


def test_plan_has_the_length_of_its_windows(spark):
    """Of a length other than the usual one the plan did not hear: its bases were of 7 numbers, and recall could not shape windows of 10."""
    run = method_queries.run16(spark, "/root/testdata/sf0.01", h=10, eps=0.8)
    held = {r.series_id: np.array(r.z) for r in run.unit.collect()}
    assert {len(z) for z in held.values()} == {run.plan.h} == {10}
    got = sorted((r.i, r.j) for r in run.pairs().collect())
    assert got == [(i, j) for i, j in combinations(sorted(held), 2) if held[i] @ held[j] >= 0.8] and got


def test_plain_join_is_dealt_by_blocks(spark):
    """All pairs of a tick were one task's, each with its windows as arrays; now keys hold a row and a column of blocks, and numbers are columns."""
    from corrjoin.plans import baselines

    rng = np.random.default_rng(8)
    for h in (5, baselines.COLUMNS + 1):
        z, unit = unit_of(spark, np.repeat(rng.standard_normal((20, h)), 3, axis=0) + 0.3 * rng.standard_normal((60, h)))
        found = baselines.all_pairs_sql(unit, 0.8)
        plan = found._jdf.queryExecution().executedPlan().toString()
        assert "row#" in plan and "column#" in plan and ("zip_with" in plan) == (h > baselines.COLUMNS)
        assert sorted((r.i, r.j, pytest.approx(r.rho, abs=1e-12)) for r in found.collect()) == [(i, j, float(z[i] @ z[j])) for i, j in combinations(range(60), 2) if z[i] @ z[j] >= 0.8]


def test_copies_beyond_the_disk_are_made_where_they_are_grouped(spark, monkeypatch):
    """n (n - 1) copies were always shuffled as rows: some 8 billion for 90,000 windows."""
    from corrjoin.plans import baselines

    rng = np.random.default_rng(9)
    z, unit = unit_of(spark, np.repeat(rng.standard_normal((20, 6)), 4, axis=0) + 0.3 * rng.standard_normal((80, 6)))
    want = [(i, j, float(z[i] @ z[j])) for i, j in combinations(range(80), 2) if z[i] @ z[j] >= 0.8]
    assert "min_by" in baselines.all_pairs_replicate(unit, 0.8)._jdf.queryExecution().executedPlan().toString()
    monkeypatch.setattr(baselines, "COPIES", 80 * 79 - 1)
    found = baselines.all_pairs_replicate(unit, 0.8)
    assert "min_by" not in (plan := found._jdf.queryExecution().executedPlan().toString()) and "Join" not in plan
    assert sorted((r.i, r.j, pytest.approx(r.rho, abs=1e-12)) for r in found.collect()) == want
    assert sorted((r.i, r.j) for r in baselines.met_in_blocks(unit, 2, baselines.copied_in_block(0.8)).collect()) == [(i, j) for i, j, _ in want]


def test_running_sums_are_of_slices_in_large_blocks(spark, monkeypatch):
    """A series went to a task for each 256 series, 352 copies of each of 90,000; flat windows, rebuilt sums and slices give what numpy gives."""
    import datetime

    from corrjoin.plans import baselines

    rng = np.random.default_rng(10)
    v = np.repeat(rng.standard_normal((12, 25)), 3, axis=0) + 0.4 * rng.standard_normal((36, 25)) + 1000
    v[5, 3:12] = v[17, 3:12] = 7.0
    day = datetime.datetime(2024, 1, 1)
    long = spark.createDataFrame([(k, day + datetime.timedelta(days=t), float(x)) for k, row in enumerate(v) for t, x in enumerate(row)], "series_id int, tick timestamp_ntz, value double")
    w = lambda k, t: v[k, t - 4 : t + 1]
    want = {(t, i, j): c for t in range(4, 25) for i, j in combinations(range(36), 2) if w(i, t).std() > 0 < w(j, t).std() and (c := np.corrcoef(w(i, t), w(j, t))[0, 1]) >= 0.8}
    for slice_, batch, rebuild in ((baselines.SUMS, baselines.BATCH, 1000), (20, 10, 7)):
        monkeypatch.setattr(baselines, "SUMS", slice_)
        monkeypatch.setattr(baselines, "BATCH", batch)
        found = baselines.incremental_blocks(long, 5, 0.8, rebuild=rebuild)
        assert found._jdf.queryExecution().executedPlan().toString().count("FlatMapGroupsInArrow") == 1
        assert {((r.tick - day).days, r.i, r.j): pytest.approx(r.rho, abs=1e-8) for r in found.collect()} == want
