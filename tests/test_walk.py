"""The main method's steps against a plain walk through them, window by window and pair by pair."""

from itertools import combinations

import numpy as np
import pytest

from corrjoin.operators import measures
from corrjoin.plans import baselines, method_queries, metrics, operator_queries
from corrjoin.plans.engine import Plan

SF = "/root/testdata/sf0.01"
H, EPS, TASKS, PARALLEL = method_queries.H, method_queries.EPS, method_queries.TASKS, method_queries.PARALLEL
RADIUS = measures.delta(EPS)


class Walk:
    def __init__(self, z):
        self.z = z
        self.groups = {}  # pivot: members
        self.local = set()
        for task in range(TASKS):
            own = sorted(i for i in z if i % TASKS == task)
            near = {i: {j for j in own if j != i and self.distance(i, j) <= RADIUS} for i in own}
            self.local |= {(i, j) for i in own for j in near[i] if i < j}
            left = set(own)
            while left:
                pivot = min(left, key=lambda i: (-len(near[i] & left), i))
                self.groups[pivot] = sorted(near[pivot] & left)
                left -= near[pivot] | {pivot}
        self.cell = {p: np.floor(z[p] / RADIUS).astype(int) for p in self.groups}
        self.orthants = {p: self.places(p) for p in self.groups}
        self.tested = [(a, b) for a, b in combinations(sorted(self.groups), 2) if a % TASKS != b % TASKS and self.orthants[a] & self.orthants[b]]
        self.kept = [(a, b) for a, b in self.tested if np.abs(self.cell[a] - self.cell[b]).max() <= 3]
        self.verdicts, self.recalled = {}, set()
        for a, b in self.kept:
            for i in (a, *self.groups[a]):
                for j in (b, *self.groups[b]):
                    kind = "pp" if (i, j) == (a, b) else "pm" if i == a or j == b else "mm"
                    lo, hi = self.bounds(i, a, j, b)
                    assert lo - 1e-9 <= self.distance(i, j) <= hi + 1e-9
                    verdict = "accept" if hi < RADIUS - 1e-9 else "reject" if lo > RADIUS + 1e-9 else "recall"
                    self.verdicts[kind, verdict] = self.verdicts.get((kind, verdict), 0) + 1
                    if verdict == "recall":
                        self.recalled.add((min(i, j), max(i, j)))

    def distance(self, i, j):
        return float(np.linalg.norm(self.z[i] - self.z[j]))

    def places(self, p):
        dims = PARALLEL.bit_length() - 1
        out = {0}
        for d in range(dims):
            own = 1 << d if self.z[p][d] >= 0 else 0
            out = {o | x for o in out for x in ((0, 1 << d) if self.cell[p][d] in (-1, 0, 1) else (own,))}
        return out

    def fit(self, member, pivot):
        if member == pivot:
            return 1.0, 0.0, 0.0
        design = np.stack([self.z[pivot], np.ones(H)], axis=1)
        (slope, intercept), *_ = np.linalg.lstsq(design, self.z[member], rcond=None)
        return slope, intercept, float(np.linalg.norm(self.z[member] - design @ [slope, intercept]))

    def bounds(self, i, a, j, b):
        (s, c, r), (t, d, q) = self.fit(i, a), self.fit(j, b)
        gap = float(np.linalg.norm(s * self.z[a] + c - t * self.z[b] - d))
        return max(0.0, gap - r - q, abs(r - q) - gap), gap + r + q

    def reach(self, p):
        return max([self.distance(p, m) for m in self.groups[p]], default=0.0)


@pytest.fixture(scope="module")
def walk(spark):
    return Walk({r.series_id: np.array(r.z) for r in method_queries.unit7(spark, SF).collect()})


def rows(spark, name):
    return (method_queries.QUERIES | operator_queries.QUERIES)[name](spark, SF).collect()


def test_groups(spark, walk):
    want = {(p, m) for p, members in walk.groups.items() for m in (p, *members)}
    assert any(walk.groups.values())
    assert {(r.pivot, r.member) for r in rows(spark, "udtf_greedy_groups")} == want
    assert {(r.gid, r.members, r.units) for r in rows(spark, "group_tuples")} == {(p, len(m), 2 * H + 4 * len(m)) for p, m in walk.groups.items()}
    got = rows(spark, "greedy_groups")
    assert len(got) == len(want)


def test_group_pairs(spark, walk):
    far = lambda a, b: walk.distance(a, b) > RADIUS + 1e-9 + walk.reach(a) + walk.reach(b)
    dropped = set(walk.tested) - set(walk.kept)
    (row,) = rows(spark, "group_pair_prune")
    assert (row.tested, row.by_cells, row.by_ball_more) == (len(walk.tested), len(dropped), sum(far(*p) for p in walk.kept))


def test_verdicts_and_recalls(spark, walk):
    assert {(r.kind, r.verdict): r.n for r in rows(spark, "verdict_counts")} == walk.verdicts
    got = {(r.i, r.j): r.rho for r in rows(spark, "recalled_pairs")}
    assert got == {(i, j): pytest.approx(float(walk.z[i] @ walk.z[j]), abs=2e-6) for i, j in walk.recalled}


def test_costs(spark, walk):
    n = len(walk.z)
    sizes = [sum(i % TASKS == t for i in walk.z) for t in range(TASKS)]
    got = {r.counter: r.value for r in rows(spark, "cost_model_counters")}
    seen = lambda x: sum(k for (_, v), k in walk.verdicts.items() if v == x)
    want = {
        "windows": n, "groups": len(walk.groups), "members": n - len(walk.groups), "local_pairs": len(walk.local), "local_pairs_evaluated": sum(s * (s - 1) // 2 for s in sizes), "replicas": sum(map(len, walk.orthants.values())),
        "tuple_units": sum(len(walk.orthants[p]) * (2 * H + 4 * len(m)) for p, m in walk.groups.items()), "group_pairs_tested": len(walk.tested), "group_pairs_kept": len(walk.kept), "window_pairs_bounded": sum(walk.verdicts.values()),
        "accept": seen("accept"), "recall": seen("recall"), "reject": seen("reject"), "recall_units": 2 * H * seen("recall"), "all_pairs": n * (n - 1) // 2,
    }
    assert {k: got[k] for k in want} == want
    units = {r.method: r.units for r in rows(spark, "comm_cost_all_methods")}
    unit = method_queries.unit7(spark, SF)
    assert units["pivot_affine"] == want["tuple_units"] + want["recall_units"]
    assert units["all_pairs"] == baselines.replicated_windows(unit).count() * (H + 2)
    assert units["lsh"] == n * baselines.lsh_plan(n, EPS)[2] * (H + 2)
    strict = {r.method: r.pruned for r in rows(spark, "pruning_power") if r.convention == "strict"}
    pivots = sum(k for (kind, _), k in walk.verdicts.items() if kind == "pp")
    assert strict["pivot_affine cells"] == pytest.approx(1 - (want["local_pairs_evaluated"] + want["recall"] + pivots) / want["all_pairs"])


def test_hash_tables_give_matches_only(spark, walk):
    true = {(i, j) for i, j in combinations(sorted(walk.z), 2) if walk.z[i] @ walk.z[j] >= EPS}
    got = {(r.i, r.j) for r in rows(spark, "lsh_pairs")}
    assert got <= true
    assert len(got) >= 0.9 * len(true)


def test_latency_is_of_tasks(spark):
    """Two tasks that sleep: the mean is theirs, the wall time that of both side by side."""
    import time

    def slow(batches):
        time.sleep(0.5)
        yield from batches

    out = metrics.task_times(spark, lambda: spark.range(0, 10, 1, 2).mapInArrow(slow, "id long").write.format("noop").mode("overwrite").save())
    assert out["tasks"] == 2
    assert 0.5 <= out["mean_s"] <= out["wall_s"] + 0.05


def test_tasks_are_sized_from_a_count(spark):
    from corrjoin.plans.engine import LEAST_TASKS, TASK_WINDOWS, PivotAffine

    unit = method_queries.unit7(spark, SF)
    assert PivotAffine(unit, Plan(h=H)).n_tasks == LEAST_TASKS
    many = spark.range(3 * LEAST_TASKS * TASK_WINDOWS).selectExpr("timestamp '2024-01-01' AS tick", "id AS series_id", "array(1.0D, 0.0D) AS z")
    assert PivotAffine(many, Plan(h=2)).n_tasks == 3 * LEAST_TASKS
    assert baselines.blocks_for(unit) == 8
