"""Costs of the methods, counted on what their plans make.

Communication is in basic units (numbers) from shuffle to compare side. A group tuple has h for its key, h for its
pivot and 4 a member, times its replicas; a recall fetches 2 h for each undecided pair. all_pairs ships n (n - 1)
windows with two ids; spectral the same with k coefficients, and recalls; lsh each window to each table with two ids.
Pruning power is the share of pairs whose measure is never computed, in three conventions: strict (local graph,
recalled and pivot pairs count as computed), bounds_count (pairs that reach a bound or the local graph do), and
shuffle_only (pairs that met on the compare side do).
"""

from __future__ import annotations

import time
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import geometry
from . import baselines
from .engine import PivotAffine, Plan


def counters(run: PivotAffine) -> dict[str, int]:
    """Every term of the cost model, for one run."""
    p = run.plan
    dims = geometry.orthant_dims(p.parallelism, p.k or p.h)
    out = run.groups.agg(F.count("*").alias("groups"), F.coalesce(F.sum(F.size("members")), F.lit(0)).alias("members"), F.count("pivot_id").alias("pivots")).first().asDict()
    out["windows"] = out.pop("pivots") + out["members"]  # a pivot that another group holds counts there
    out |= run.assigned.groupBy("tick", "task").count().agg(F.coalesce(F.sum(F.expr("count * (count - 1) div 2")), F.lit(0)).alias("local_pairs_evaluated")).first().asDict()
    out["local_pairs"] = run.local_pairs.count()
    placed = run.groups.select(F.bit_count(geometry.boundary_mask("cell", dims)).alias("b"), F.size("members").alias("m"))
    out |= placed.agg(F.coalesce(F.sum(F.expr("shiftleft(1, b)")), F.lit(0)).alias("replicas"), F.coalesce(F.sum(F.expr(f"shiftleft(1, b) * ({2 * p.h} + 4 * m)")), F.lit(0)).alias("tuple_units"), F.coalesce(F.max(F.expr("shiftleft(1, b)")), F.lit(0)).alias("most_replicas")).first().asDict()
    seen = {(r["kind"], r["verdict"]): r["n"] for r in run.counts.collect()}  # eleven kinds at most
    out["group_pairs_tested"], out["group_pairs_kept"] = (seen.pop(("group", x), 0) for x in ("tested", "kept"))
    out["window_pairs_bounded"] = sum(seen.values())
    for v in ("accept", "recall", "reject"):
        out[v] = sum(n for (_, x), n in seen.items() if x == v)
    out["pivot_pairs"] = sum(n for (k, _), n in seen.items() if k == "pp")
    out["recall_units"] = 2 * p.h * out["recall"]
    out["units"] = out["tuple_units"] + out["recall_units"]
    n = out["windows"]
    out["all_pairs"] = n * (n - 1) // 2
    return out


def pruning(c: dict[str, int]) -> dict[str, float]:
    total = max(1, c["all_pairs"])
    return {
        "strict": (total - c["local_pairs_evaluated"] - c["recall"] - c["pivot_pairs"]) / total,
        "bounds_count": (total - c["local_pairs_evaluated"] - c["window_pairs_bounded"]) / total,
        "shuffle_only": (total - c["window_pairs_bounded"]) / total,
    }


def communication(unit: DataFrame, plan: Plan, n: int) -> dict[str, float]:
    """Units of each method at one parameter point."""
    run = PivotAffine(unit, plan)
    c = counters(run)
    unit = run.unit
    k = baselines.spectral_coefficients(plan.h, unit, 0.9)
    recalls = baselines.spectral_candidates(unit, plan.eps, plan.h, k=k).count()
    hashed = baselines.lsh_buckets(unit, plan.h, *baselines.lsh_plan(n, plan.eps)).count()
    run.clear()
    # n (n - 1) is what baselines.replicated_windows makes; all_pairs_tuple_count counts it.
    return {"pivot_affine": c["units"], "all_pairs": n * (n - 1) * (plan.h + 2), "spectral": n * (n - 1) * (k + 2) + 2 * plan.h * recalls, "lsh": hashed * (plan.h + 2)}


def lsh_pruning(unit: DataFrame, eps: float, h: int, n: int) -> float:
    return 1 - baselines.lsh_candidates(unit, eps, h, n).count() / max(1, n * (n - 1) // 2)


def task_times(spark: SparkSession, action: Callable[[], object]) -> dict[str, float]:
    """tasks, their mean seconds (the latency of the experiments: recalls are stages of their own and count, driver time does not) and the wall seconds of an action, by what Spark's own store of stages says."""
    sc, group = spark.sparkContext, f"latency-{uuid.uuid4().hex}"
    sc.setJobGroup(group, "task times")
    began = time.perf_counter()
    try:
        action()
    finally:
        sc.setLocalProperty("spark.jobGroup.id", None)
    wall, tasks, spent = time.perf_counter() - began, 0, 0.0
    sc._jsc.sc().listenerBus().waitUntilEmpty()
    store, tracker = sc._jsc.sc().statusStore(), sc.statusTracker()
    for stage in {s for job in tracker.getJobIdsForGroup(group) for s in tracker.getJobInfo(job).stageIds}:
        if tracker.getStageInfo(stage) is None:
            continue  # skipped: its output was there
        data = store.lastStageAttempt(stage)
        tasks, spent = tasks + data.numCompleteTasks(), spent + data.executorRunTime() / 1000
    return {"tasks": tasks, "mean_s": spent / max(1, tasks), "wall_s": wall}


def methods(unit: DataFrame, plan: Plan) -> dict[str, Callable[[], DataFrame]]:
    """The methods that the experiments compare, at one parameter point; the main one settles accepted pairs from bounds."""
    return {
        "pivot_affine": lambda: PivotAffine(unit, plan).pairs("bounds"),
        "all_pairs": lambda: baselines.all_pairs(unit, plan.eps, "replicate"),
        "spectral": lambda: baselines.spectral(unit, plan.eps, plan.h),
        "lsh": lambda: baselines.lsh(unit, plan.eps, plan.h),
    }


def latency(unit: DataFrame, plan: Plan, repeats: int = 1) -> dict[str, dict[str, float]]:
    """task_times of each method: means over runs after one that warms up, when repeats is over 1."""
    out = {}
    for name, pairs in methods(unit, plan).items():
        action = lambda pairs=pairs: pairs().write.format("noop").mode("overwrite").save()
        if repeats > 1:
            action()
        runs = [task_times(unit.sparkSession, action) for _ in range(repeats)]
        out[name] = {k: sum(r[k] for r in runs) / len(runs) for k in runs[0]}
    return out


def timed(action: Callable[[], object], repeats: int = 3) -> tuple[float, float]:
    """Mean and least wall seconds after one warm-up."""
    action()
    took = []
    for _ in range(repeats):
        began = time.perf_counter()
        action()
        took.append(time.perf_counter() - began)
    return sum(took) / len(took), min(took)


def peak_capacity(run: Callable[[int], object], budget_s: float, start: int = 250, most: int = 16_000) -> int:
    """The largest n, by doubling and halving steps, that run(n) processes within a tick's time."""
    def fits(n: int) -> bool:
        began = time.perf_counter()
        run(n)
        return time.perf_counter() - began <= budget_s

    good, bad = 0, start
    while bad <= most and fits(bad):
        good, bad = bad, bad * 2
    bad = min(bad, most)
    while good and bad - good > max(50, good // 8):
        mid = (good + bad) // 2
        good, bad = (mid, bad) if fits(mid) else (good, mid)
    return good


def spread(values: list[float]) -> tuple[float, float]:
    """Mean and sample deviation of a metric over a sweep."""
    mean = sum(values) / len(values)
    return mean, (sum((v - mean) ** 2 for v in values) / (len(values) - 1)) ** 0.5 if len(values) > 1 else 0.0


def triggers(progress: list, interval_s: float) -> list[tuple[int, int, float, bool]]:
    """Batch, rows, seconds and whether it took longer than a tick's interval, of a stream's progress."""
    return [(int(p["batchId"]), int(p["numInputRows"]), p["durationMs"].get("triggerExecution", 0) / 1000, p["durationMs"].get("triggerExecution", 0) > 1000 * interval_s) for p in progress]


def behind(progress: list[dict], runs: int = 3) -> bool:
    """A stream is a bottleneck if it took in more than it processed for so many triggers in a row."""
    row = 0
    for p in progress:
        row = row + 1 if (p.get("inputRowsPerSecond") or 0) > (p.get("processedRowsPerSecond") or 0) else 0
        if row >= runs:
            return True
    return False
