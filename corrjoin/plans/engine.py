"""Threshold-correlation queries: which pairs of unit windows have a product of at least eps?

`threshold_pairs` is the one entry for all methods; all but lsh give exactly the same pairs. The plan of the main
method is Unit, Transform, Group, Replicate, Prune, Bound, Recall, Merge; `PivotAffine` holds the tables between
these steps, so that costs are counted on what a run really makes.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import cached_property

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import blocks, compare, grouping, measures, series, transforms
from ..sources.snapshot import cut, drop


#: Tasks of the shuffle side are as many as keep a task to so many windows of a tick, and no fewer than these.
TASK_WINDOWS, LEAST_TASKS = 1024, 4
#: Windows of at most so many numbers in all (16 MB) are sent to the tasks that recall them.
SENT_NUMBERS = 1 << 21


@dataclass
class Plan:
    """Parameters of a run of the main method. n_tasks: shuffle side, None for as many as keep a task's windows few;
    parallelism: compare side. slack: times the radius is a cell's side where the transform does not keep distances.
    crossing: only pairs of a window and a later one's negation, as negative_pairs numbers them."""

    h: int
    eps: float = 0.95
    n_tasks: int | None = None
    parallelism: int = 4
    assign: str = "modulo"
    degree: str = "remaining"
    candidates: str = "uncovered"
    transform: str = "none"
    k: int | None = None
    prune: str = "cells"
    owner: bool = True
    skip_same_task: bool = True
    by_distance: bool = False
    crossing: bool = False
    slack: float = 1.5
    steps: tuple[str, ...] = field(default=("Unit", "Transform", "Group", "Replicate", "Prune", "Bound", "Recall", "Merge"), repr=False)

    @property
    def radius(self) -> float:
        return measures.delta(self.eps)

    def explain(self) -> str:
        what = {"Transform": f"{self.transform}", "Group": f"{self.n_tasks or 'counted'} tasks by {self.assign}, {self.degree} degrees", "Replicate": f"{self.parallelism} orthants", "Prune": self.prune, "Bound": f"radius {self.radius:.6f}", "Merge": "owner" if self.owner else "distinct"}
        return " -> ".join(f"{s}({what[s]})" if s in what else s for s in self.steps)


class PivotAffine:
    """One run of the main method over unit windows (tick, series_id, z). Exact, but with a random projection."""

    def __init__(self, unit: DataFrame, plan: Plan) -> None:
        self.source, self.plan = unit, plan

    @cached_property
    def unit(self) -> DataFrame:
        """The windows, written once: grouping and recall both read them, and while they are few recall needs no shuffle."""
        return cut(self.source)

    @cached_property
    def n_tasks(self) -> int:
        """As the plan says, or by the windows of the largest tick: a task's graph is a matrix of its windows."""
        if self.plan.n_tasks:
            return self.plan.n_tasks
        most = self.unit.groupBy("tick").count().agg(F.max("count")).first()[0] or 0
        return max(LEAST_TASKS, -(-most // TASK_WINDOWS))

    @cached_property
    def assigned(self) -> DataFrame:
        return grouping.assign_tasks(self.unit, self.n_tasks, self.plan.assign)

    @cached_property
    def records(self) -> DataFrame:
        """Groups and local pairs in one table: the kernel that makes both runs once."""
        p = self.plan
        # A random projection keeps distances but for a factor: cells are wider by it, and a match beyond is missed.
        side = p.radius * p.slack if p.transform == "random_projection" else p.radius
        return cut(grouping.records(self.assigned, p.radius, p.degree, p.candidates, transforms.basis(p.transform, p.h, p.k), p.by_distance, side, p.crossing))

    @cached_property
    def groups(self) -> DataFrame:
        return self.records.where("kind = 'group'").drop("zs", "kind", "i", "j", "rho")

    @cached_property
    def local_pairs(self) -> DataFrame:
        return self.records.where("kind = 'pair'").select("tick", "i", "j", "rho")

    @cached_property
    def replicas(self) -> DataFrame:
        return compare.replicate(self.groups, self.plan.parallelism, self.plan.k or self.plan.h)

    @cached_property
    def group_pairs(self) -> DataFrame:
        return compare.group_pairs(self.replicas, self.plan.skip_same_task, self.plan.owner)

    @cached_property
    def kept_pairs(self) -> DataFrame:
        return compare.prune(self.group_pairs, self.groups, self.plan.radius, self.plan.prune)

    @cached_property
    def verdicts(self) -> DataFrame:
        """tick, kind, i, j, lo, hi, verdict of every pair of windows that the group tests left, a row each: to look at. Answers and counts come from blocks."""
        return compare.expand(self.kept_pairs, self.plan.h).withColumn("verdict", compare.verdict(self.plan.radius))

    def compared(self, what, prune: str | None = None, windows: bool = False) -> DataFrame:
        """What a function of blocks gives for the pairs of groups; windows: with those of their members, for the recall and for checks."""
        p = self.plan
        most = self.groups.groupBy("tick").agg(F.sum(F.size("members") + 1).alias("n")).agg(F.max("n")).first()[0] or 0
        replicas = compare.replicate(self.records.where("kind = 'group'").drop("kind", "i", "j", "rho"), p.parallelism, p.k or p.h) if windows else self.replicas
        return blocks.compared(replicas, most, what, p.h, p.radius, prune or p.prune, p.skip_same_task, p.owner, p.eps, p.by_distance, p.crossing)

    @cached_property
    def open_pairs(self) -> DataFrame:
        """tick, i, j, accepted of the verdicts that are not reject."""
        return self.compared(blocks.open_pairs)

    @cached_property
    def counts(self) -> DataFrame:
        """kind, verdict, n: verdicts by kind of pair, and pairs of groups tested and kept (kind = group)."""
        return self.compared(blocks.counted).groupBy("kind", "verdict").agg(F.sum("n").alias("n"))

    @cached_property
    def undecided(self) -> DataFrame:
        pairs = self.open_pairs.where("not accepted").select("tick", "i", "j")
        return pairs if self.plan.owner else pairs.distinct()

    def recall(self, pairs: DataFrame) -> DataFrame:
        few = self.unit.count() * self.plan.h <= SENT_NUMBERS
        return compare.with_rho(pairs, F.broadcast(self.unit) if few else self.unit, self.plan.by_distance)

    def pairs(self, rho: str = "exact") -> DataFrame:
        """tick, i, j, rho. rho='exact' looks accepted pairs' windows up as well, where groups meet; 'bounds' leaves theirs null and fetches only those of undecided pairs."""
        if rho == "exact":
            found = self.compared(blocks.found, windows=True)
        else:
            # Both kinds are read, so what makes them runs once.
            held = self.settled
            found = self.recall(held.where("not accepted")).where(F.col("rho") >= self.plan.eps)
            found = found.unionByName(held.where("accepted").select("tick", "i", "j", F.lit(None).cast("double").alias("rho")))
        found = self.local_pairs.where(F.col("rho") >= self.plan.eps).unionByName(found)
        return found if self.plan.owner else found.dropDuplicates(["tick", "i", "j"])

    @cached_property
    def settled(self) -> DataFrame:
        return cut(self.open_pairs)

    def clear(self) -> None:
        drop(*(self.__dict__.get(x) for x in ("records", "unit", "settled")))


def threshold_pairs(unit: DataFrame, eps: float, h: int, method: str = "pivot_affine", sign: str = "pos", form: str = "correlation", with_rho: str = "exact", **options) -> DataFrame:
    """tick, i, j, rho with i < j and rho >= eps (sign='pos'), rho <= -eps ('neg') or either ('both').

    with_rho='bounds' spares the main method the windows of pairs that bounds accept: their rho is null, ids are the same.
    form='distance' asks for the distance of unit windows instead, D <= sqrt(2 (1 - eps)); the same pairs."""
    from . import baselines

    if method == "auto":
        method = choose(unit, h, eps, options.get("parallelism", 4))
        options = options if method == "pivot_affine" else {}
    if sign != "pos":
        negative = baselines.negative_pairs(unit, eps, h, method, **options)
        return negative if sign == "neg" else negative.unionByName(threshold_pairs(unit, eps, h, method, **options))
    if method == "pivot_affine":
        out = PivotAffine(unit, Plan(h=h, eps=eps, **options)).pairs(with_rho)
    else:
        out = {"all_pairs": baselines.all_pairs, "spectral": baselines.spectral, "lsh": baselines.lsh, "cell_neighbours": baselines.cell_neighbours}[method](unit, eps, h=h, **options)
    if form == "distance":
        out = out.withColumn("dist", measures.rho_to_dist(F.col("rho"))).where(F.col("dist") <= measures.delta(eps) + compare.GUARD)
    return out


def jaccard_pairs(windows: DataFrame, eps: float, h: int, **options) -> DataFrame:
    """tick, i, j, sim of windows with extended Jaccard of eps or more: a cosine filter, then the measure on originals."""
    near = threshold_pairs(series.unit(windows, "cosine"), measures.jaccard_cosine(eps), h, **options)
    left = windows.select("tick", F.col("series_id").alias("i"), F.col("w").alias("x"))
    right = windows.select("tick", F.col("series_id").alias("j"), F.col("w").alias("y"))
    met = near.select("tick", "i", "j").join(left, ["tick", "i"]).join(right, ["tick", "j"])
    return met.withColumn("sim", measures.jaccard("x", "y")).where(F.col("sim") >= eps).select("tick", "i", "j", "sim")


def euclidean_pairs(windows: DataFrame, radius: float, scale: float, h: int, **options) -> DataFrame:
    """tick, i, j, dist of windows at most radius apart; scale brings all entries, less their means, into [-1, 1]."""
    d = radius / scale
    found = threshold_pairs(series.euclid_unit(windows, scale), 1 - d * d / 2, h, by_distance=True, **options)
    return found.select("tick", "i", "j", (measures.rho_to_dist(F.col("rho")) * scale).alias("dist"))


def choose(unit: DataFrame, h: int, eps: float, parallelism: int, fraction: float = 0.05, seed: int = 5) -> str:
    """A method by replicas per group on a sample, for threshold_pairs(method="auto"): where groups go to more than half of all orthants, blocks win."""
    part = unit.sample(fraction, seed=seed)
    run = PivotAffine(part, Plan(h=h, eps=eps, parallelism=parallelism))
    row = run.replicas.agg(F.count("*").alias("r"), F.count_distinct("tick", "gid").alias("g")).first()
    run.clear()
    return "all_pairs" if row["g"] and row["r"] / row["g"] > parallelism / 2 else "pivot_affine"
