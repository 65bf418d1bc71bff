"""Compare side: groups meet in orthants, pairs of groups and of windows are settled from bounds.

Every window of a group is its pivot's window times a slope, plus an intercept, plus a rest of known norm; the
pivot itself has slope 1 and no rest, so the bounds of two members, of a pivot and a member and of two pivots are
one formula on these numbers and the product of the two pivots.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import geometry, grouping, measures

#: Pairs this close to a limit are looked at again.
GUARD = 1e-9


def replicate(groups: DataFrame, parallelism: int, h: int) -> DataFrame:
    """Group tuples, once for each orthant that may hold a partner, dealt by (tick, orthant)."""
    dims = geometry.orthant_dims(parallelism, h)
    placed = groups.withColumn("own", geometry.orthant("pivot_y", dims)).withColumn("mask", geometry.boundary_mask("cell", dims))
    return placed.withColumn("orthant", F.explode(geometry.replicas("own", "mask", dims)))


def by_hash(groups: DataFrame, parallelism: int) -> DataFrame:
    """The ablation: one copy each, by a hash of the cell. Partners need not meet."""
    return groups.withColumn("own", F.lit(0)).withColumn("mask", F.lit(0)).withColumn("orthant", F.pmod(F.xxhash64("cell"), F.lit(parallelism)).cast("int"))


def prefixed(df: DataFrame, side: str, keep: tuple[str, ...] = ("tick", "orthant")) -> DataFrame:
    return df.select(*[F.col(c) if c in keep else F.col(c).alias(f"{c}_{side}") for c in df.columns])


def group_pairs(replicated: DataFrame, skip_same_task: bool = True, owner: bool = True) -> DataFrame:
    """Pairs of groups in one orthant, by their cells alone; with owner, each pair only in the lowest orthant that both are in.

    The lowest orthant holds most pairs, so an orthant is a square of blocks: a group stands in one row of it as the
    first of a pair and in one column as the second, with as many narrow copies as the square has sides."""
    side = math.isqrt(max(1, replicated.sparkSession.sparkContext.defaultParallelism) - 1) + 1
    narrow = replicated.select("tick", "orthant", "gid", "task", "own", "mask", "cell")
    at, each = F.pmod(F.xxhash64("gid"), F.lit(side)).cast("int"), F.explode(F.sequence(F.lit(0), F.lit(side - 1)))
    on = ["tick", "orthant", "row", "column"]
    first = prefixed(narrow.withColumn("row", at).withColumn("column", each), "a", tuple(on)).repartition(2 * side * side, *on)
    second = prefixed(narrow.withColumn("column", at).withColumn("row", each), "b", tuple(on))
    pairs = first.join(second, on).where("gid_a < gid_b").drop("row", "column")
    if skip_same_task:
        pairs = pairs.where("task_a <> task_b")
    if owner:
        pairs = pairs.where(F.col("orthant") == geometry.common_orthant(F.col("own_a"), F.col("mask_a"), F.col("own_b"), F.col("mask_b")))
    return pairs


def far_cells() -> Column:
    """Some dimension holds the pivots' cells more than three apart: no window of one group matches one of the other."""
    return F.exists(F.zip_with("cell_a", "cell_b", lambda x, y: F.abs(x - y) > 3), lambda far: far)


def with_groups(pairs: DataFrame, groups: DataFrame) -> DataFrame:
    """Pairs of groups with both pivots and members, by two equi-joins on (tick, gid); what a group alone tells is computed once for it."""
    reach = F.coalesce(F.array_max(F.transform("members", lambda x: F.sqrt(F.greatest(F.lit(0.0), (x["slope"] - 1) * (x["slope"] - 1) + x["resid"] * x["resid"])))), F.lit(0.0))
    own = groups.select("tick", "gid", "pivot_id", "pivot_z", "pivot_sum", "members", measures.dot("pivot_z", "pivot_z").alias("pivot_sq"), reach.alias("reach"))
    bare = pairs.select("tick", "orthant", "gid_a", "gid_b", "cell_a", "cell_b")
    return bare.join(prefixed(own, "a", ("tick",)), ["tick", "gid_a"]).join(prefixed(own, "b", ("tick",)), ["tick", "gid_b"])


def far_balls(radius: float) -> Column:
    """The pivots are further apart than the radius and the reach of both groups."""
    return measures.euclid("pivot_z_a", "pivot_z_b") > F.lit(radius + GUARD) + F.col("reach_a") + F.col("reach_b")


def prune(pairs: DataFrame, groups: DataFrame, radius: float, kind: str = "cells") -> DataFrame:
    """Pairs that the tests leave, with_groups: pivots and members are fetched for what the grid test leaves only."""
    kept = with_groups(pairs.where(~far_cells()), groups)
    return kept.where(~far_balls(radius)) if kind == "cells+ball" else kept


def expand(pairs: DataFrame, h: int, skip_same_task: bool = True) -> DataFrame:
    """tick, kind (mm, pm, pp), i, j, lo, hi for each pair of windows of each pair of groups."""
    own = lambda s: grouping.windows_of(f"pivot_id_{s}", f"members_{s}")
    base = pairs.select("tick", "pivot_id_a", "pivot_id_b", "pivot_sum_a", "pivot_sum_b", measures.dot("pivot_z_a", "pivot_z_b").alias("pp"), F.col("pivot_sq_a").alias("aa"), F.col("pivot_sq_b").alias("bb"), own("a").alias("ma"), own("b").alias("mb"))
    wide = base.withColumn("x", F.explode("ma")).drop("ma").withColumn("y", F.explode("mb")).drop("mb")
    first, second = (F.coalesce(F.col(f"{w}.id") == F.col(f"pivot_id_{s}"), F.lit(False)) for w, s in (("x", "a"), ("y", "b")))
    kind = F.when(first & second, "pp").when(first | second, "pm").otherwise("mm")
    lo, hi = bounds(F.col("x.slope"), F.col("x.intercept"), F.col("x.resid"), F.col("y.slope"), F.col("y.intercept"), F.col("y.resid"), F.col("pp"), F.col("aa"), F.col("bb"), F.col("pivot_sum_a"), F.col("pivot_sum_b"), h)
    return wide.select("tick", kind.alias("kind"), F.least("x.id", "y.id").alias("i"), F.greatest("x.id", "y.id").alias("j"), lo.alias("lo"), hi.alias("hi"))


def bounds(a: Column, a0: Column, ra: Column, b: Column, b0: Column, rb: Column, pp: Column, aa: Column, bb: Column, sa: Column, sb: Column, h: int) -> tuple[Column, Column]:
    """Least and greatest distance of two windows from their fits.

    The fitted parts differ by a z_j - b z_v + c; pp, aa, bb are products of the pivots, sa and sb their sums."""
    c = a0 - b0
    square = a * a * aa + b * b * bb - 2 * a * b * pp + c * c * h + 2 * c * (a * sa - b * sb)
    gap = F.sqrt(F.greatest(F.lit(0.0), square))
    return F.greatest(F.lit(0.0), gap - ra - rb, F.abs(ra - rb) - gap), gap + ra + rb


def verdict(radius: float, lo: Column | None = None, hi: Column | None = None) -> Column:
    lo, hi = F.col("lo") if lo is None else lo, F.col("hi") if hi is None else hi
    return F.when(hi < radius - GUARD, "accept").when(lo > radius + GUARD, "reject").otherwise("recall")


def score(x: str, y: str, by_distance: bool = False) -> Column:
    """The product of unit windows; by_distance: 1 - D^2 / 2, the same for unit windows and defined for any."""
    if by_distance:
        d = measures.euclid(x, y)
        return 1 - d * d / 2
    return measures.dot(x, y)


def with_rho(pairs: DataFrame, unit: DataFrame, by_distance: bool = False) -> DataFrame:
    """Window recall: tick, i, j and rho from the two windows themselves, by two equi-joins on (tick, id)."""
    left = unit.select("tick", F.col("series_id").alias("i"), F.col("z").alias("zi"))
    right = unit.select("tick", F.col("series_id").alias("j"), F.col("z").alias("zj"))
    return pairs.select("tick", "i", "j").join(left, ["tick", "i"]).join(right, ["tick", "j"]).select("tick", "i", "j", score("zi", "zj", by_distance).alias("rho"))
