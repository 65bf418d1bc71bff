"""Shuffle side: local correlation graphs, pivot selection, groups of affine fits.

Each task holds the windows of few series at a tick. Its graph joins windows within the radius. Groups are a pivot
and neighbours of it; what is shipped is the pivot's window and three numbers a member: slope and intercept of its
least-squares fit on the pivot and the norm of what the fit leaves.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import measures

#: Exhaustive pivot selection is for graphs of at most so many windows.
EXACT_LIMIT = 20

MEMBER = "struct<id:bigint,slope:double,intercept:double,resid:double>"
GROUPS = f"tick timestamp_ntz, task int, gid long, pivot_id long, pivot_z array<double>, pivot_y array<double>, pivot_sum double, cell array<int>, members array<{MEMBER}>"
#: zs: the windows of a group one after the other, for checks and for the recall where groups meet; no test or bound reads them.
RECORDS = GROUPS + ", zs array<double>, kind string, i long, j long, rho double"
#: The same without the tick, whose type is the windows'.
RECORD_TYPES = {
    "task": pa.int32(), "gid": pa.int64(), "pivot_id": pa.int64(), "pivot_z": pa.list_(pa.float64()), "pivot_y": pa.list_(pa.float64()), "pivot_sum": pa.float64(), "cell": pa.list_(pa.int32()),
    "members": pa.list_(pa.struct([("id", pa.int64()), ("slope", pa.float64()), ("intercept", pa.float64()), ("resid", pa.float64())])), "zs": pa.list_(pa.float64()), "kind": pa.string(), "i": pa.int64(), "j": pa.int64(), "rho": pa.float64(),
}
#: Rows of a batch that leaves a task.
BATCH = 1 << 16


def assign_tasks(unit: DataFrame, n_tasks: int, by: str = "modulo") -> DataFrame:
    """unit with a task. projection puts windows with alike signs and leading sums together."""
    key = {
        "modulo": F.pmod(F.col("series_id"), F.lit(n_tasks)),
        "hash": F.pmod(F.xxhash64("series_id"), F.lit(n_tasks)),
    }.get(by)
    if key is None:
        lead = F.aggregate(F.slice("z", 1, F.greatest(F.floor(F.size("z") / 2), F.lit(1)).cast("int")), F.lit(0.0), lambda a, x: a + x)
        # Half sums of unit windows lie within +-sqrt(h) / 2: equal ranges of them.
        reach = F.sqrt(F.size("z").cast("double")) / 2
        key = F.least(F.greatest(F.floor((lead / reach + 1) / 2 * n_tasks), F.lit(0)), F.lit(n_tasks - 1))
    return unit.withColumn("task", key.cast("int"))


def local_edges(assigned: DataFrame, radius: float) -> DataFrame:
    """tick, task, i, j, dist of windows of one task within the radius: an equi-join on (tick, task)."""
    a = assigned.select("tick", "task", F.col("series_id").alias("i"), F.col("z").alias("zi"))
    b = assigned.select("tick", "task", F.col("series_id").alias("j"), F.col("z").alias("zj"))
    near = a.join(b, ["tick", "task"]).where("i < j").withColumn("dist", measures.euclid("zi", "zj"))
    return near.where(F.col("dist") <= radius).select("tick", "task", "i", "j", "dist")


def adjacency(z: np.ndarray, radius: float) -> np.ndarray:
    """Whether windows are within the radius; no window is its own neighbour."""
    square = (z * z).sum(axis=1)
    dist = np.sqrt(np.maximum(square[:, None] + square[None, :] - 2 * (z @ z.T), 0))
    near = dist <= radius
    np.fill_diagonal(near, False)
    return near


def links(z: np.ndarray, radius: float, cells: int = 1 << 22) -> tuple[np.ndarray, np.ndarray]:
    """The same graph as lists, in slices of a matrix that is never whole: neighbours of v are link[start[v] : start[v + 1]], in order."""
    square, edge = (z * z).sum(axis=1), 1e-9
    many, out, rows = [np.zeros(0, np.int64)], [np.zeros(0, np.int32)], max(1, cells // max(1, len(z)))
    for low in range(0, len(z), rows):
        part = slice(low, low + rows)
        apart = square[part, None] + square - 2 * (z[part] @ z.T)
        i, j = np.nonzero(apart <= radius * radius + edge)
        near = apart[i, j] <= radius * radius - edge
        # What is close to the limit is decided by differences, which both ends see alike.
        close = np.flatnonzero(~near)
        near[close] = ((z[i[close] + low] - z[j[close]]) ** 2).sum(axis=1) <= radius * radius
        near &= i + low != j
        many.append(np.bincount(i[near], minlength=len(apart)))
        out.append(j[near].astype(np.int32))
    start = np.append(0, np.cumsum(np.concatenate(many)))
    link, at = np.empty(start[-1], np.int32), 0
    for k, part in enumerate(out):  # parts go as they are copied: the list is there once
        link[at : at + len(part)] = part
        at, out[k] = at + len(part), None
    return start, link


def local_pairs_of(start: np.ndarray, link: np.ndarray, most: int = BATCH) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Each link of a graph once, as ends a < b, about so many at a time, or those of one window."""
    low = 0
    while low < len(start) - 1:
        high = max(low + 1, int(np.searchsorted(start, start[low] + most, "right")) - 1)
        a, b = np.repeat(np.arange(low, high), np.diff(start[low : high + 1])), link[start[low] : start[high]]
        yield a[a < b], b[a < b]
        low = high


def greedy(near: np.ndarray, degree: str = "remaining", candidates: str = "uncovered") -> list[tuple[int, list[int]]]:
    """(pivot, members) in the order of choice. Vertices are in the order of ids: ties go to the smallest.

    degree: neighbours still uncovered are counted, or those at the start. candidates: only uncovered vertices may
    become pivots, or all may (set-cover greedy, within ln m of the fewest)."""
    start = np.append(0, np.cumsum(near.sum(axis=1)))
    return [(pivot, [int(m) for m in members]) for pivot, members in greedy_links(start, np.nonzero(near)[1], degree, candidates)]


def greedy_links(start: np.ndarray, link: np.ndarray, degree: str = "remaining", candidates: str = "uncovered") -> Iterator[tuple[int, np.ndarray]]:
    """greedy() on a graph as links() gives it."""
    initial = np.diff(start)
    left, remaining = np.ones(len(initial), bool), initial.copy()
    while left.any():
        if not (remaining * left).any() and (candidates != "all" or not remaining.any()):
            # Nothing uncovered has an uncovered neighbour: each is a group of its own.
            rest = np.flatnonzero(left)
            if degree == "initial" and candidates != "all":
                rest = rest[np.argsort(-initial[rest], kind="stable")]
            yield from ((int(v), rest[:0]) for v in rest)
            return
        if candidates == "all":
            pivot = int((remaining + left).argmax())
        else:
            pivot = int(np.where(left, remaining if degree == "remaining" else initial, -1).argmax())
        around = link[start[pivot] : start[pivot + 1]]
        members = around[left[around]]
        covered = np.append(members, pivot) if left[pivot] else members
        left[covered] = False
        for v in covered:  # each window is covered once: every link is seen once in all
            remaining[link[start[v] : start[v + 1]]] -= 1
        yield pivot, members


def fewest_pivots(near: np.ndarray, limit: int = EXACT_LIMIT) -> int:
    """The size of a least dominating set, by trying sets of growing size."""
    from itertools import combinations

    n = len(near)
    if n > limit:
        raise ValueError(f"{n} windows; exhaustive selection takes at most {limit}")
    cover = [sum(1 << int(j) for j in np.flatnonzero(near[i])) | 1 << i for i in range(n)]
    full = (1 << n) - 1
    for size in range(n + 1):
        for chosen in combinations(range(n), size):
            got = 0
            for i in chosen:
                got |= cover[i]
            if got == full:
                return size
    return n


def fit(member: np.ndarray, pivot: np.ndarray) -> tuple[float, float, float]:
    """slope, intercept and residual norm of member on (pivot, 1)."""
    mp, mm = pivot.mean(), member.mean()
    dp, dm = pivot - mp, member - mm
    var = float(dp @ dp)
    slope = float(dp @ dm) / var if var > 0 else 0.0
    left = dm - slope * dp
    return slope, float(mm - slope * mp), float(np.sqrt(max(left @ left, 0.0)))


def fits(members: np.ndarray, pivot: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """fit() of each row of members."""
    mp, mm = pivot.mean(), members.mean(axis=1)
    dp, dm = pivot - mp, members - mm[:, None]
    var = float(dp @ dp)
    slope = dm @ dp / var if var > 0 else np.zeros(len(members))
    left = dm - slope[:, None] * dp
    return slope, mm - slope * mp, np.sqrt(np.maximum((left * left).sum(axis=1), 0.0))


def reconstruct(pivot: Column, slope: Column, intercept: Column) -> Column:
    return F.transform(pivot, lambda x: slope * x + intercept)


def across(i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Of windows (even ids) and their negations (the next odd ones), pairs of a window and a later one's negation; i < j."""
    return (i % 2 == 0) & (j % 2 == 1) & (j - i > 1)


def group_records(radius: float, degree: str, candidates: str, transform: np.ndarray | None, by_distance: bool = False, side: float | None = None, crossing: bool = False):
    """For applyInArrow on (tick, task): groups and the pairs that the graph already holds, in batches. side: of a cell, the radius if not given. crossing: only pairs across()."""
    side = side or radius

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = pa.Table.from_batches(list(batches)).sort_by("series_id")
        tick, task, ids = rows.column("tick")[0], rows.column("task")[0], rows.column("series_id").to_numpy()
        z = rows.column("z").combine_chunks().flatten().to_numpy().reshape(len(rows), -1)
        y = z @ transform if transform is not None else z
        start, link = links(z, radius)

        def batch(n: int, **held: pa.Array) -> pa.RecordBatch:
            held |= {"tick": pa.repeat(tick, n), "task": pa.repeat(task, n)}
            return pa.RecordBatch.from_arrays([held[k].cast(kind) if k in held else pa.nulls(n, kind) for k, kind in {"tick": tick.type, **RECORD_TYPES}.items()], names=["tick", *RECORD_TYPES])

        pivots, own, many, parts, held = [], [], [0], [], np.zeros(len(z), bool)
        for pivot, members in greedy_links(start, link, degree, candidates):
            pivots.append(pivot)
            own.append(None if held[pivot] else int(ids[pivot]))  # a pivot that another group holds is no window of this one
            held[members], held[pivot] = True, True
            many.append(len(members))
            if len(members):
                parts.append((ids[members], *fits(z[members], z[pivot]), members))
        *fitted, place = [np.concatenate(c) for c in zip(*parts, strict=True)] if parts else [np.zeros(0, np.int64), *[np.zeros(0)] * 3, np.zeros(0, np.int64)]
        offsets = np.cumsum(many)
        for low in range(0, len(pivots), BATCH):
            p = np.array(pivots[low : low + BATCH])
            ends = offsets[low : low + len(p) + 1]
            members = pa.StructArray.from_arrays([pa.array(c[ends[0] : ends[-1]]) for c in fitted], names=["id", "slope", "intercept", "resid"])
            mine = np.array([x is not None for x in own[low : low + BATCH]])
            windows = z[np.insert(place[ends[0] : ends[-1]], (ends[:-1] - ends[0])[mine], p[mine])]
            zs = pa.ListArray.from_arrays(pa.array(np.append(0, np.cumsum(np.diff(ends) + mine)) * z.shape[1], pa.int32()), pa.array(windows.reshape(-1)))
            yield batch(
                len(p), gid=pa.array(ids[p]), pivot_id=pa.array(own[low : low + BATCH], pa.int64()), pivot_z=lists(z[p]), pivot_y=lists(y[p]), pivot_sum=pa.array(z[p].sum(axis=1)),
                cell=lists(np.floor(y[p] / side).astype(np.int32)), members=pa.ListArray.from_arrays(pa.array(ends - ends[0], pa.int32()), members), zs=zs, kind=pa.repeat("group", len(p)),
            )
        for a, b in local_pairs_of(start, link):
            if crossing:
                counted = across(ids[a], ids[b])
                a, b = a[counted], b[counted]
            for at in range(0, len(a), BATCH):
                i, j = a[at : at + BATCH], b[at : at + BATCH]
                rho = 1 - ((z[i] - z[j]) ** 2).sum(axis=1) / 2 if by_distance else np.einsum("ij,ij->i", z[i], z[j])
                yield batch(len(i), kind=pa.repeat("pair", len(i)), i=pa.array(ids[i]), j=pa.array(ids[j]), rho=pa.array(rho))

    return run


def lists(rows: np.ndarray) -> pa.ListArray:
    return pa.ListArray.from_arrays(pa.array(np.arange(len(rows) + 1) * rows.shape[1], pa.int32()), pa.array(rows.reshape(-1)))


def records(assigned: DataFrame, radius: float, degree: str = "remaining", candidates: str = "uncovered", transform: np.ndarray | None = None, by_distance: bool = False, side: float | None = None, crossing: bool = False) -> DataFrame:
    """Groups (kind = group) and local pairs (kind = pair) of every (tick, task)."""
    schema = RECORDS.replace("tick timestamp_ntz", f"tick {dict(assigned.dtypes)['tick']}")
    held = assigned.select("tick", "task", F.col("series_id").cast("long").alias("series_id"), "z")
    return held.groupBy("tick", "task").applyInArrow(group_records(radius, degree, candidates, transform, by_distance, side, crossing), schema)


def even_tasks(unit: DataFrame, most: int) -> DataFrame:
    """unit with a task: at each tick even ranges of at most `most` windows, in the order of their leading sums."""
    half = F.greatest(F.floor(F.size("z") / 2), F.lit(1)).cast("int")
    lead = F.aggregate(F.slice("z", 1, half), F.lit(0.0), lambda a, x: a + x)
    wide = unit.withColumn("lead", lead).withColumn("coarse", F.floor(F.col("lead") * 64).cast("int"))
    # A window's place: how many are in coarser ranges before its own, and its place in that; no task sorts all.
    sizes = wide.groupBy("tick", "coarse").count()
    before = sizes.withColumn("before", F.sum("count").over(Window.partitionBy("tick").orderBy("coarse")) - F.col("count")).drop("count")
    own = F.row_number().over(Window.partitionBy("tick", "coarse").orderBy("lead", "series_id")) - 1
    total = sizes.groupBy("tick").agg(F.sum("count").alias("total"))
    placed = wide.withColumn("own", own).join(before, ["tick", "coarse"]).join(total, "tick")
    tasks = F.ceil(F.col("total") / most)
    return placed.withColumn("task", F.floor((F.col("before") + F.col("own")) * tasks / F.col("total")).cast("int")).select(*unit.columns, "task")


def exact_and_greedy(assigned: DataFrame, radius: float, limit: int = EXACT_LIMIT) -> DataFrame:
    """tick, task, windows, fewest, greedy, greedy_all of all tasks; fewest is null where a task is too large for exhaustive selection."""

    def run(windows: pd.DataFrame) -> pd.DataFrame:
        windows = windows.sort_values("series_id")
        near = adjacency(np.stack(windows["z"].to_numpy()), radius)
        fewest = pd.array([fewest_pivots(near, limit) if len(windows) <= limit else None], dtype="Int32")
        return pd.DataFrame({"tick": [windows["tick"].iloc[0]], "task": [int(windows["task"].iloc[0])], "windows": [len(windows)], "fewest": fewest, "greedy": [len(greedy(near))], "greedy_all": [len(greedy(near, candidates="all"))]})

    return assigned.select("tick", "task", "series_id", "z").groupBy("tick", "task").applyInPandas(run, f"tick {dict(assigned.dtypes)['tick']}, task int, windows int, fewest int, greedy int, greedy_all int")


def members_of(groups: DataFrame) -> DataFrame:
    """A row for each window of each group, the pivot with slope 1 and nothing left: tick, task, gid, id, slope, intercept, resid, is_pivot."""
    return groups.select("tick", "task", "gid", "pivot_id", F.explode(windows_of("pivot_id", "members")).alias("m")).select("tick", "task", "gid", "m.*", F.coalesce(F.col("m.id") == F.col("pivot_id"), F.lit(False)).alias("is_pivot"))


def windows_of(pivot_id: str, members: str) -> Column:
    """A group's windows: the pivot, unless another group holds it (pivot_id is null), and the members."""
    own = F.struct(F.col(pivot_id).alias("id"), F.lit(1.0).alias("slope"), F.lit(0.0).alias("intercept"), F.lit(0.0).alias("resid"))
    return F.when(F.col(pivot_id).isNull(), F.col(members)).otherwise(F.concat(F.array(own), members))
