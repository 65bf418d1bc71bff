"""The compare side in blocks: pairs of groups are tested, and their windows settled from bounds, as matrices.

The tests and bounds are those of compare.py. A group tuple goes to each orthant of its own, and there to each pair
of blocks that its block is in; a task holds two blocks of tuples and works through them in slices, so what it holds
grows with the windows of its blocks, not with their pairs. Only what is asked leaves it: pairs that no bound
rejects, counts, or checks against the windows themselves.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import grouping
from .compare import GUARD

#: Window pairs in a slice; windows of a tick up to which a block holds all, and at most in a block; pairs in a batch that leaves a task.
SLICE, FEW, MOST, BATCH = 1 << 20, 2048, 32_768, 1 << 16
#: Closer than this a bound and a distance are equal, in the checks.
EXACT = 1e-7
KINDS = ("mm", "pm", "pp")


def deal(replicas: DataFrame, windows: int) -> tuple[DataFrame, list[str]]:
    """Replicas once for each pair of blocks of their orthant, and the columns that name the pair. windows: of the largest tick."""
    cores = replicas.sparkSession.sparkContext.defaultParallelism
    sides = 1 if windows <= FEW else max(math.isqrt(2 * cores) + 1, -(-windows // MOST))
    block = F.pmod(F.xxhash64("gid"), F.lit(sides)).cast("int")
    sent = replicas.withColumn("block", block).withColumn("other", F.explode(F.sequence(F.lit(0), F.lit(sides - 1))))
    on = ["tick", "orthant", "lo", "hi"]
    sent = sent.withColumn("lo", F.least("block", "other")).withColumn("hi", F.greatest("block", "other")).drop("other")
    # Few bytes are much work here: as many partitions as said, which are not merged by their size.
    return sent.repartition(2 * cores if sides == 1 else min(200, 16 * sides * sides), *on), on


class Block:
    """Group tuples of a block and their windows as arrays, near groups close together."""

    def __init__(self, rows: pa.Table, h: int) -> None:
        column = lambda c: rows.column(c).combine_chunks()
        matrix = lambda c: np.asarray(column(c).flatten()).reshape(len(rows), -1)
        order = np.lexsort(matrix("cell").T[::-1])
        rows = rows.take(pa.array(order))
        self.size = n = len(rows)
        self.cell, pivot = matrix("cell"), matrix("pivot_z")
        self.task, self.own, self.mask = (np.asarray(column(c)).astype(np.int32) for c in ("task", "own", "mask"))
        members = column("members")
        flat, many = members.flatten(), np.asarray(members.value_lengths())
        held = np.flatnonzero(np.asarray(column("pivot_id").is_valid()))
        group = np.concatenate([held, np.repeat(np.arange(n), many)])
        by = np.argsort(group, kind="stable")
        joined = lambda own, c: np.concatenate([own, np.asarray(flat.field(c))])[by]
        self.group = group[by]
        self.id = joined(np.asarray(column("pivot_id").drop_null()), "id")
        self.is_pivot = (np.arange(len(group)) < len(held))[by]
        slope, shift = joined(np.ones(len(held)), "slope"), joined(np.zeros(len(held)), "intercept")
        self.rest = joined(np.zeros(len(held)), "resid")
        self.fitted = slope[:, None] * pivot[self.group] + shift[:, None]
        self.square = (self.fitted * self.fitted).sum(axis=1)
        self.pivot, self.pivot_square = pivot, (pivot * pivot).sum(axis=1)
        self.first = np.append(True, self.group[1:] != self.group[:-1]) if len(group) else np.zeros(0, bool)
        self.reach = np.zeros(n)
        np.maximum.at(self.reach, self.group, np.sqrt(np.maximum(0, (slope - 1) ** 2 + self.rest**2)))
        self.single = len(self.group) == n
        self.z = np.asarray(column("zs").flatten()).reshape(len(self.group), h) if "zs" in rows.column_names else None


class Tests:
    """Which groups of two blocks are compared, for a slice of the first block's windows."""

    def __init__(self, a: Block, b: Block, same: bool, orthant: int, radius: float, prune: str, skip_same_task: bool, owner: bool, by_distance: bool = False, crossing: bool = False) -> None:
        self.by_distance, self.crossing = by_distance, crossing
        self.a, self.b, self.same, self.orthant, self.radius, self.prune, self.skip, self.owner = a, b, same, orthant, radius, prune, skip_same_task, owner
        ends = [np.stack([f(x.cell, axis=0) for x in (a, b)]) for f in (np.min, np.max)]
        self.wide = np.flatnonzero(ends[1].max(axis=0).astype(np.int64) - ends[0].min(axis=0) > 3)

    def met(self, low: int, high: int) -> np.ndarray:
        """Pairs of groups low..high of the first block with all of the second."""
        a, b, part = self.a, self.b, slice(low, high)
        out = np.arange(low, high)[:, None] < np.arange(b.size) if self.same else np.ones((high - low, b.size), bool)
        if self.skip:
            out &= a.task[part, None] != b.task
        if self.owner:
            fixed_a, fixed_b = a.own[part] & ~a.mask[part], b.own & ~b.mask
            out &= (fixed_a[:, None] | (fixed_b & a.mask[part, None])) == self.orthant
        return out

    def kept(self, out: np.ndarray, low: int, high: int) -> np.ndarray:
        a, b, part = self.a, self.b, slice(low, high)
        if self.prune == "none":
            return out
        out = out.copy()
        for d in self.wide:
            out &= np.abs(a.cell[part, d, None] - b.cell[:, d]) <= 3
        if self.prune == "cells+ball":
            apart = np.sqrt(np.maximum(0, a.pivot_square[part, None] + b.pivot_square - 2 * (a.pivot[part] @ b.pivot.T)))
            out &= apart <= self.radius + GUARD + a.reach[part, None] + b.reach
        return out


def slices(a: Block, b: Block, tests: Tests):
    """For slices of a's windows: their range, the windows of b that any of them is compared with, which pairs are, and group pairs tested and kept.

    Group pairs are counted with a group's first window, for a large group is cut."""
    rows = max(1, SLICE // max(1, len(b.group)))
    for low in range(0, len(a.group), rows):
        part = slice(low, min(low + rows, len(a.group)))
        group = a.group[part]
        met = tests.met(group[0], group[-1] + 1)
        kept = tests.kept(met, group[0], group[-1] + 1)
        starts = group[a.first[part]] - group[0]
        columns = np.flatnonzero(kept.any(axis=0)[b.group])
        pairs = kept if a.single and b.single and len(columns) == len(b.group) else kept[np.ix_(group - group[0], b.group[columns])]
        yield part, columns, pairs, int(met[starts].sum()), int(kept[starts].sum())


def gaps(a: Block, b: Block, part: slice, columns: np.ndarray) -> np.ndarray:
    """Squared distances of fitted windows."""
    out = a.fitted[part] @ b.fitted[columns].T
    out *= -2
    out += a.square[part, None]
    out += b.square[columns]
    return np.maximum(out, 0, out=out)


def limits(gap: np.ndarray, ra: np.ndarray, rb: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    return np.maximum(np.maximum(0, gap - ra - rb), np.abs(ra - rb) - gap), gap + ra + rb


def kinds(a: Block, b: Block, p: np.ndarray, q: np.ndarray) -> np.ndarray:
    return a.is_pivot[p].astype(np.int64) + b.is_pivot[q]


def unrejected(a: Block, b: Block, part: slice, columns: np.ndarray, pairs: np.ndarray, radius: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Windows p of a and q of b that no bound rejects, and whether the bounds accept them."""
    square = gaps(a, b, part, columns)
    reach = a.rest[part, None] + b.rest[columns] + (radius + GUARD + 1e-12)
    p, q = np.nonzero((square <= reach * reach) & pairs)
    gap = np.sqrt(square[p, q])
    p, q = p + part.start, columns[q]
    lo, hi = limits(gap, a.rest[p], b.rest[q])
    open_ = lo <= radius + GUARD
    return p[open_], q[open_], hi[open_] < radius - GUARD


def ends(a: Block, b: Block, p: np.ndarray, q: np.ndarray) -> tuple[pa.Array, pa.Array]:
    i, j = a.id[p], b.id[q]
    return pa.array(np.minimum(i, j)), pa.array(np.maximum(i, j))


def batches_of(tick: pa.Scalar, **columns: pa.Array) -> Iterator[pa.RecordBatch]:
    n = len(next(iter(columns.values())))
    for low in range(0, n, BATCH):
        part = {k: v.slice(low, BATCH) for k, v in columns.items()}
        yield pa.RecordBatch.from_arrays([pa.repeat(tick, min(BATCH, n - low)), *part.values()], names=["tick", *part])


def open_pairs(tick: pa.Scalar, a: Block, b: Block, tests: Tests, eps: float) -> Iterator[pa.RecordBatch]:
    for part, columns, pairs, _, _ in slices(a, b, tests):
        p, q, sure = unrejected(a, b, part, columns, pairs, tests.radius)
        i, j = ends(a, b, p, q)
        yield from batches_of(tick, i=i, j=j, accepted=pa.array(sure))


def found(tick: pa.Scalar, a: Block, b: Block, tests: Tests, eps: float) -> Iterator[pa.RecordBatch]:
    """Recall where groups meet: pairs that no bound rejects and whose own windows match. Only answers leave the task."""
    square = lambda z: (z * z).sum(axis=1)
    held = (square(a.z), square(b.z)) if tests.by_distance else None
    for part, columns, pairs, _, _ in slices(a, b, tests):
        reach = a.rest[part, None] + b.rest[columns] + (tests.radius + GUARD + 1e-12)
        reach *= reach
        near = gaps(a, b, part, columns) <= reach
        near &= pairs
        if not near.any():
            continue
        product = a.z[part] @ b.z[columns].T
        if tests.by_distance:
            product -= (held[0][part, None] + held[1][columns]) / 2 - 1  # 1 - D^2 / 2
        near &= product >= eps - GUARD
        p, q = np.nonzero(near)
        p, q = p + part.start, columns[q]
        if tests.crossing:
            counted = grouping.across(np.minimum(a.id[p], b.id[q]), np.maximum(a.id[p], b.id[q]))
            p, q = p[counted], q[counted]
        for low in range(0, len(p), BATCH):
            x, y = p[low : low + BATCH], q[low : low + BATCH]
            rho = 1 - square(a.z[x] - b.z[y]) / 2 if tests.by_distance else np.einsum("ij,ij->i", a.z[x], b.z[y])
            good = rho >= eps
            i, j = ends(a, b, x[good], y[good])
            yield from batches_of(tick, i=i, j=j, rho=pa.array(rho[good]))


def counted(tick: pa.Scalar, a: Block, b: Block, tests: Tests, eps: float) -> Iterator[pa.RecordBatch]:
    seen, groups = np.zeros((3, 3), np.int64), np.zeros(2, np.int64)
    for part, columns, pairs, tested, kept in slices(a, b, tests):
        groups += (tested, kept)
        p, q, sure = unrejected(a, b, part, columns, pairs, tests.radius)
        seen[:, :2] += np.bincount(kinds(a, b, p, q) * 2 + ~sure, minlength=6).reshape(3, 2)
        # All pairs by kind: rows and columns of pivots, and the rest.
        row, pivot = pairs.sum(axis=1), a.is_pivot[part]
        held = np.count_nonzero(pairs[:, b.is_pivot[columns]], axis=1)
        two, all_ = held[pivot].sum(), row.sum()
        one = (row - held)[pivot].sum() + held[~pivot].sum()
        seen[:, 2] += (all_ - one - two, one, two)
    seen[:, 2] -= seen[:, 0] + seen[:, 1]
    rows = [("group", "tested", groups[0]), ("group", "kept", groups[1]), *[(k, v, seen[x, y]) for x, k in enumerate(KINDS) for y, v in enumerate(("accept", "recall", "reject"))]]
    rows = [r for r in rows if r[2]]
    yield from batches_of(tick, kind=pa.array([r[0] for r in rows], pa.string()), verdict=pa.array([r[1] for r in rows], pa.string()), n=pa.array([int(r[2]) for r in rows], pa.int64()))


def checked(tick: pa.Scalar, a: Block, b: Block, tests: Tests, eps: float) -> Iterator[pa.RecordBatch]:
    """By kind: bounds that a true distance is outside of, and bounds apart from one another."""
    off, loose = np.zeros(3, np.int64), np.zeros(3, np.int64)
    for part, columns, pairs, _, _ in slices(a, b, tests):
        lo, hi = limits(np.sqrt(gaps(a, b, part, columns)), a.rest[part, None], b.rest[columns])
        true = np.sqrt(np.maximum(0, 2 * (1 - a.z[part] @ b.z[columns].T)))
        for out, wrong in ((off, (lo > true + EXACT) | (hi < true - EXACT)), (loose, hi - lo > 1e-9)):
            p, q = np.nonzero(wrong & pairs)
            out += np.bincount(kinds(a, b, p + part.start, columns[q]), minlength=3)
    yield from batches_of(tick, kind=pa.array(KINDS), off=pa.array(off), loose=pa.array(loose))


def matches(tick: pa.Scalar, a: Block, b: Block, tests: Tests, eps: float) -> Iterator[pa.RecordBatch]:
    """Matches among the windows of pairs of groups that the tests leave, by the windows themselves."""
    for part, columns, pairs, _, _ in slices(a, b, tests):
        p, q = np.nonzero((a.z[part] @ b.z[columns].T >= eps - GUARD) & pairs)
        p, q = p + part.start, columns[q]
        good = np.einsum("ij,ij->i", a.z[p], b.z[q]) >= eps
        i, j = ends(a, b, p[good], q[good])
        yield from batches_of(tick, i=i, j=j)


SCHEMAS: dict[Callable, str] = {found: "i long, j long, rho double", open_pairs: "i long, j long, accepted boolean", counted: "kind string, verdict string, n long", checked: "kind string, off long, loose long", matches: "i long, j long"}


def compared(replicas: DataFrame, windows: int, what: Callable, h: int, radius: float, prune: str = "cells", skip_same_task: bool = True, owner: bool = True, eps: float = 0.0, by_distance: bool = False, crossing: bool = False) -> DataFrame:
    """What found, open_pairs, counted, checked or matches gives for each pair of blocks, with its tick."""
    dealt, on = deal(replicas, windows)
    columns = [*on, "block", "gid", "task", "own", "mask", "cell", "pivot_id", "pivot_z", "members", *(c for c in ("zs",) if c in replicas.columns)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = pa.Table.from_batches(list(batches))
        tick, orthant, lo, hi = (rows.column(c)[0] for c in on)
        sides = [rows.filter(pc.equal(rows.column("block"), side)) for side in (lo, hi)]
        if not len(sides[0]) or not len(sides[1]):
            return
        a = Block(sides[0], h)
        b = a if lo == hi else Block(sides[1], h)
        yield from what(tick, a, b, Tests(a, b, lo == hi, orthant.as_py(), radius, prune, skip_same_task, owner, by_distance, crossing), eps)

    return dealt.select(*columns).groupBy(*on).applyInArrow(run, f"tick {dict(replicas.dtypes)['tick']}, {SCHEMAS[what]}")
