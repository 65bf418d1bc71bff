"""Cells, sign orthants and replicas.

A vector's cell is the floor of each entry over the radius. The space is cut by the signs of its first h' =
floor(log2 P) dimensions into orthants, one for each compare task. A group reaches at most one radius beyond its
pivot and a partner at most one more, so it has to be in the orthants across a dimension where its pivot lies within
two radii above the border or one below: cell 0 or 1 on the plus side, cell -1 on the minus side. Zero counts as plus.
"""

from __future__ import annotations

import itertools

from pyspark.sql import Column
from pyspark.sql import functions as F


def cell(z: str | Column, radius: float) -> Column:
    return F.transform(F.col(z) if isinstance(z, str) else z, lambda x: F.floor(x / F.lit(radius)).cast("int"))


def orthant_dims(parallelism: int, h: int) -> int:
    return min(parallelism.bit_length() - 1, h)


def orthant(z: str | Column, dims: int) -> Column:
    """Bit d is set where entry d is not negative."""
    z = F.col(z) if isinstance(z, str) else z
    bits = [F.when(F.element_at(z, d + 1) >= 0, 1 << d).otherwise(0) for d in range(dims)]
    return sum(bits, F.lit(0)).cast("int")


def boundary_mask(cells: str | Column, dims: int) -> Column:
    """Bit d is set where a group with this pivot cell may cross dimension d."""
    c = F.col(cells) if isinstance(cells, str) else cells
    bits = [F.when(F.element_at(c, d + 1).isin(-1, 0, 1), 1 << d).otherwise(0) for d in range(dims)]
    return sum(bits, F.lit(0)).cast("int")


def replicas(own: str | Column, mask: str | Column, dims: int) -> Column:
    """All orthants that agree with own outside the mask."""
    own, mask = (F.col(c) if isinstance(c, str) else c for c in (own, mask))
    return F.filter(F.sequence(F.lit(0), F.lit((1 << dims) - 1)), lambda o: o.bitwiseXOR(own).bitwiseAND(F.bitwise_not(mask)) == 0)


def common_orthant(own_a: Column, mask_a: Column, own_b: Column, mask_b: Column) -> Column:
    """The lowest orthant that both groups are in, if they meet at all: fixed bits of either, else 0."""
    fixed_a = own_a.bitwiseAND(F.bitwise_not(mask_a))
    fixed_b = own_b.bitwiseAND(F.bitwise_not(mask_b)).bitwiseAND(mask_a)
    return fixed_a.bitwiseOR(fixed_b)


def sign_array(own: str | Column, dims: int) -> Column:
    own = F.col(own) if isinstance(own, str) else own
    return F.transform(F.sequence(F.lit(0), F.lit(dims - 1)), lambda d: F.when(F.call_function("shiftright", own, d).bitwiseAND(F.lit(1)) == 1, 1).otherwise(-1)) if dims else F.array().cast("array<int>")


def neighbour_cells(cells: list[int], most: int = 8) -> list[list[int]]:
    """The cell and all that touch it: 3 ** h of them."""
    if len(cells) > most:
        raise ValueError(f"3 ** {len(cells)} cells; at most {most} dimensions are allowed")
    return [[c + s for c, s in zip(cells, step, strict=True)] for step in itertools.product((-1, 0, 1), repeat=len(cells))]


def neighbours(cells: str | Column, h: int, most: int = 8) -> Column:
    """The same as a column: the product of three choices a dimension, one dimension at a time."""
    if h > most:
        raise ValueError(f"3 ** {h} cells; at most {most} dimensions are allowed")
    c = F.col(cells) if isinstance(cells, str) else cells
    out = F.array(F.array().cast("array<int>"))
    for d in range(h):
        out = F.flatten(F.transform(out, _longer(F.element_at(c, d + 1))))
    return out


def _longer(entry: Column):
    return lambda head: F.array(*[F.concat(head, F.array((entry + s).cast("int"))) for s in (-1, 0, 1)])


def box(cells: list[list[int]]) -> int:
    """The longest side, in cells, of the smallest box around some cells."""
    return max(max(c) - min(c) + 1 for c in zip(*cells, strict=True))
