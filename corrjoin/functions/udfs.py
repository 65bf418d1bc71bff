"""Functions of the methods for SQL: Arrow-batched scalars, an aggregate and table functions."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from ..operators import geometry, grouping
from ..operators.series import FLAT


def unit_window(windows: pd.Series) -> pd.Series:
    """Centred and of length 1; null for a flat window."""
    def one(w):
        x = np.asarray(w, float) - np.mean(w)
        n = np.sqrt(x @ x)
        return (x / n).tolist() if n > FLAT else None

    return windows.map(one)


def cell_vector(z: pd.Series, radius: pd.Series) -> pd.Series:
    return pd.Series([np.floor(np.asarray(v, float) / r).astype(int).tolist() for v, r in zip(z, radius, strict=True)])


def pearson(x: pd.Series, y: pd.Series) -> pd.Series:
    return pd.Series([float(np.corrcoef(a, b)[0, 1]) for a, b in zip(x, y, strict=True)])


def orthant_mask(z: pd.Series, dims: pd.Series) -> pd.Series:
    """Bit d is set where entry d is not negative."""
    return pd.Series([sum(1 << k for k, x in enumerate(v[:d]) if x >= 0) for v, d in zip(z, dims, strict=True)])


def distance_bounds(a: pd.Series, ra: pd.Series, b: pd.Series, rb: pd.Series, pp: pd.Series) -> pd.DataFrame:
    """lo, hi of the distance of two unit windows from slopes and residual norms of their fits on unit pivots of product pp."""
    gap = np.sqrt(np.maximum(a * a + b * b - 2 * a * b * pp, 0))
    return pd.DataFrame({"lo": np.maximum(np.maximum(gap - ra - rb, (ra - rb).abs() - gap), 0), "hi": gap + ra + rb})


def rolling_corr(x: pd.Series, y: pd.Series) -> float:
    return float(x.corr(y))


def group_count(z: pd.Series, radius: pd.Series) -> int:
    """How many groups greedy selection makes of the windows of a task."""
    return len(grouping.greedy(grouping.adjacency(np.stack(z.to_numpy()), float(radius.iloc[0])))) if len(z) else 0


class NeighbourCells:
    def eval(self, cell: list[int]) -> Iterator[tuple[list[int]]]:
        for c in geometry.neighbour_cells(list(cell)):
            yield (c,)


class OrthantReplicas:
    def eval(self, own: int, mask: int, dims: int) -> Iterator[tuple[int]]:
        for o in range(1 << dims):
            if (o ^ own) & ~mask & ((1 << dims) - 1) == 0:
                yield (o,)


class GreedyGroups:
    """greedy_groups(TABLE (task, series_id, z) PARTITION BY task, radius): a row for each window with its pivot."""

    def __init__(self) -> None:
        self.task, self.rows, self.radius = None, [], 0.0

    def eval(self, row, radius: float) -> None:
        self.task, self.radius = row["task"], float(radius)
        self.rows.append((row["series_id"], row["z"]))

    def terminate(self) -> Iterator[tuple[int, int, int]]:
        self.rows.sort(key=lambda r: r[0])
        if self.rows:
            for pivot, members in grouping.greedy(grouping.adjacency(np.array([z for _, z in self.rows], float), self.radius)):
                for m in (pivot, *members):
                    yield self.task, self.rows[pivot][0], self.rows[m][0]


def register(spark: SparkSession) -> None:
    spark.udf.register("unit_window", F.pandas_udf(unit_window, "array<double>"))
    spark.udf.register("cell_vector", F.pandas_udf(cell_vector, "array<int>"))
    spark.udf.register("orthant_mask", F.pandas_udf(orthant_mask, "int"))
    spark.udf.register("distance_bounds", F.pandas_udf(distance_bounds, "lo double, hi double"))
    spark.udf.register("pearson_of", F.pandas_udf(pearson, "double"))
    spark.udf.register("rolling_corr", F.pandas_udf(rolling_corr, "double"))
    spark.udf.register("group_count", F.pandas_udf(group_count, "int"))
    spark.udtf.register("neighbour_cells", F.udtf(NeighbourCells, returnType="cell array<int>"))
    spark.udtf.register("greedy_groups", F.udtf(GreedyGroups, returnType="task int, pivot long, member long"))
    spark.udtf.register("orthant_replicas", F.udtf(OrthantReplicas, returnType="orthant int"))
