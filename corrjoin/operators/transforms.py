"""Orthonormal bases that concentrate a window's energy; later steps work on transformed entries unchanged.

A full-length basis keeps distances. The first k columns of one make them smaller, so a truncated transform may
only rule pairs out. A random projection is neither: what it leaves must be verified."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, DoubleType, StructField, StructType

#: Numbers of a basis that are written into an expression at most.
LITERALS = 1024


def basis(kind: str, h: int, k: int | None = None, seed: int = 11) -> np.ndarray | None:
    """h x k matrix; a window's transform is window @ basis."""
    t = np.arange(h)
    if kind == "none":
        return None
    if kind == "dct":
        m = np.cos(np.pi * (t[:, None] + 0.5) * t[None, :] / h) * np.sqrt(2 / h)
        m[:, 0] /= np.sqrt(2)
    elif kind == "dft":
        # Real form: mean, then cosine and sine of each frequency, then the alternating one if h is even.
        columns = [np.full(h, 1 / np.sqrt(h))]
        for f in range(1, (h - 1) // 2 + 1):
            columns += [np.cos(2 * np.pi * f * t / h) * np.sqrt(2 / h), np.sin(2 * np.pi * f * t / h) * np.sqrt(2 / h)]
        if h % 2 == 0 and h > 1:
            columns.append(np.where(t % 2 == 0, 1.0, -1.0) / np.sqrt(h))
        m = np.stack(columns, axis=1)
    elif kind == "haar":
        n = 1 << max(0, h - 1).bit_length()
        m = np.ones((1, 1))
        while len(m) < n:
            m = np.concatenate([np.kron(m, [[1.0], [1.0]]), np.kron(np.eye(len(m)), [[1.0], [-1.0]])], axis=1)
        m = m / np.linalg.norm(m, axis=0)
        m = m[:h]  # windows are padded with zeros to a power of two: lengths are kept
    elif kind == "random_rotation":
        m = np.linalg.qr(np.random.default_rng(seed).standard_normal((h, h)))[0]
    elif kind == "random_projection":
        k = k or h
        return np.random.default_rng(seed).standard_normal((h, k)) / np.sqrt(k)
    else:
        raise ValueError(kind)
    return m[:, :k] if k else m


def times(m: np.ndarray):
    """For mapInArrow: batches with y = z @ m."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            z = batch.column("z").flatten().to_numpy().reshape(len(batch), len(m))
            y = pa.ListArray.from_arrays(pa.array(np.arange(len(batch) + 1, dtype=np.int32) * m.shape[1]), pa.array((z @ m).reshape(-1)))
            yield pa.RecordBatch.from_arrays([*batch.columns, y], names=[*batch.schema.names, "y"])

    return run


def apply(unit: DataFrame, kind: str, h: int, k: int | None = None) -> DataFrame:
    """unit with y, the transform of z. A small basis goes along as literals, in generated code; a large one as a matrix."""
    m = basis(kind, h, k)
    if m is None:
        return unit.withColumn("y", F.col("z"))
    if m.size > LITERALS:
        return unit.mapInArrow(times(m), StructType([*unit.schema.fields, StructField("y", ArrayType(DoubleType()))]))
    columns = F.array(*[F.array(*[F.lit(float(v)) for v in c]) for c in m.T])
    return unit.withColumn("y", F.transform(columns, lambda c: F.aggregate(F.zip_with("z", c, lambda a, b: a * b), F.lit(0.0), lambda s, v: s + v)))
