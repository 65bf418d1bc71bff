"""Approximate nearest neighbours by cross-polytope hashing.

A table's hash of a unit vector is the signed axis nearest to it after a pseudo-rotation: three rounds of random
signs and a fast Hadamard transform over the next power of two of dimensions. Each of TABLES tables probes a
query's PROBES nearest signed axes. A row is a candidate of a query if it lies in a probed bucket of any table;
candidates are ranked by exact Euclidean distance on the original vectors in double precision.

The query set is walked in blocks of at most BLOCK vectors, so what is sent to the tasks is bounded. Each task
hashes its rows once a block, finds candidates with bit sets (a bit a query, a row of bits a bucket), keeps the K
nearest of each query over all it reads, and the tasks' lists meet by query. A hot bucket is spread over the
tasks as its rows are, and holds no list of its own.

With vectors that have no near neighbours (as random ones), many buckets must be probed for recall: the default
TABLES and PROBES reach 0.9 on 64 random dimensions and make about half of all rows candidates; `recall`
measures them against brute force.

A query that finds fewer than K rows, and fewer than there are, is searched again with every row as candidate.

Defined results: vectors that are null, zero, of another length than the query's or holding null or non-finite
components take no part; a query has K rows, or all other rows where they are fewer; ties go to the smaller id; repeated rows count
as candidates of their own (only rows of the query's own id are left out); query rows of one id are one query, by the
least of their vectors that take part; null ids take no part.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import cut

TABLES, PROBES, BLOCK, K, EVERY, SEED = 20, 5, 1024, 10, 100, 7
SCHEMA = "query_id long, vec_id long, distance double"


def signs(dim: int, tables: int, seed: int = SEED) -> np.ndarray:
    """tables x 3 x padded dimensions of +1 and -1."""
    padded = 1 << max(0, dim - 1).bit_length()
    return np.random.default_rng(seed).integers(0, 2, (tables, 3, padded)).astype(np.float32) * 2 - 1


def hadamard(x: np.ndarray) -> np.ndarray:
    """The fast Walsh-Hadamard transform of each row, scaled to keep lengths; overwrites x."""
    n, width = x.shape
    step = 1
    while step < width:
        v = x.reshape(n, width // (2 * step), 2, step)
        a = v[:, :, 0, :] + v[:, :, 1, :]
        v[:, :, 1, :] = v[:, :, 0, :] - v[:, :, 1, :]
        v[:, :, 0, :] = a
        step *= 2
    x /= np.sqrt(width)
    return x


def rotate(unit: np.ndarray, flips: np.ndarray) -> np.ndarray:
    x = np.zeros((len(unit), flips.shape[1]), np.float32)
    x[:, : unit.shape[1]] = unit
    for flip in flips:
        x = hadamard(x * flip)
    return x


def buckets(unit: np.ndarray, flips: np.ndarray) -> np.ndarray:
    """Per row the signed axis in each table: axis, plus the padded dimensions if its sign is negative."""
    out = np.empty((len(unit), len(flips)), np.int32)
    for t, flip in enumerate(flips):
        x = rotate(unit, flip)
        axis = np.abs(x).argmax(axis=1)
        out[:, t] = axis + (x[np.arange(len(x)), axis] < 0) * x.shape[1]
    return out


def probed(unit: np.ndarray, flips: np.ndarray, probes: int) -> np.ndarray:
    """Bits: tables x buckets x packed queries, set where the query probes the bucket."""
    width = flips.shape[2]
    bits = np.zeros((len(flips), 2 * width, len(unit)), bool)
    for t, flip in enumerate(flips):
        x = rotate(unit, flip)
        both = np.concatenate([x, -x], axis=1)
        best = np.argpartition(-both, min(probes, 2 * width) - 1, axis=1)[:, :probes]
        bits[t, best, np.arange(len(unit))[:, None]] = True
    return np.packbits(bits, axis=2)


def matrix(batch: pa.RecordBatch, dim: int) -> tuple[np.ndarray, np.ndarray]:
    """ids and vectors, in double precision, of the rows that take part."""
    vectors = batch.column("embedding")
    fits = (np.asarray(vectors.value_lengths().fill_null(-1)) == dim) & np.asarray(batch.column("vec_id").is_valid())
    rows = batch.filter(pa.array(fits))
    ids = rows.column("vec_id").to_numpy(zero_copy_only=False).astype(np.int64)
    x = rows.column("embedding").flatten().cast(pa.float64()).to_numpy(zero_copy_only=False).reshape(len(ids), dim)
    good = np.isfinite(x).all(axis=1) & (x != 0).any(axis=1)
    return ids[good], np.ascontiguousarray(x[good])


def nearest(shared, k: int, every_row: bool = False):
    """For mapInArrow over rows: each query's k nearest candidates in what a task reads."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        query_ids, queries, flips, bits = shared.value
        n = len(query_ids)
        best_d, best_id = np.full((n, k), np.inf), np.full((n, k), np.iinfo(np.int64).max)
        for batch in batches:
            all_ids, all_x = matrix(batch, queries.shape[1])
            for low in range(0, len(all_ids), 2048):
                ids, x = all_ids[low : low + 2048], all_x[low : low + 2048]
                if every_row:
                    hit = np.ones((len(ids), n), bool)
                else:
                    codes = buckets((x / np.linalg.norm(x, axis=1, keepdims=True)).astype(np.float32), flips)
                    packed = bits[0][codes[:, 0]]
                    for t in range(1, len(flips)):
                        packed |= bits[t][codes[:, t]]
                    hit = np.unpackbits(packed, axis=1, count=n).view(bool)
                hit &= ids[:, None] != query_ids[None, :]
                for q in np.flatnonzero(hit.any(axis=0)):
                    rows = np.flatnonzero(hit[:, q])
                    d = np.sqrt(((x[rows] - queries[q]) ** 2).sum(axis=1))
                    near = d <= best_d[q, -1]
                    if near.any():
                        d, own = np.concatenate([best_d[q], d[near]]), np.concatenate([best_id[q], ids[rows[near]]])
                        order = np.lexsort((own, d))[:k]
                        best_d[q], best_id[q] = d[order], own[order]
        q, r = np.nonzero(np.isfinite(best_d))
        if len(q):
            yield pa.RecordBatch.from_arrays([pa.array(query_ids[q]), pa.array(best_id[q, r]), pa.array(best_d[q, r])], names=["query_id", "vec_id", "distance"])

    return run


def query_blocks(queries: DataFrame, block: int = BLOCK) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """ids and vectors of the queries, `block` at a time and of one length each, as they come from the tasks."""
    held: dict[int, list] = {}
    for row in queries.select("vec_id", "embedding").toLocalIterator():
        vector = row["embedding"]
        if row["vec_id"] is None or vector is None or any(v is None for v in vector):
            continue
        x = np.array(vector, np.float64)
        if not len(x) or not np.isfinite(x).all() or not x.any():
            continue
        own = held.setdefault(len(x), [])
        own.append((row["vec_id"], x))
        if len(own) == block:
            yield np.array([i for i, _ in own], np.int64), np.stack([v for _, v in own])
            held[len(x)] = []
    for own in held.values():
        if own:
            yield np.array([i for i, _ in own], np.int64), np.stack([v for _, v in own])


def lists(rows: DataFrame, blocks: Iterator[tuple[np.ndarray, np.ndarray]], k: int, tables: int, probes: int, exact: bool, seed: int) -> DataFrame | None:
    """Each task's k nearest candidates of each query; None without queries."""
    spark, out = rows.sparkSession, None
    for ids, x in blocks:
        flips = signs(x.shape[1], tables, seed)
        bits = None if exact else probed((x / np.linalg.norm(x, axis=1, keepdims=True)).astype(np.float32), flips, probes)
        found = rows.mapInArrow(nearest(spark.sparkContext.broadcast((ids, x, flips, bits)), k, exact), SCHEMA)
        out = found if out is None else out.unionByName(found)
    return out


def best(found: DataFrame, k: int) -> DataFrame:
    order = Window.partitionBy("query_id").orderBy("distance", "vec_id")
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)


def count_valid(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """dim, n of the rows that take part."""
    seen: dict[int, int] = {}
    for batch in batches:
        for dim in batch.column("embedding").value_lengths().drop_null().unique().to_pylist():
            if dim:
                seen[dim] = seen.get(dim, 0) + len(matrix(batch, dim)[0])
    yield pa.RecordBatch.from_arrays([pa.array(list(seen), pa.int64()), pa.array(list(seen.values()), pa.int64())], names=["dim", "n"])


def short(found: DataFrame, rows: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    """Queries with fewer rows in found than k and than rows that take part besides one of their own."""
    sizes = rows.mapInArrow(count_valid, "dim long, n long").groupBy("dim").agg(F.sum("n").alias("n"))
    have = found.groupBy("query_id").agg(F.count("*").alias("have")).select(F.col("query_id").alias("vec_id"), "have")
    joined = queries.select("vec_id", F.size("embedding").cast("long").alias("dim")).join(F.broadcast(sizes), "dim").join(have, "vec_id", "left")
    few = joined.where(F.coalesce("have", F.lit(0)) < F.least(F.lit(k), F.col("n") - 1)).select("vec_id").distinct()
    return queries.join(few, "vec_id", "left_semi")


def one_an_id(queries: DataFrame) -> DataFrame:
    """Of the query rows that take part one for each id."""
    finite = F.forall("embedding", lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < float("inf")))
    good = queries.where(F.col("vec_id").isNotNull() & F.coalesce(finite & F.exists("embedding", lambda v: v != 0), F.lit(False)))
    return good.groupBy("vec_id").agg(F.min("embedding").alias("embedding"))


def search(rows: DataFrame, queries: DataFrame, k: int = K, tables: int = TABLES, probes: int = PROBES, block: int = BLOCK, exact: bool = False, seed: int = SEED) -> DataFrame:
    """query_id, rank, vec_id, score: the k nearest candidates of each query. exact=True makes every row a candidate."""
    spark = rows.sparkSession
    rows = rows.select(F.col("vec_id").cast("long"), F.col("embedding").cast("array<double>"))
    queries = one_an_id(queries.select(F.col("vec_id").cast("long"), F.col("embedding").cast("array<double>")))
    out = lists(rows, query_blocks(queries, block), k, tables, probes, exact, seed)
    if out is None:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    out = best(out, k)
    if not exact:
        out = cut(out)
        again = cut(short(out, rows, queries, k))
        more = lists(rows, query_blocks(again, block), k, tables, probes, True, seed)
        if more is not None:
            fewer = again.select(F.col("vec_id").alias("query_id")).distinct()
            out = out.join(fewer, "query_id", "left_anti").unionByName(best(more, k))
    return out.select("query_id", F.col("rank").cast("int"), "vec_id", F.col("distance").alias("score"))


def query_rows(rows: DataFrame, every: int = EVERY) -> DataFrame:
    return rows.where(F.col("vec_id") % every == 0)


def recall(found: DataFrame, truth: DataFrame) -> DataFrame:
    """n and recall of found's (query_id, vec_id) among truth's."""
    hit = truth.join(found.select("query_id", "vec_id").withColumn("hit", F.lit(1)), ["query_id", "vec_id"], "left")
    return hit.agg(F.count("*").alias("n"), F.avg(F.coalesce("hit", F.lit(0))).alias("recall"))
