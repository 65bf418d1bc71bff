"""The experiments' data on the given tables, and the parameter points of the sweeps."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators import series
from ..sources.tables import table
from .engine import Plan

#: Windows that have no ticks of their own stand at this one.
STILL = "2024-01-01"

#: Thresholds and window lengths of the pruning grid, parallelism and lengths of the sensitivity sweeps.
GRID_EPS, GRID_H = (0.70, 0.75, 0.80, 0.85, 0.90, 0.95), (4, 7, 10, 14, 30)
SWEEP_P, SWEEP_H = (4, 8, 16, 32, 64), (7, 14, 30)

#: Of the peak sweep: the plan, seconds between ticks, and the most series that are tried.
PEAK = Plan(h=30, eps=0.95, parallelism=16, transform="dct", prune="cells+ball", assign="projection")
INTERVALS, MOST_SERIES = (2.0, 4.0), 6400


def user_day(spark: SparkSession, sf: str) -> DataFrame:
    return series.extract(table(spark, sf, "events"), "user_id", "ts", "value", "day", "sum")


def user_hour(spark: SparkSession, sf: str) -> DataFrame:
    return series.extract(table(spark, sf, "events"), "user_id", "ts", "value", "hour", "sum")


def user_measures(spark: SparkSession, sf: str) -> DataFrame:
    """Three series a user: sum, count and average of a day's values (a node's three counters)."""
    daily = table(spark, sf, "events").groupBy("user_id", F.date_trunc("day", "ts").alias("tick")).agg(F.sum("value").alias("s"), F.count("value").cast("double").alias("c"), F.avg("value").alias("a"))
    return daily.select("tick", F.posexplode(F.array("s", "c", "a")).alias("k", "value"), "user_id").select((F.col("user_id") * 3 + F.col("k")).cast("long").alias("series_id"), "tick", "value")


def error_hour(spark: SparkSession, sf: str) -> DataFrame:
    return series.extract(table(spark, sf, "events").where("event_type = 'error'"), "user_id", "ts", "value", "hour", "count")


def supplier_month(spark: SparkSession, sf: str) -> DataFrame:
    return series.extract(table(spark, sf, "lineitem"), "l_suppkey", "l_shipdate", "l_extendedprice", "month", "sum")


def part_quarter(spark: SparkSession, sf: str, most: int | None = None) -> DataFrame:
    rows = table(spark, sf, "lineitem")
    return series.extract(rows if most is None else rows.where(F.col("l_partkey") <= most), "l_partkey", "l_shipdate", "l_quantity", "quarter", "sum")


def nation_month(spark: SparkSession, sf: str) -> DataFrame:
    joined = table(spark, sf, "orders").join(table(spark, sf, "customer"), F.col("o_custkey") == F.col("c_custkey"))
    return series.extract(joined, "c_nationkey", "o_orderdate", "o_totalprice", "month", "sum")


def embedding_windows(spark: SparkSession, sf: str) -> DataFrame:
    rows = table(spark, sf, "embeddings").where("embedding is not null")
    return rows.select(F.lit(STILL).cast("timestamp").alias("tick"), F.col("vec_id").alias("series_id"), F.col("embedding").cast("array<double>").alias("w"))


def letter_windows(spark: SparkSession, sf: str) -> DataFrame:
    """Letter frequencies of documents: 26 counts each."""
    text = F.lower(F.coalesce("text", F.lit("")))
    counts = F.array(*[(F.length(text) - F.length(F.replace(text, F.lit(c)))).cast("double") for c in "abcdefghijklmnopqrstuvwxyz"])
    return table(spark, sf, "documents").select(F.lit(STILL).cast("timestamp").alias("tick"), F.col("doc_id").alias("series_id"), counts.alias("w"))


def uniform(key: Column) -> Column:
    """A number in [0, 1) from a string, the same in every engine with md5."""
    return F.conv(F.substring(F.md5(key.cast("binary")), 1, 8), 16, 10).cast("double") / F.lit(4294967296.0)


def planted_seeds(spark: SparkSession, sf: str, alpha: int = 20) -> int:
    """So many users that there are about as many series as users: n / alpha."""
    return max(1, -(-table(spark, sf, "events").select("user_id").distinct().count() // alpha))


def planted(spark: SparkSession, sf: str, seeds: int = 20, alpha: int = 20, amp: float = 50.0, tick: str = "day") -> DataFrame:
    """Random walks from the data and noisy copies of them: seeds are running totals of mean-centred values of a tick of
    the first users; each gives alpha series, noise times amp plus the walk times a factor of the series' own."""
    sums = series.extract(table(spark, sf, "events"), "user_id", "ts", "value", tick, "sum")
    daily = series.densify(sums, tick).where(F.col("series_id") < seeds)  # ticks come from all users
    whole = Window.partitionBy("series_id")
    walk = Window.partitionBy("series_id").orderBy("tick").rowsBetween(Window.unboundedPreceding, 0)
    seed = daily.withColumn("c", F.col("value") - F.avg("value").over(whole)).withColumn("seed", F.sum("c").over(walk)).withColumn("day", F.row_number().over(Window.partitionBy("series_id").orderBy("tick")) - 1)
    copies = seed.withColumn("copy", F.explode(F.sequence(F.lit(0), F.lit(alpha - 1)))).withColumn("id", (F.col("series_id") * alpha + F.col("copy")).cast("long"))
    beta = uniform(F.concat(F.lit("b:"), F.col("id").cast("string")))
    noise = uniform(F.concat(F.lit("g:"), F.col("id").cast("string"), F.lit(":"), F.col("day").cast("string")))
    return copies.select(F.col("id").alias("series_id"), "tick", (F.lit(amp) * noise + beta * F.col("seed")).alias("value"))


def random_walks(spark: SparkSession, n: int, ticks: int, alpha: int = 100, low: float = 0.0, high: float = 1.0, seed: int = 3) -> DataFrame:
    """The synthetic set for benches: n / alpha walks, alpha series from each, in windows of `ticks` values."""
    walks = spark.range(max(1, n // alpha) * ticks).select((F.col("id") % max(1, n // alpha)).alias("w"), F.floor(F.col("id") / max(1, n // alpha)).alias("t"), F.randn(seed).alias("step"))
    walk = walks.withColumn("value", F.sum("step").over(Window.partitionBy("w").orderBy("t").rowsBetween(Window.unboundedPreceding, 0)))
    packed = walk.groupBy("w").agg(F.array_sort(F.collect_list(F.struct("t", "value")))["value"].alias("walk"))
    each = packed.withColumn("copy", F.explode(F.sequence(F.lit(0), F.lit(alpha - 1)))).withColumn("series_id", F.col("w") * alpha + F.col("copy"))
    u = lambda k: F.pmod(F.xxhash64("series_id", k), F.lit(1 << 30)) / F.lit(float(1 << 30))
    noise = F.transform("walk", lambda x: F.lit(low) + F.lit(high - low) * F.pmod(F.xxhash64(F.col("series_id"), x), F.lit(1 << 30)) / F.lit(float(1 << 30)) + u(F.lit(-1)) * x)
    return each.select(F.lit(STILL).cast("timestamp").alias("tick"), "series_id", noise.alias("w"))


def latest_unit(long: DataFrame, h: int, tick: str = "day", measure: str = "pearson") -> DataFrame:
    return series.unit(series.latest_windows(long, h, tick), measure)
