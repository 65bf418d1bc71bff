"""Series in long form, sliding windows and their statistics.

Long form: series_id, tick, value. Windows: tick, series_id, w (newest value first). Unit windows: tick,
series_id, z.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: A window whose standard deviation is at most this has no correlation with anything.
FLAT = 1e-12


def extract(df: DataFrame, key: str | Column, ts: str, value: str | Column, tick: str = "day", agg: str = "sum") -> DataFrame:
    """One value a series and tick."""
    column = F.col(value) if isinstance(value, str) else value
    by = F.col(key) if isinstance(key, str) else key
    total = {"sum": F.sum, "count": F.count, "avg": F.avg, "max": F.max, "min": F.min}[agg](column).cast("double")
    return df.groupBy(by.cast("long").alias("series_id"), F.date_trunc(tick, F.col(ts)).alias("tick")).agg(total.alias("value"))


def step(tick: str, n: int = 1) -> Column:
    return F.expr(f"interval {3 * n} month" if tick == "quarter" else f"interval {n} {tick}")


def ticks_of(long: DataFrame, tick: str = "day") -> DataFrame:
    """One row: all ticks from the first to the last, in order."""
    ends = long.agg(F.min("tick").alias("lo"), F.max("tick").alias("hi"))
    return ends.select(F.sequence("lo", "hi", step(tick)).alias("ticks"))


def densify(long: DataFrame, tick: str = "day", fill: str = "zero") -> DataFrame:
    """A row for each series and tick. Each series meets the one row of all ticks (broadcast), not other series."""
    held = long.groupBy("series_id").agg(F.map_from_entries(F.collect_list(F.struct("tick", "value"))).alias("held"))
    spread = held.join(F.broadcast(ticks_of(long, tick))).select("series_id", "held", F.explode("ticks").alias("tick"))
    value = F.try_element_at("held", F.col("tick"))
    if fill == "zero":
        return spread.select("series_id", "tick", F.coalesce(value, F.lit(0.0)).alias("value"))
    own = spread.select("series_id", "tick", value.alias("value"))
    if fill == "previous":
        past = Window.partitionBy("series_id").orderBy("tick").rowsBetween(Window.unboundedPreceding, 0)
        own = own.withColumn("value", F.last("value", ignorenulls=True).over(past))
    return own.where("value is not null")


def frame(h: int) -> Window:
    return Window.partitionBy("series_id").orderBy("tick").rowsBetween(1 - h, 0)


def sliding(long: DataFrame, h: int, at: str = "all") -> DataFrame:
    """Windows of the last h values of a dense series, at every tick that has h, or at the last tick only."""
    if at == "latest":
        last = long.agg(F.max("tick").alias("tick_now"))
        place = Window.partitionBy("series_id").orderBy(F.desc("tick"))
        newest = long.withColumn("place", F.row_number().over(place)).where(F.col("place") <= h)
        packed = newest.groupBy("series_id").agg(F.max("tick").alias("tick"), F.array_sort(F.collect_list(F.struct("place", "value")))["value"].alias("w"))
        return packed.where(F.size("w") == h).join(F.broadcast(last), F.col("tick") == F.col("tick_now")).select("tick", "series_id", "w")
    held = long.withColumn("w", F.reverse(F.collect_list("value").over(frame(h))))
    return held.where(F.size("w") == h).select("tick", "series_id", "w")


def latest_windows(long: DataFrame, h: int, tick: str = "day") -> DataFrame:
    """The last windows of a sparse series set, straight from its tuples: absent ticks count 0 and are never rows.

    Only tuples of the last h ticks are grouped; a series without any has a flat window and cannot correlate."""
    now = long.agg(F.max("tick").alias("now"))
    near = long.join(F.broadcast(now)).where(F.col("tick") > F.col("now") - step(tick, h))
    held = near.groupBy("series_id").agg(F.max("now").alias("tick"), F.map_from_entries(F.collect_list(F.struct("tick", "value"))).alias("held"))
    times = F.transform(F.sequence(F.lit(0), F.lit(h - 1)), lambda k: F.coalesce(F.try_element_at("held", F.col("tick") - F.make_interval(**{f"{tick}s": k})), F.lit(0.0)))
    return held.select("tick", "series_id", times.alias("w"))


def stats(windows: DataFrame) -> DataFrame:
    """Mean and sample standard deviation of each window."""
    n = F.size("w")
    mean = F.aggregate("w", F.lit(0.0), lambda a, x: a + x) / n
    held = windows.withColumn("mean", mean)
    square = F.aggregate("w", F.lit(0.0), lambda a, x: a + (x - F.col("mean")) * (x - F.col("mean")))
    return held.withColumn("std", F.sqrt(square / (n - 1)))


def rolling_sums(long: DataFrame, h: int) -> DataFrame:
    """Mean and deviation at each full window from running sums: what entered less what left, constant work a value."""
    past = Window.partitionBy("series_id").orderBy("tick").rowsBetween(Window.unboundedPreceding, 0)
    order = Window.partitionBy("series_id").orderBy("tick")
    run = long.withColumn("s1", F.sum("value").over(past)).withColumn("s2", F.sum(F.col("value") * F.col("value")).over(past)).withColumn("n", F.row_number().over(order))
    left = run.withColumn("p1", F.coalesce(F.lag("s1", h).over(order), F.lit(0.0))).withColumn("p2", F.coalesce(F.lag("s2", h).over(order), F.lit(0.0))).where(F.col("n") >= h)
    s1, s2 = F.col("s1") - F.col("p1"), F.col("s2") - F.col("p2")
    return left.select("series_id", "tick", (s1 / h).alias("mean"), F.sqrt(F.greatest((s2 - s1 * s1 / h) / (h - 1), F.lit(0.0))).alias("std"))


class RollingStats:
    """Sum and sum of squares of the last h values, updated as one enters and one leaves."""

    def __init__(self, h: int) -> None:
        self.h, self.values, self.s1, self.s2 = h, [], 0.0, 0.0

    def push(self, x: float) -> None:
        self.values.insert(0, x)
        self.s1 += x
        self.s2 += x * x
        if len(self.values) > self.h:
            gone = self.values.pop()
            self.s1 -= gone
            self.s2 -= gone * gone

    @property
    def full(self) -> bool:
        return len(self.values) == self.h

    def mean(self) -> float:
        return self.s1 / len(self.values)

    def std(self) -> float:
        n = len(self.values)
        return max((self.s2 - self.s1 * self.s1 / n) / (n - 1), 0.0) ** 0.5


def unit(windows: DataFrame, measure: str = "pearson") -> DataFrame:
    """tick, series_id, z: windows of length 1, centred first for pearson. Flat windows are left out.

    pearson, cosine and jaccard need no more than the window itself."""
    centre = F.aggregate("w", F.lit(0.0), lambda a, x: a + x) / F.size("w") if measure == "pearson" else F.lit(0.0)
    held = windows.withColumn("centre", centre)
    held = held.withColumn("norm", F.sqrt(F.aggregate("w", F.lit(0.0), lambda a, x: a + (x - F.col("centre")) * (x - F.col("centre")))))
    return held.where(F.col("norm") > FLAT).select("tick", "series_id", F.transform("w", lambda x: (x - F.col("centre")) / F.col("norm")).alias("z"))


def euclid_unit(windows: DataFrame, scale: float) -> DataFrame:
    """For Euclidean thresholds: less the global mean vector, over one scale for all. delta is the radius over the scale."""
    means = windows.select(F.posexplode("w")).groupBy("pos").agg(F.avg("col").alias("m")).agg(F.array_sort(F.collect_list(F.struct("pos", "m")))["m"].alias("centre"))
    return windows.join(F.broadcast(means)).select("tick", "series_id", F.zip_with("w", "centre", lambda x, c: (x - c) / scale).alias("z"))


def flat_count(windows: DataFrame) -> DataFrame:
    """How many windows take no part because they do not vary."""
    return stats(windows).agg(F.sum((F.col("std") <= FLAT).cast("long")).alias("constant_windows"))
