"""Mixing sources to target weights, in DataFrame functions only.

Sizes are added up per source first (map-side, so a hot source costs one row a task); the targets come from
the per-source table alone; each document then learns its source's rate and gets floor(rate) copies plus one
more if a hash of its id, as a number in [0, 1), lies below the fraction.

Defined results: a null text has size 0 and takes part with 0; a null source is a source of its own, last in
order; repeated rows are documents of their own but draw alike; no documents give no rows; a source whose texts
are all empty has target 0 and rate 0. Other columns are passed on by `mix` and never read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD, cut, quoted, small, unused

#: Weights by a source's place in code-point order, repeating (fixed by the contract).
CYCLE = (1, 2, 3)
#: A document is repeated at most so often.
MOST = 3
#: Seeds the draws.
SEED = 1


def words(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def draw(doc_id: Column, seed: int = SEED) -> Column:
    """A number in [0, 1) that depends on the id and the seed alone; the same in any engine with md5."""
    key = F.concat_ws(":", F.lit(str(seed)), F.coalesce(doc_id.cast("string"), F.lit("")))
    return F.conv(F.substring(F.md5(key.cast("binary")), 1, 8), 16, 10).cast("double") / F.lit(4294967296.0)


def source_rates(docs: DataFrame, size: Column, cycle: tuple[int, ...] = CYCLE, most: int = MOST) -> DataFrame:
    """One row a source: source, source_size, weight, target, rate.

    Targets are min(most * size, level * weight). In ascending order of most * size / weight the stopped sources
    are a prefix; the level is what is left after them over the weights left, at the first source that it does
    not exceed. That is where giving the excess back by weight again and again ends. Windows run over the
    per-source sums only.
    """
    sums = docs.select("source", size.alias("mix_size")).groupBy("source").agg(F.sum("mix_size").cast("long").alias("source_size"))
    order = Window.orderBy(F.col("source").asc_nulls_last())
    place = (F.row_number().over(order) - 1) % len(cycle)
    weighed = sums.withColumn("weight", F.element_at(F.array(*[F.lit(float(w)) for w in cycle]), (place + 1).cast("int")))
    weighed = weighed.withColumn("cap", F.lit(float(most)) * F.col("source_size")).withColumn("turn", F.col("cap") / F.col("weight"))
    whole = Window.partitionBy()
    before = Window.orderBy("turn", F.col("source").asc_nulls_last()).rowsBetween(Window.unboundedPreceding, -1)
    level = (F.sum("source_size").over(whole) - F.coalesce(F.sum("cap").over(before), F.lit(0.0))) / (F.sum("weight").over(whole) - F.coalesce(F.sum("weight").over(before), F.lit(0.0)))
    levelled = weighed.withColumn("level", level).withColumn("level", F.min(F.when(F.col("level") <= F.col("turn"), F.struct("turn", "level"))).over(whole)["level"])
    target = F.least(F.col("cap"), F.coalesce(F.col("level") * F.col("weight"), F.col("cap")))
    return levelled.select("source", "source_size", "weight", target.alias("target")).withColumn("rate", F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0)))


#: Names of what with_copies adds: a document's size, its source's size and target, and how often the mix takes it.
ADDED = ("mix_size", "mix_source_size", "mix_target", "mix_copies")


def with_copies(docs: DataFrame, size: Column, seed: int = SEED, cycle: tuple[int, ...] = CYCLE, most: int = MOST, names: tuple[str, ...] = ADDED) -> DataFrame:
    """docs with the ADDED columns, under names that docs doesn't have. The rates are sent to every task while they are few, else joined by source."""
    own_size, source_size, target, copies = names
    source, rate = unused([*docs.columns, *names], "mix_source", "mix_rate")
    sized = docs.select(*[quoted(c) for c in docs.columns], size.alias(own_size))
    rates = cut(source_rates(docs, size, cycle, most)).select(F.col("source").alias(source), F.col("source_size").alias(source_size), F.col("target").alias(target), F.col("rate").alias(rate))
    joined = sized.join(small(rates, 100_000), F.col("source").eqNullSafe(F.col(source)), "left")
    floor = F.floor(rate)
    extra = F.when(draw(F.col("doc_id"), seed) < F.col(rate) - floor, 1).otherwise(0)
    return joined.withColumn(copies, F.least(floor + extra, F.lit(most)).cast("int")).drop(source, rate)


def mix(docs: DataFrame, seed: int = SEED, cycle: tuple[int, ...] = CYCLE, most: int = MOST) -> DataFrame:
    """The mixed corpus: each row of docs as often as the mix takes it, with its own columns."""
    columns = docs.columns
    *names, copy = unused(columns, *ADDED, "mix_copy")
    counted = with_copies(docs, words(F.col("text")), seed, cycle, most, tuple(names)).where(F.col(names[-1]) > 0)
    return counted.select(*[quoted(c) for c in columns], F.explode(F.sequence(F.lit(1), F.col(names[-1]))).alias(copy)).drop(copy)
