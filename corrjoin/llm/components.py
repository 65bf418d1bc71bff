"""Connected components of an edge table, without collecting it."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, drop


def components(links: DataFrame) -> DataFrame:
    """id, component (the least id reachable) for every id in links(a, b).

    Rounds of two star steps: every id hooks its larger neighbours to the least of its neighbours and itself, then
    its smaller ones. Edges become stars around the least ids in a logarithmic number of rounds in practice. An
    id's neighbours are only ever reduced to their minimum, which is added up before the shuffle.
    """
    edges = cut(links.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct())
    while not stars(edges):
        step = cut(star(star(both_ways(edges), larger=True), larger=False).distinct())
        drop(edges)
        edges = step
    return edges.select(F.col("a").alias("id"), F.col("b").alias("component")).unionByName(edges.select(F.col("b").alias("id"), F.col("b").alias("component")).distinct())


def stars(edges: DataFrame) -> bool:
    """Whether each id hangs on one smaller id that hangs on none."""
    hangs = edges.groupBy("a").agg(F.min("b").alias("b"), F.max("b").alias("high"))
    if not hangs.where("b <> high").isEmpty():
        return False
    return edges.select(F.col("b").alias("a")).join(edges.select("a"), "a", "left_semi").isEmpty()


def both_ways(edges: DataFrame) -> DataFrame:
    return edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))


def star(edges: DataFrame, larger: bool) -> DataFrame:
    """larger: for each id a, its larger neighbours hook to the least of a and its neighbours. Otherwise (edges
    point from larger to smaller): its smaller neighbours and itself do."""
    least = edges.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("at"), F.least("a", "m").alias("m"))
    joined = edges.join(least, edges["a"] == least["at"])
    if larger:
        return joined.where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b")
    hooked = joined.where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
    return hooked.unionByName(least.select(F.col("at").alias("a"), F.col("m").alias("b"))).where("a <> b")
