"""URL filters as a sort-merge range join, in DataFrame functions only.

A host is written with its labels reversed, each in hex and ended by a dot, so that a rule's host and all its
subdomains are one interval of such keys. Intervals nest or are apart. The rules are turned into segments: at
the start and at the end of every interval the stack of rules that are open from there on. Pages and segments
are then swept together in key order; each page takes the stack of the last segment at or before its key and, of
its rules whose path the page's path starts with, the longest.

Pages are dealt to `parts` sweeps by a hash of the url's row, so a hot host is spread evenly, and the segments
go to each sweep (rules are few beside pages: parts * segments rows). A sweep needs one sort and keeps one stack.

Defined results: a null url, or one without `://`, has empty host and path, matches nothing and gets the default
verdict; repeated rows are judged each; ties between rules of one length go to the smaller rule string; no rules
give the default verdict to all; no pages give no rows.
"""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: verdict, host, path (fixed by the contract).
RULES = (("block", "net", "/"), ("allow", "example.net", "/en/"), ("block", "example.com", "/de/"), ("allow", "org", "/fr/"))
#: The verdict of a url that no rule fits.
DEFAULT = "allow"

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def host(url: Column) -> Column:
    return F.coalesce(F.translate(F.regexp_extract(url, r"^[\s\S]*?://([^/?#]*)", 1), UPPER, LOWER), F.lit(""))


def path(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, r"^[\s\S]*?://[^/?#]*(/[^?#]*)?", 1), F.lit(""))


def host_key(name: Column) -> Column:
    """Labels in reverse, in hex, each ended by a dot; the empty host has the empty key."""
    labels = F.reverse(F.split(name, r"\.", -1))
    return F.when(name == "", F.lit("")).otherwise(F.concat(F.array_join(F.transform(labels, lambda x: F.hex(F.encode(x, "UTF-8"))), "."), F.lit(".")))


def rule_table(spark, rules: Iterable[tuple[str, str, str]] = RULES) -> DataFrame:
    return spark.createDataFrame([tuple(r) for r in rules], "verdict string, rule_host string, rule_path string")


def segments(rules: DataFrame) -> DataFrame:
    """key and the stack of rules open from that key on, to the next segment's key.

    A rule is open at a point if its interval holds the point. Intervals nest, so those are the rules at the
    point's own host and its ancestors: an equi-join on the host's suffixes, not a comparison of all rules.
    """
    keyed = rules.dropDuplicates().select(host_key(F.col("rule_host")).alias("own"), F.struct(F.length(F.concat("rule_host", "rule_path")).alias("long"), F.concat("rule_host", "rule_path").alias("rule"), F.col("rule_path").alias("path"), "verdict").alias("entry"))
    points = keyed.select("own").distinct()
    labels = F.size(F.split("own", r"\.")) - 1
    up = points.select("own", F.explode(F.sequence(F.lit(0), labels)).alias("n")).select("own", "n", F.concat(F.array_join(F.slice(F.split("own", r"\."), F.lit(1), F.col("n")), "."), F.when(F.col("n") > 0, ".").otherwise("")).alias("up"))
    opened = up.join(keyed.withColumnRenamed("own", "up"), "up", "left")
    # At its start the point's own rules are open as well; from its end on only those further up are.
    start = opened.groupBy("own").agg(F.collect_list("entry").alias("stack")).select(F.col("own").alias("key"), "stack")
    above = opened.groupBy("own").agg(F.collect_list(F.when(F.col("up") != F.col("own"), F.col("entry"))).alias("stack"))
    end = above.where("own != ''").select(F.concat(F.expr("substring(own, 1, length(own) - 1)"), F.lit("/")).alias("key"), "stack")
    return start.unionByName(end)


def judge(pages: DataFrame, rules: DataFrame, parts: int | None = None, default: str = DEFAULT) -> DataFrame:
    """page_id, host, path, rule, verdict for each row of pages."""
    spark = pages.sparkSession
    parts = parts or int(spark.conf.get("spark.sql.shuffle.partitions"))
    keyed = pages.select("page_id", host(F.col("url")).alias("host"), path(F.col("url")).alias("path"))
    keyed = keyed.withColumn("key", host_key(F.col("host"))).withColumn("part", F.pmod(F.xxhash64("page_id", "host", "path"), F.lit(parts)).cast("int")).withColumn("is_page", F.lit(1))
    marks = segments(rules).select("key", "stack", F.explode(F.sequence(F.lit(0), F.lit(parts - 1))).alias("part")).withColumn("is_page", F.lit(0))
    swept = keyed.unionByName(marks, allowMissingColumns=True)
    # A segment that ends one interval may start where another begins: the start's stack, the longer one, comes last.
    sweep = Window.partitionBy("part").orderBy("key", "is_page", F.size("stack")).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    found = swept.withColumn("open", F.last("stack", ignorenulls=True).over(sweep)).where("is_page = 1")
    fits = F.filter(F.coalesce("open", F.array().cast("array<struct<long:int,rule:string,path:string,verdict:string>>")), lambda r: F.startswith(F.col("path"), r["path"]))
    best = F.element_at(F.array_sort(fits, lambda a, b: F.when(a["long"] != b["long"], b["long"] - a["long"]).when(a["rule"] < b["rule"], -1).when(a["rule"] > b["rule"], 1).otherwise(0)), 1)
    won = found.withColumn("best", F.when(F.size(fits) > 0, best))
    return won.select("page_id", "host", "path", F.col("best.rule").alias("rule"), F.coalesce("best.verdict", F.lit(default)).alias("verdict"))
