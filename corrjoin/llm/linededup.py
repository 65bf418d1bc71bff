"""Line dedup: later copies of maximal repeated runs of lines are deleted.

Lines get ids (64-bit hashes); a document is its sequence of line ids. A suffix array over these sequences is built
by distributed prefix doubling: round k holds the rank of each suffix by its first 2^k lines, and a sort of the pairs
(rank of a suffix, rank of the suffix 2^k lines on) gives the ranks by twice as many. Only distinct pairs are
sorted, over ranges of pairs, with the suffixes of each counted before, so a pair that a third of all suffixes
share is one row. Suffixes that are alone with their pair are settled and leave, as do those in no run that counts.

Suffixes with the same first l lines, 2^k <= l < 2^(k+1), are an interval of the array with at least that longest
common prefix. Two ranks of round k name it: that of the suffix and that of the suffix l - 2^k lines on. So no
longest common prefix is computed pair by pair, and the doubling ends with the longest run that must be told apart.

A run counts if it has at least MIN_WORDS words. From every start the interval of the shortest such run is named, and
those of its extensions while the words that they add stay below MIN_WORDS (a longer extension holds a start whose
own run counts). Of the suffixes of an interval the first in (doc_id, line) order stays; every other loses the lines
of its prefix. The union of the deleted lines over all intervals is that of all maximal repeated runs: each line of a
later copy of such a run lies in the shortest run of one of its starts, or in an extension of the last of them.

The least place of an interval is added up in each task first, so a line that a third of all documents hold costs a
row a task and interval.

Defined results: null text: no lines, stays null; empty text: one empty line, stays; repeated rows (same doc_id
and text) are one document and all treated as its first; a null doc_id comes after all ids; no documents give no
rows. Lines are separated by a line feed and compared exactly. Other columns pass through.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, IntegerType, StringType, StructField, StructType

from .common import WORD, cut, lean, map_in_arrow, slices, small, unused, utf8

MIN_WORDS = 50

#: What a round emits: an interval's name (a, b, length) at a place, or with length 0 a pair to be ranked.
ROUND = "doc_id long, row long, pos int, a long, b long, length int, shortest int, longest int"


def lengths(words: np.ndarray, least: int) -> tuple[np.ndarray, np.ndarray]:
    """For each start in a stretch of lines with so many words: lengths of the shortest and longest run to name, or 0."""
    n = len(words)
    total = np.concatenate([[0], np.cumsum(words, dtype=np.int64)])
    shortest = np.searchsorted(total, total[:-1] + least)  # the first end with enough words
    counts = shortest <= n
    last = np.searchsorted(total, total[np.minimum(shortest, n)] + least) - 1  # the last end that adds fewer than `least`
    longest = np.maximum(np.minimum(last, n), shortest)
    start = np.arange(n)
    return np.where(counts, shortest - start, 0), np.where(counts, longest - start, 0)


def stretch_ends(pos: np.ndarray) -> np.ndarray:
    """For each of ascending positions the index at which its unbroken stretch ends."""
    ends = np.append(np.flatnonzero(np.diff(pos) != 1) + 1, len(pos))
    return np.repeat(ends, np.diff(ends, prepend=0))


def spread(low: np.ndarray, high: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Row numbers and values of all integers from low to high of each row."""
    count = np.maximum(high - low + 1, 0)
    which = np.repeat(np.arange(len(low)), count)
    return which, low[which] + np.arange(len(which)) - (np.cumsum(count) - count)[which]


def round_of(pos: np.ndarray, rank: np.ndarray, shortest: np.ndarray, longest: np.ndarray, depth: int) -> tuple[np.ndarray, ...]:
    """One document's intervals of lengths from depth to 2 depth - 1, and the pairs that the next round ranks.

    Suffixes that are settled are not among pos: a run that reaches over one has no copy. A run of at least 2 depth
    lines asks for the ranks, by 2 depth lines, of all suffixes that start so many lines before its end.
    """
    at = np.arange(len(pos))
    reach = np.minimum(longest, stretch_ends(pos) - at + depth - 1)
    start, length = spread(np.maximum(shortest, np.where(shortest > 0, depth, 1)), np.where(shortest > 0, np.minimum(reach, 2 * depth - 1), 0))
    live = np.flatnonzero((reach >= 2 * depth) & (shortest > 0))
    asked = np.bincount(live, minlength=len(pos) + 1) - np.bincount(live + reach[live] - 2 * depth + 1, minlength=len(pos) + 1)
    asked = np.flatnonzero(np.cumsum(asked)[:-1] > 0)
    none = np.zeros(len(asked), np.int64)
    return tuple(
        np.concatenate(x)
        for x in ((pos[start], pos[asked]), (rank[start], rank[asked]), (rank[start + length - depth], rank[asked + depth]), (length, none), (shortest[start], shortest[asked]), (longest[start], longest[asked]))
    )


def round_batches(depth: int, least: int):
    """For mapInArrow over doc_id, row, lines (pos, rank, and words in the first round, then lengths)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lines = batch.column("lines")
            ends = lines.offsets.to_numpy() - lines.offsets[0].as_py()
            flat = lines.flatten()
            fields = {f.name: flat.field(k).to_numpy(zero_copy_only=False) for k, f in enumerate(flat.type)}
            held: list[tuple] = []
            for i, (low, high) in enumerate(zip(ends[:-1], ends[1:], strict=True)):
                order = np.argsort(fields["pos"][low:high])
                own = {k: v[low:high][order] for k, v in fields.items()}
                if "words" in own:
                    cuts = np.unique(stretch_ends(own["pos"]))
                    found = [lengths(own["words"][x:y], least) for x, y in zip([0, *cuts[:-1]], cuts, strict=True)]
                    own["shortest"], own["longest"] = (np.concatenate(x) for x in zip(*found, strict=True))
                out = round_of(own["pos"], own["rank"], own["shortest"].astype(np.int64), own["longest"].astype(np.int64), depth)
                if len(out[0]):
                    held.append((np.full(len(out[0]), i), *out))
            if held:
                which, pos, a, b, length, shortest, longest = (np.concatenate(x) for x in zip(*held, strict=True))
                taken = pa.array(which)
                narrow = [pa.array(x.astype(np.int32)) for x in (length, shortest, longest)]
                yield pa.RecordBatch.from_arrays([batch.column("doc_id").take(taken), batch.column("row").take(taken), pa.array(pos.astype(np.int32)), pa.array(a), pa.array(b), *narrow], names=[x.split()[0] for x in ROUND.split(", ")])

    return run


def running_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """a, b, n of one range of sorted pairs: the range's number and the suffixes before each pair in it."""
    part, before = TaskContext.get().partitionId(), 0
    for batch in batches:
        n = batch.column("n").to_numpy()
        sums = before + np.cumsum(n)
        yield pa.RecordBatch.from_arrays([batch.column("a"), batch.column("b"), batch.column("n"), pa.array(np.full(len(n), part, np.int32)), pa.array(sums - n)], names=["a", "b", "n", "part", "before"])
        before = int(sums[-1]) if len(n) else before


def ranked(pairs: DataFrame) -> DataFrame:
    """a, b, rank for distinct pairs a, b of n suffixes each: how many suffixes have a smaller pair."""
    spark = pairs.sparkSession
    sorted_pairs = pairs.repartitionByRange("a", "b").sortWithinPartitions("a", "b")
    counted = cut(sorted_pairs.mapInArrow(lean(running_batches), "a long, b long, n long, part int, before long"))
    offsets, total = [], 0
    for r in counted.groupBy("part").agg(F.sum("n").alias("n")).orderBy("part").collect():  # a row a range
        offsets.append((r["part"], total))
        total += r["n"]
    offsets = spark.createDataFrame(offsets, "part int, offset long")
    return counted.join(F.broadcast(offsets), "part").select("a", "b", (F.col("offset") + F.col("before")).alias("rank"))


def line_table(docs: DataFrame) -> DataFrame:
    """doc_id, row, pos, line, words of each line of distinct documents."""
    rows = docs.where("text is not null").select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("row"), F.posexplode(F.split("text", "\n", -1)).alias("pos", "content"))
    return rows.select("doc_id", "row", "pos", F.xxhash64("content").alias("line"), F.regexp_count("content", F.lit(WORD)).cast("int").alias("words"))


def intervals(lines: DataFrame, least: int) -> DataFrame:
    """a, b, length, doc_id, row, pos: names of the intervals that each suffix is in, for runs that count."""
    # A repeated row is no copy of itself: of each line in each document's place one is counted.
    place = F.struct("doc_id", "row", "pos")
    places = lines.groupBy("line").agg(F.min(place).alias("x"), F.max(place).alias("y"), F.count("*").alias("n"))
    first = ranked(places.where("x <> y").select(F.col("line").alias("a"), F.lit(0).cast("long").alias("b"), "n"))
    own = lines.join(small(first.select(F.col("a").alias("line"), "rank")), "line")
    state = own.groupBy("doc_id", "row").agg(F.collect_set(F.struct("pos", "rank", "words")).alias("lines"))
    rounds, depth = [], 1
    while True:
        found = cut(state.mapInArrow(lean(round_batches(depth, least)), ROUND))
        rounds.append(found.where("length > 0").select("a", "b", "length", "doc_id", "row", "pos"))
        pairs = found.where("length = 0")
        if pairs.isEmpty():
            break
        several = ranked(pairs.groupBy("a", "b").agg(F.count("*").alias("n")).where("n > 1"))
        kept = pairs.join(small(several), ["a", "b"])
        state = kept.groupBy("doc_id", "row").agg(F.collect_list(F.struct("pos", "rank", "shortest", "longest")).alias("lines"))
        depth *= 2
    return reduce(DataFrame.unionByName, rounds)


def deletions(docs: DataFrame, least: int = MIN_WORDS) -> DataFrame:
    """doc_id, row, spans: per document with deletions the runs (start, length) to delete."""
    named = intervals(line_table(docs), least)
    order = F.struct(F.col("doc_id").isNull().alias("z"), "doc_id", "row", "pos")
    first = cut(named.groupBy("a", "b", "length").agg(F.min(order).alias("first"), F.max(order).alias("last")).where("first <> last").select("a", "b", "length", "first"))
    later = named.join(small(first), ["a", "b", "length"]).where(order != F.col("first"))
    return later.groupBy("doc_id", "row").agg(F.collect_set(F.struct(F.col("pos").alias("start"), "length")).alias("spans"))


def clean_batches(at: str, names: tuple[str, str, str]):
    """Appends what deletion of the spans in column `at` leaves of the text, the number of lines, and the lines removed."""
    return lambda batches: cleaned(batches, at, names)


def cleaned(batches: Iterator[pa.RecordBatch], at: str, names: tuple[str, str, str]) -> Iterator[pa.RecordBatch]:
    """Only texts that lose lines are taken apart."""
    for whole in batches:
        for low, high in slices(utf8(whole.column("text"))[0]):
            batch = whole.slice(low, high - low)
            text, spans = batch.column("text"), batch.column(at)
            clean, removed = text, [[]] * len(text)
            losing = spans.is_valid().to_numpy(zero_copy_only=False)
            left = []
            for i in np.flatnonzero(losing):
                lines = text[i].as_py().split("\n")
                gone = np.zeros(len(lines) + 1, np.int64)
                for s in spans[i].as_py():
                    gone[s["start"]] += 1
                    gone[s["start"] + s["length"]] -= 1
                flags = np.cumsum(gone)[:-1] > 0
                removed[i] = np.flatnonzero(flags).astype(np.int32)
                left.append("\n".join(x for x, f in zip(lines, flags, strict=True) if not f))
            if left:
                clean = pc.replace_with_mask(text, pa.array(losing), pa.array(left, text.type))
            n_lines = pc.fill_null(pc.add(pc.count_substring(text, "\n"), 1), 0).cast(pa.int32())
            kept = [c for c in batch.schema.names if c != at]
            yield pa.RecordBatch.from_arrays([*[batch.column(c) for c in kept], clean.cast(pa.string()), n_lines, pa.array(removed, pa.list_(pa.int32()))], names=[*kept, *names])


def dedup(docs: DataFrame, least: int = MIN_WORDS, names: tuple[str, str, str] = ("clean_text", "n_lines", "removed")) -> DataFrame:
    """docs with what is left of the text, the number of its lines, and the numbers, from 0, of the lines deleted; under names that docs doesn't have."""
    doc, row, at = unused([*docs.columns, *names], "doc", "row", "spans")
    spans = deletions(docs.select("doc_id", "text"), least).select(F.col("doc_id").alias(doc), F.col("row").alias(row), F.col("spans").alias(at))
    joined = docs.join(spans, docs["doc_id"].cast("long").eqNullSafe(F.col(doc)) & (F.xxhash64(docs["text"]) == F.col(row)), "left").drop(doc, row)
    schema = StructType([*docs.schema.fields, StructField(names[0], StringType()), StructField(names[1], IntegerType()), StructField(names[2], ArrayType(IntegerType()))])
    return map_in_arrow(joined, clean_batches(at, names), schema)
