"""Quality classifier: interpolated modified Kneser-Ney models of word and of character n-grams, trained on trusted text.

The word model (wordlm) is of order 3 and judges the order of words; its table grows with the corpus. The character
model judges how words are spelled; its table saturates. What follows is of the character model.

Trusted text: documents whose label says quality 1 and toxic 0. Counts of all n-grams up to ORDER characters of
all of it are added up in each task, then by key. Lower orders use continuation counts; each order has the three
discounts that follow from its counts of counts. The model is a table of observed n-grams with their
probabilities and of contexts with the weight they leave to the next lower order; it grows with the corpus.

Scoring joins it with the n-grams of all documents shard by shard: everything that a position needs (n-grams
that end in it and the contexts before it) holds the character before it in the same place, so the model is cut
by that character into shards of at most SHARD_ROWS entries where it can be; each shard is sent to the tasks,
merged with the sorted distinct n-grams of a batch of texts, and dropped. Sums over shards give a document's
log probability and perplexity (per character).

A document is kept unless its perplexity, per character or per word, is above MARGIN times the QUANTILE of trusted
documents' perplexities of its language (of all trusted documents, if its language has fewer than LEAST of them).

Defined results: null or empty text has no perplexity and is kept; no trusted text: no perplexities, all kept;
null lang is a language of its own; repeated rows are judged each; no documents give no rows. Code points
beyond the basic plane count as one character of their own.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import wordlm
from .common import BROADCAST_ROWS, SLICE_BYTES, cut, small

ORDER = 4
#: Entries of the model that are sent to the tasks at a time (24 bytes each).
SHARD_ROWS = 2_000_000
QUANTILE, MARGIN, LEAST = 0.99, 1.1, 20
#: Stands before a text, as often as the order needs.
START = 2
OUTSIDE = 0xFFFD


def coded(text: str) -> np.ndarray:
    """16 bits a character, after ORDER - 1 starts."""
    codes = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)
    out = np.full(len(codes) + ORDER - 1, START, np.uint64)
    out[ORDER - 1 :] = np.where(codes > 0xFFFF, OUTSIDE, codes)
    return out


def grams(codes: np.ndarray) -> np.ndarray:
    """The ORDER-gram that ends in each character of a coded text; its last n characters are the low 16 n bits."""
    n = len(codes) - ORDER + 1
    out = np.zeros(n, np.uint64)
    for k in range(ORDER):
        out = out << np.uint64(16) | codes[k : k + n]
    return out


def batches_of(texts: list[str | None]) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first, last, grams, text numbers) of texts in pieces of bounded size; long texts are pieces of their own."""
    low = 0
    while low < len(texts):
        high, size = low, 0
        while high < len(texts) and (high == low or size + len(texts[high] or "") <= SLICE_BYTES // 2):
            size += len(texts[high] or "")
            high += 1
        parts = [grams(coded(t)) if t else np.zeros(0, np.uint64) for t in texts[low:high]]
        yield low, high, np.concatenate(parts), np.repeat(np.arange(high - low), [len(p) for p in parts])
        low = high


def count_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """gram, n of what a task reads; emitted whenever the distinct ones fill the table."""
    keys, counts = np.zeros(0, np.uint64), np.zeros(0, np.int64)

    def out():
        return pa.RecordBatch.from_arrays([pa.array(keys.view(np.int64)), pa.array(counts)], names=["gram", "n"])

    for batch in batches:
        for _, _, found, _ in batches_of(batch.column("text").to_pylist()):
            new, n = np.unique(found, return_counts=True)
            both, where = np.unique(np.concatenate([keys, new]), return_inverse=True)
            sums = np.bincount(where, np.concatenate([counts, n])).astype(np.int64)
            keys, counts = both, sums
            if len(keys) > 1_000_000:
                yield out()
                keys, counts = np.zeros(0, np.uint64), np.zeros(0, np.int64)
    if len(keys):
        yield out()


def low_bits(key: Column, n: int) -> Column:
    """The last n characters of a gram."""
    return key if n == 4 else key.bitwiseAND(F.lit((1 << 16 * n) - 1).cast("long"))


def before(key: Column) -> Column:
    """A gram without its last character: its context."""
    return F.shiftrightunsigned(key, 16)


def with_probabilities(trusted: DataFrame) -> DataFrame | None:
    """The model: level, key, value, shard. Level 1 to ORDER: log probability of a gram of that length; -1 to
    1 - ORDER: log weight that a context of that length leaves to the lower order; 0: log of the uniform share."""
    counts = trusted.select("text").mapInArrow(count_batches, "gram long, n long").groupBy("gram").agg(F.sum("n").cast("long").alias("n"))
    tables = {ORDER: cut(counts.withColumnRenamed("gram", "key"))}
    if tables[ORDER].isEmpty():
        return None
    for n in range(ORDER - 1, 0, -1):
        # In how many characters' company a shorter gram is seen; grams that begin before the text, which have one company only, keep their own counts.
        longer = tables[n + 1]
        own = low_bits(F.col("key"), n)
        begins = F.shiftrightunsigned(own, 16 * (n - 1)) == START if n > 1 else F.lit(False)
        tables[n] = longer.groupBy(own.alias("key")).agg(F.sum(F.when(begins, F.col("n")).otherwise(F.lit(1))).cast("long").alias("n"))
    tables = {n: cut(t) if n < ORDER else t for n, t in tables.items()}
    out, lower = [], None
    for n in range(1, ORDER + 1):
        spread = {r["n"]: r["many"] for r in tables[n].where("n <= 4").groupBy("n").agg(F.count("*").alias("many")).collect()}
        d = discounts([spread.get(k, 0) for k in (1, 2, 3, 4)])
        cutoff = F.when(F.col("n") >= 3, d[2]).when(F.col("n") == 2, d[1]).otherwise(d[0])
        here = tables[n].withColumn("context", before(F.col("key")) if n > 1 else F.lit(0).cast("long"))
        contexts = here.groupBy("context").agg(F.sum("n").alias("total"), F.sum(cutoff).alias("held"))
        joined = here.join(contexts, "context").withColumn("own", (F.col("n") - cutoff) / F.col("total")).withColumn("weight", F.col("held") / F.col("total"))
        if n == 1:
            size = tables[1].count() + 1  # one more for what was never seen
            here = joined.withColumn("p", F.col("own") + F.col("weight") / size)
            out.append(contexts.select(F.lit(0).alias("level"), F.lit(0).cast("long").alias("key"), F.log(F.col("held") / F.col("total") / size).alias("value")))
        else:
            low = lower.select(F.col("key").alias("low"), F.col("p").alias("low_p"))
            here = joined.withColumn("low", low_bits(F.col("key"), n - 1)).join(low, "low").withColumn("p", F.col("own") + F.col("weight") * F.col("low_p"))
            out.append(contexts.select(F.lit(1 - n).alias("level"), F.col("context").alias("key"), F.log(F.col("held") / F.col("total")).alias("value")))
        lower = cut(here.select("key", "p"))
        out.append(lower.select(F.lit(n).alias("level"), "key", F.log("p").alias("value")))
    model = out[0]
    for part in out[1:]:
        model = model.unionByName(part)
    # The character before the position: second from the end in a gram, last in a context.
    last = F.when(F.col("level") >= 2, before(F.col("key"))).otherwise(F.col("key")).bitwiseAND(F.lit(0xFFFF).cast("long"))
    return cut(model.withColumn("shard", F.when(F.col("level").isin(0, 1), F.lit(-1)).otherwise(last).cast("int")))


def discounts(spread: list[int]) -> tuple[float, float, float]:
    """From how many grams are seen once, twice, three and four times; 0.5, 1, 1.5 where these are too few to tell."""
    if min(spread) == 0:
        return 0.5, 1.0, 1.5
    n1, n2, n3, n4 = spread
    y = n1 / (n1 + 2 * n2)
    return tuple(min(max(k - (k + 1) * y * b / a, 0.05), k - 0.05) for k, a, b in ((1, n1, n2), (2, n2, n3), (3, n3, n4)))


class Shard:
    """Sorted arrays of one part of the model."""

    def __init__(self, rows: pa.Table, chars: np.ndarray | None) -> None:
        level, key, value = (rows.column(c).to_numpy() for c in ("level", "key", "value"))
        self.chars, self.parts = chars, {}
        for n in range(1 - ORDER, ORDER + 1):
            here = level == n
            keys = key[here].view(np.uint64) if here.any() else np.zeros(0, np.uint64)
            order = np.argsort(keys)
            self.parts[n] = keys[order], value[here][order].astype(np.float64)

    def find(self, level: int, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        have, values = self.parts[level]
        if not len(have):
            return np.zeros(len(keys), bool), np.zeros(len(keys))
        at = np.minimum(np.searchsorted(have, keys), len(have) - 1)
        return have[at] == keys, values[at]

    def log_probability(self, found: np.ndarray) -> np.ndarray:
        """Of distinct ORDER-grams: the longest gram that was seen, after the weights of the contexts passed."""
        out, left = np.zeros(len(found)), np.arange(len(found))
        for n in range(ORDER, 0, -1):
            if not len(left):
                return out
            tail = found[left] & np.uint64((1 << 16 * n) - 1)
            seen, value = self.find(n, tail)
            out[left[seen]] += value[seen]
            left, tail = left[~seen], tail[~seen]
            if n > 1 and len(left):
                known, weight = self.find(1 - n, tail >> np.uint64(16))
                out[left[known]] += weight[known]
        out[left] += self.parts[0][1][0]
        return out


def score_batches(shared):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shard = shared.value
        for batch in batches:
            texts = batch.column("text").to_pylist()
            sums = np.zeros(len(texts))
            for low, high, found, which in batches_of(texts):
                distinct, where = np.unique(found, return_inverse=True)
                value = shard.log_probability(distinct)
                if shard.chars is not None:
                    value[~np.isin((distinct >> np.uint64(16)) & np.uint64(0xFFFF), shard.chars)] = 0.0
                sums[low:high] = np.bincount(which, value[where], high - low)
            kept = [c for c in batch.schema.names if c != "text"]
            yield pa.RecordBatch.from_arrays([*[batch.column(c) for c in kept], pa.array([len(t or "") for t in texts], pa.int64()), pa.array(sums)], names=[*kept, "n_chars", "log_p"])

    return run


def shards(model: DataFrame, most: int = SHARD_ROWS) -> Iterator[tuple[object, bool]]:
    """Broadcast parts of the model, each of at most `most` entries unless one character has more."""
    sizes = {r["shard"]: r["count"] for r in model.groupBy("shard").count().collect()}  # at most 65,536 characters
    always = sizes.pop(-1, 0)
    groups, room = [[]], most - always
    for char in sorted(sizes, key=lambda c: (-sizes[c], c)):
        if groups[-1] and sizes[char] > room:
            groups.append([])
            room = most - always
        groups[-1].append(char)
        room -= sizes[char]
    spark = model.sparkSession
    for k, own in enumerate(groups):
        rows = model if len(groups) == 1 else model.where(F.col("shard").isin(own) | (F.col("shard") == -1))
        # Positions whose character before has no entry at all belong to the first shard.
        others = np.array([c for g in groups[1:] for c in g]) if k == 0 else None
        chars = None if len(groups) == 1 else np.array(own, np.uint64) if k else np.setdiff1d(np.arange(0x10000), others).astype(np.uint64)
        yield spark.sparkContext.broadcast(Shard(rows.select("level", "key", "value").toArrow(), chars))


def score(docs: DataFrame, model: DataFrame) -> DataFrame:
    """doc_id, lang, key, n_chars, log_p for each row of docs."""
    rows = docs.select(F.col("doc_id").cast("long"), F.col("lang").cast("string"), wordlm.key().alias("key"), "text")
    parts = [rows.mapInArrow(score_batches(shared), "doc_id long, lang string, key long, n_chars long, log_p double") for shared in shards(model)]
    if len(parts) == 1:
        return parts[0]
    out = parts[0].withColumn("times", F.lit(1))
    for part in parts[1:]:
        out = out.unionByName(part.withColumn("times", F.lit(0)))
    summed = out.groupBy("doc_id", "lang", "key", "n_chars").agg(F.sum("log_p").alias("log_p"), F.sum("times").alias("times"))
    return summed.select("doc_id", "lang", "key", "n_chars", (F.col("log_p") / F.col("times")).alias("log_p"), F.explode(F.sequence(F.lit(1), F.col("times").cast("int"))).alias("copy")).drop("copy")


def trusted_ids(labels: DataFrame) -> DataFrame:
    return labels.where("quality = 1 and coalesce(toxic, 0) = 0").select("doc_id").distinct()


def thresholds(scored: DataFrame, ids: DataFrame, of: str, quantile: float, margin: float) -> DataFrame:
    """scored with {of}_limit: margin times the quantile of `of` among trusted rows of the row's language."""
    judged = scored.where(F.col(of).isNotNull()).join(ids, "doc_id", "left_semi")
    limits = judged.groupBy("lang").agg(F.percentile_approx(of, quantile, 10_000).alias("own"), F.count("*").alias("n"))
    overall = judged.agg(F.percentile_approx(of, quantile, 10_000).alias("all")).first()["all"]
    limits = limits.select(F.col("lang").alias("limit_lang"), F.when(F.col("n") >= LEAST, F.col("own")).alias("own"))
    joined = scored.join(small(limits), F.col("lang").eqNullSafe(F.col("limit_lang")), "left")
    return joined.withColumn(f"{of}_limit", F.coalesce("own", F.lit(overall)) * margin).drop("limit_lang", "own")


def classify(docs: DataFrame, labels: DataFrame, quantile: float = QUANTILE, margin: float = MARGIN) -> DataFrame:
    """doc_id, lang, n_chars, perplexity, threshold, word_perplexity, word_threshold, kept for each row of docs."""
    ids = cut(trusted_ids(labels))
    few = ids.count() <= BROADCAST_ROWS
    ids = F.broadcast(ids) if few else ids
    rows = docs.select("doc_id", "lang", "text")
    trusted = rows.join(ids, "doc_id", "left_semi")
    model = with_probabilities(trusted)
    if model is None:
        none = [F.lit(None).cast("double").alias(c) for c in ("perplexity", "threshold", "word_perplexity", "word_threshold")]
        return rows.select("doc_id", "lang", F.coalesce(F.char_length("text"), F.lit(0)).cast("long").alias("n_chars"), *none, F.lit(True).alias("kept"))
    chars = cut(score(rows, model)).withColumn("perplexity", F.when(F.col("n_chars") > 0, F.exp(-F.col("log_p") / F.col("n_chars")))).drop("log_p")
    named = rows.join(ids.withColumn("trusted", F.lit(True)), "doc_id", "left").withColumn("trusted", F.col("trusted").isNotNull())
    by_word = wordlm.WordModel(trusted, rows).score(named).select("key", F.exp(-F.col("word_log_p") / F.col("n_words")).alias("word_perplexity"))
    scored = cut(chars.join(by_word, "key", "left").drop("key"))
    for of in ("perplexity", "word_perplexity"):
        scored = thresholds(scored, ids, of, quantile, margin)
    good = [F.coalesce(F.col(of) <= F.col(f"{of}_limit"), F.lit(True)) for of in ("perplexity", "word_perplexity")]
    return scored.select("doc_id", "lang", "n_chars", "perplexity", F.col("perplexity_limit").alias("threshold"), "word_perplexity", F.col("word_perplexity_limit").alias("word_threshold"), (good[0] & good[1]).alias("kept"))
