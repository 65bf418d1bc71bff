"""Document fingerprints from prefix polynomial hashes.

For a text of code points c the prefix array is P[i] = sum over j < i of c[j] * B^j, modulo a prime, so the hash
of any span is (P[j] - P[i]) * B^(-i): one array answers every span equality, and the longest common extension
of two places is found by binary search on span lengths. Two primes below 2^31 give 60 bits.

A fingerprint is the text's length and whole hash, then the least span hash of SPAN code points in each of BINS
ranges of a second scrambling (one-permutation sketch, 16 bits a bin). Likeness of two fingerprints is the
fraction of equal bins among those that either has: an estimate of how many of their spans they share.

Next documents: ids are dealt to ranges by approximate quantiles; the first row of each range also goes to the
range before it (of the first range, to the last), so each task walks its sorted rows and always has the next
text. Null ids come last. Rows of one id are ordered by a hash of their text.

Defined results: null text is empty: length 0, its own fingerprint; two empty texts have likeness 1, an empty and
another 0; a single document is its own next; repeated rows follow each other; no documents give no rows.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import mix64

#: Moduli and bases.
PRIMES, BASES = (2147483647, 2147483629), (1000003, 69069)
SPAN, BINS = 12, 64
EMPTY = 0xFFFF

_powers: dict[tuple[int, bool], np.ndarray] = {}


def powers(which: int, n: int, inverse: bool = False) -> np.ndarray:
    """B^0 .. B^(n-1) modulo the prime, or of 1/B."""
    have = _powers.get((which, inverse), np.ones(1, np.uint64))
    p = PRIMES[which]
    base = pow(BASES[which], -1, p) if inverse else BASES[which]
    while len(have) < n:
        have = np.concatenate([have, have * np.uint64(pow(base, len(have), p)) % np.uint64(p)])
        _powers[which, inverse] = have
    return have[:n]


class Prefixes:
    """Prefix arrays of one text."""

    def __init__(self, codes: np.ndarray) -> None:
        self.codes, self.n = codes, len(codes)
        self.sums = []
        for k, p in enumerate(PRIMES):
            terms = (codes.astype(np.uint64) + np.uint64(1)) * powers(k, self.n) % np.uint64(p)
            # Sums of up to 2^33 terms below 2^31 fit in 64 bits.
            self.sums.append(np.concatenate([np.zeros(1, np.uint64), np.cumsum(terms)]) % np.uint64(p))

    @classmethod
    def of(cls, text: str) -> Prefixes:
        return cls(code_points(text))

    def span(self, start: int, end: int) -> int:
        """Hash of text[start:end], the same wherever the span stands."""
        h = [(int(s[end]) - int(s[start])) * pow(BASES[k], -start, PRIMES[k]) % PRIMES[k] for k, s in enumerate(self.sums)]
        return h[0] << 31 | h[1]

    def spans(self, width: int, low: int = 0, high: int | None = None) -> np.ndarray:
        """Hashes of all spans of a width that start in [low, high)."""
        high = self.n - width + 1 if high is None else high
        if high <= low:
            return np.zeros(0, np.uint64)
        out = []
        for k, s in enumerate(self.sums):
            p = np.uint64(PRIMES[k])
            out.append((s[low + width : high + width] + p - s[low:high]) % p * powers(k, high, True)[low:] % p)
        return out[0] << np.uint64(31) | out[1]


def longest_common_extension(a: Prefixes, i: int, b: Prefixes, j: int) -> int:
    """Code points that a from i and b from j have in common, by binary search over span hashes."""
    low, high = 0, min(a.n - i, b.n - j)
    while low < high:
        mid = (low + high + 1) // 2
        if a.span(i, i + mid) == b.span(j, j + mid):
            low = mid
        else:
            high = mid - 1
    return low


def span_equal(a: Prefixes, i: int, b: Prefixes, j: int, n: int) -> bool:
    return i + n <= a.n and j + n <= b.n and a.span(i, i + n) == b.span(j, j + n)


def code_points(text: str) -> np.ndarray:
    return np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)


def bins_of(hashes: np.ndarray) -> np.ndarray:
    """16 bits of the least scrambled hash of each bin; EMPTY where a bin has none."""
    none = np.iinfo(np.uint64).max
    least = np.full(BINS, none, np.uint64)
    x = mix64(hashes)
    np.minimum.at(least, (x >> np.uint64(58)).astype(np.intp), x)
    out = np.minimum(least & np.uint64(0xFFFF), np.uint64(EMPTY - 1)).astype(np.uint16)
    out[least == none] = EMPTY
    return out


def sketch(hashes: np.ndarray, n: int, whole: int) -> str:
    return f"{n:x}.{whole:016x}.{bins_of(hashes).astype('>u2').tobytes().hex()}"


def fingerprint(text: str) -> str:
    return sketch_of(Prefixes.of(text))


def sketch_of(p: Prefixes) -> str:
    width = min(SPAN, p.n)
    return sketch(p.spans(width) if width else np.zeros(0, np.uint64), p.n, p.span(0, p.n))


def likeness(a: str, b: str) -> float:
    if a == b:
        return 1.0
    x, y = (np.frombuffer(bytes.fromhex(s.rsplit(".", 1)[1]), ">u2") for s in (a, b))
    some = (x != EMPTY) | (y != EMPTY)
    return float((x[some] == y[some]).mean()) if some.any() else 0.0


def edited(text: str, following: str) -> str:
    """The last quarter of text, in whole code points, gives way to as many from the start of the next text."""
    gone = len(text) // 4
    return text[: len(text) - gone] + following[:gone]


class Row:
    __slots__ = ("doc", "own", "print", "prefixes", "text")

    def __init__(self, doc, text: str, own: bool) -> None:
        self.doc, self.text, self.own = doc, text, own
        self.prefixes = Prefixes.of(text)
        self.print = sketch_of(self.prefixes)


def walk(row: Row, following: Row) -> tuple:
    """The result for row, given the next document."""
    text = edited(row.text, following.text)
    kept = len(row.text) - len(row.text) // 4
    if text == row.text:
        changed, common = row.print, row.prefixes.n
    else:
        other = Prefixes(np.concatenate([row.prefixes.codes[:kept], following.prefixes.codes[: len(row.text) // 4]]))
        changed = sketch_of(other)
        common = longest_common_extension(row.prefixes, 0, other, 0)
    return row.doc, row.prefixes.n, hashlib.sha256(text.encode()).hexdigest(), row.print, changed, likeness(row.print, changed), likeness(row.print, following.print), common


SCHEMA = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double, common_prefix long"


def walk_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows sorted by range and order; a row with own = false only serves the one before it."""
    names = [x.split()[0] for x in SCHEMA.split(", ")]
    last, last_range, out = None, None, []

    def flush():
        cols = list(zip(*out, strict=True))
        kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64(), pa.int64()]
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names=names)

    for batch in batches:
        for doc, text, own, which in zip(batch.column("doc_id").to_pylist(), batch.column("text"), batch.column("own").to_pylist(), batch.column("range").to_pylist(), strict=True):
            row = Row(doc, text.as_py() or "", own)
            if last is not None and last_range == which and last.own:
                out.append(walk(last, row))
            last, last_range = row, which
            if len(out) >= 2048:
                yield flush()
                out = []
    if out:
        yield flush()


def in_ranges(docs: DataFrame, ranges: int) -> DataFrame:
    """range, at, own, doc_id, text: each row in its range, and the first rows of ranges once more in the range before.

    Ranges are cut between ids, so rows of one id, and those without an id, stay in one range.
    """
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    ids = docs.select(F.col("doc_id").cast("long").alias("doc_id"))
    cuts = ids.where("doc_id is not null").select(F.percentile_approx("doc_id", [i / ranges for i in range(1, ranges)], 10_000)).first()[0] if ranges > 1 else []
    cuts = sorted(set(cuts or []))
    place = F.size(F.filter(F.array(*[F.lit(c) for c in cuts]).cast("array<bigint>"), lambda c: c <= F.col("doc_id"))) if cuts else F.lit(0)
    place = F.when(F.col("doc_id").isNull(), len(cuts)).otherwise(place).cast("int")
    dealt = rows.withColumn("range", place)
    # The least row of each range that has any; ranges are few and each gives one id and hash.
    least = ids.withColumn("range", place).groupBy("range").agg(F.min("doc_id").alias("first")).orderBy("range").collect()
    if not least:
        return dealt.withColumn("own", F.lit(True))
    wanted = [(r["range"], r["first"], least[k - 1]["range"]) for k, r in enumerate(least)]
    firsts = docs.sparkSession.createDataFrame(wanted, "range int, first long, before int")
    ahead = dealt.join(F.broadcast(firsts), (dealt["range"] == firsts["range"]) & dealt["doc_id"].eqNullSafe(firsts["first"]), "inner")
    ahead = ahead.groupBy("before").agg(F.min(F.struct(F.xxhash64("text").alias("at"), "doc_id", "text")).alias("row"))
    ahead = ahead.select("row.doc_id", "row.text", F.col("before").alias("range"), F.lit(False).alias("own"))
    return dealt.withColumn("own", F.lit(True)).unionByName(ahead)


def fingerprint_corpus(docs: DataFrame, ranges: int | None = None) -> DataFrame:
    """One row a document, as SCHEMA."""
    spark = docs.sparkSession
    ranges = ranges or int(spark.conf.get("spark.sql.shuffle.partitions"))
    dealt = in_ranges(docs, ranges)
    ordered = dealt.repartitionById(ranges, F.col("range")).sortWithinPartitions("range", F.desc("own"), F.col("doc_id").asc_nulls_last(), F.xxhash64("text"))
    return ordered.select("doc_id", "text", "own", "range").mapInArrow(walk_batches, SCHEMA)
