"""Near-duplicate documents by MinHash.

A document's set holds the 64-bit hashes of its distinct five-word shingles. One-permutation hashing keeps the
least hash of each of BINS ranges; an empty bin takes the value of a filled one, chosen by a hash of the bin and
the attempt until a filled one is met (optimal densification). BANDS bands of bins give bucket keys.

Documents with the same set are one class from the start (its fingerprint is grouped, so a group of copies costs a
row a task). The least id of a bucket of classes is its centre. Each class is first compared with the centre that
most of its buckets have and with its least centre only: two candidate edges a class, however large buckets are.
Edges whose sketches agree in LEAST_ALIKE bins are confirmed on full sets; links give components.

What these stars may have missed is a link between classes of one bucket in different components. Pairs of a bucket
are not listed for that: a group of documents that are alike, but not alike enough, would leave all of its pairs.
Instead the classes in such buckets are met by their rare shingles. With shingles in order of the number of these
classes that hold them, rarest first, two linked sets share one among the first n / 7 + 1 of the smaller set and the
first n / 4 + 1 of the larger, for otherwise too few are left to share; shingles that one class alone holds take the
first places and meet nothing. So documents of one template, whose own words are the rare ones, do not meet at all.
Shingles with the same holders, as those of a passage, count as one. Holders first meet as stars, CENTRES times: the
centre is the one with the fewest shingles before the shared ones, of those that no centre is tied with yet, so of a
group of edited copies most become one component by as many pairs as there are classes, whichever copies the first
centres were. What still meets in different components after that, with enough left to share, is confirmed on full sets too; a pair that meets at several holders, as copies do whose
common shingles each miss in a few, is taken at the first: each class knows the LAST holders before.

Full sets are compared in ranges of the hash of some RANGE shingles, so a row is short however long a document is.

Defined results: null text, or text without words, has an empty set and is linked with nothing; with fewer than
five words the whole sequence is the one shingle; ties and repeated rows: rows of one doc_id are one node, linked
by any of their texts, each row reported with its own n_shingles; a null doc_id has a null component and is kept;
no documents give no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import BROADCAST_ROWS, cut, drop, lean, mix64, slices, utf8
from .components import components

WORDS, BINS, BANDS = 5, 128, 32
ROWS = BINS // BANDS
#: Links: SHARE * union <= 100 * intersection.
SHARE = 75
#: Of BINS; a pair at similarity 0.75 agrees in fewer with a chance below one in a million.
LEAST_ALIKE = 70
#: Rounds in which holders of the same rare shingles meet as stars before they meet as pairs.
CENTRES = 3
#: Earlier holders that a class brings along; a pair that shares one has met there already.
LAST = 32
#: Shingles of a set, about, that a row holds where full sets are compared.
RANGE = 512
#: Bytes of one long text whose words are hashed at a time.
WINDOW = 4_000_000

_SEPARATOR = np.zeros(256, bool)
_SEPARATOR[[0x20, *range(0x09, 0x0E)]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_BYTES = mix64(np.arange(1, 257, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))
_ODD = 0xD6E8FEB86659FD93
_JUMPS = (mix64(np.arange(1, 4096 * BINS + 1, dtype=np.uint64)) % np.uint64(BINS)).astype(np.int64).reshape(4096, BINS)

#: A bin's number stands above 16 bits of its value, so equal bins of two sketches are their intersection.
_PLACES = (np.arange(BINS) << 16).astype(np.int32)

_odd_powers = np.ones(1, np.uint64)


def odd_powers(n: int) -> np.ndarray:
    global _odd_powers
    with np.errstate(over="ignore"):
        while len(_odd_powers) < n:
            _odd_powers = np.concatenate([_odd_powers, _odd_powers * np.uint64(pow(_ODD, len(_odd_powers), 1 << 64))])
    return _odd_powers[:n]


def word_hashes(at: np.ndarray, data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hash of each word of some texts, and where each text's words begin (one more than texts)."""
    if len(at) != 2 or at[1] - at[0] <= WINDOW:
        return hashes_of_words(at, data)
    # A long text of its own: in windows that end before a separator.
    parts, low = [], int(at[0])
    while low < at[1]:
        high = min(low + WINDOW, int(at[1]))
        while high < at[1] and not (ends := np.flatnonzero(_SEPARATOR[data[max(low + 1, high - WINDOW) : high + 1]])).size:
            high = min(high + WINDOW, int(at[1]))
        if high < at[1]:
            high = max(low + 1, high - WINDOW) + int(ends[-1])
        parts.append(hashes_of_words(np.array([low, high]), data)[0])
        low = high
    return np.concatenate(parts), np.array([0, sum(map(len, parts))], np.int64)


def hashes_of_words(at: np.ndarray, data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    text = _LOWER[data[at[0] : at[-1]]]
    at = at - at[0]
    gap = _SEPARATOR[text]
    begins = ~gap
    begins[1:] &= gap[:-1]
    inner = at[(at > 0) & (at < len(text))]
    begins[inner] = ~gap[inner]
    starts = np.flatnonzero(begins)
    if not len(starts):
        return np.zeros(0, np.uint64), np.zeros(len(at), np.int64)
    # A word is a run from its start to the next separator or text; what follows it up to the next start is 0.
    place = np.arange(len(text)) - np.repeat(starts, np.diff(np.append(starts, len(text)))) if starts[0] == 0 else np.concatenate([np.zeros(starts[0], np.int64), np.arange(starts[0], len(text)) - np.repeat(starts, np.diff(np.append(starts, len(text))))])
    values = np.where(gap, np.uint64(0), _BYTES[text] * odd_powers(int(place.max()) + 1)[place])
    return mix64(np.add.reduceat(values, starts)), np.searchsorted(starts, at).astype(np.int64)


def shingle_sets(at: np.ndarray, data: np.ndarray) -> Iterator[np.ndarray]:
    """The sorted distinct shingle hashes of each text."""
    with np.errstate(over="ignore"):
        words, begin = word_hashes(at, data)
        n = len(words)
        if n >= WORDS:
            rolled = words[: n - WORDS + 1].copy()
            for k in range(1, WORDS):
                rolled = mix64(rolled * np.uint64(_ODD) + words[k : n - WORDS + 1 + k] + np.uint64(k))
        for low, high in zip(begin[:-1], begin[1:], strict=True):
            if high - low >= WORDS:
                yield np.unique(rolled[low : high - WORDS + 1])
            elif high > low:
                whole = words[low : low + 1]
                for k in range(1, high - low):
                    whole = mix64(whole * np.uint64(_ODD) + words[low + k : low + k + 1] + np.uint64(k))
                yield mix64(whole + np.uint64(high - low))
            else:
                yield np.zeros(0, np.uint64)


def mark(shingles: np.ndarray) -> int:
    """A hash of a whole set."""
    return int(mix64(shingles).sum().view(np.int64)) if len(shingles) else 0


def signature(shingles: np.ndarray) -> np.ndarray:
    """One value a bin of a non-empty sorted set."""
    which = (shingles >> np.uint64(57)).astype(np.int64)
    first = np.flatnonzero(np.diff(which, prepend=-1))
    out, filled = np.zeros(BINS, np.uint64), np.zeros(BINS, bool)
    out[which[first]] = shingles[first]
    filled[which[first]] = True
    empty = np.flatnonzero(~filled)
    for jump in _JUMPS:
        if not len(empty):
            return out
        source = jump[empty]
        hit = filled[source]
        out[empty[hit]] = out[source[hit]]
        empty = empty[~hit]
    out[empty] = shingles[0]
    return out


def bands(sig: np.ndarray) -> np.ndarray:
    with np.errstate(over="ignore"):
        rows = sig.reshape(BANDS, ROWS)
        key = np.arange(1, BANDS + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)
        for k in range(ROWS):
            key = mix64(key * np.uint64(_ODD) + rows[:, k])
        return key


SKETCHES = "doc_id long, n_shingles long, set_a long, set_b long, bands array<long>, alike array<int>"


def sketch_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        at, data = utf8(batch.column("text"))
        for low, high in slices(at):
            sizes, a, b, keys, alike = [], [], [], [], []
            with np.errstate(over="ignore"):
                for s in shingle_sets(at[low : high + 1], data):
                    sizes.append(len(s))
                    a.append(mark(s))
                    b.append(int(mix64(s ^ np.uint64(0x5851F42D4C957F2D)).sum().view(np.int64)) if len(s) else 0)
                    sig = signature(s) if len(s) else None
                    keys.append(bands(sig).view(np.int64) if len(s) else None)
                    alike.append((_PLACES | (sig & np.uint64(0xFFFF)).astype(np.int32)) if len(s) else None)
            arrays = [batch.column("doc_id").slice(low, high - low), pa.array(sizes, pa.int64()), pa.array(a, pa.int64()), pa.array(b, pa.int64()), pa.array(keys, pa.list_(pa.int64())), pa.array(alike, pa.list_(pa.int32()))]
            yield pa.RecordBatch.from_arrays(arrays, names=[x.split()[0] for x in SKETCHES.split(", ")])


def range_bits(n: int) -> int:
    """Bits of the range of a shingle in a set of n: ranges hold RANGE shingles at most, about."""
    return max(0, -(-n // RANGE) - 1).bit_length()


def set_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """id, mark, n, bits, part, shingles: full sets in ranges, as fine as the set's own size and that of a larger mate ask for."""
    for batch in batches:
        at, data = utf8(batch.column("text"))
        ids = batch.column("doc_id").to_numpy(zero_copy_only=False)
        for low, high in slices(at, 500_000):
            rows: list[tuple] = []
            with np.errstate(over="ignore"):
                for i, s in enumerate(shingle_sets(at[low : high + 1], data), low):
                    own = mark(s)
                    for bits in {range_bits(len(s)), range_bits(len(s) * 100 // SHARE)} if len(s) else ():
                        which = (s >> np.uint64(64 - bits)).astype(np.int64) if bits else np.zeros(len(s), np.int64)
                        first = np.flatnonzero(np.diff(which, prepend=-1))
                        rows += [(ids[i], own, len(s), bits, int(which[x]), s[x:y].view(np.int64)) for x, y in zip(first, np.append(first[1:], len(s)), strict=True)]
            if rows:
                columns = list(zip(*rows, strict=True))
                kinds = [pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.list_(pa.int64())]
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], names=["id", "mark", "n", "bits", "part", "shingles"])


def shingle_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """id, mark, n, shingle: a row a shingle."""
    for batch in batches:
        at, data = utf8(batch.column("text"))
        ids = batch.column("doc_id").to_numpy(zero_copy_only=False)
        for low, high in slices(at, 500_000):
            with np.errstate(over="ignore"):
                sets = list(shingle_sets(at[low : high + 1], data))
                marks = np.array([mark(s) for s in sets], np.int64)
            n = np.array([len(s) for s in sets], np.int64)
            if n.sum():
                yield pa.RecordBatch.from_arrays([pa.array(np.repeat(ids[low:high].astype(np.int64), n)), pa.array(np.repeat(marks, n)), pa.array(np.repeat(n, n)), pa.array(np.concatenate(sets).view(np.int64))], names=["id", "mark", "n", "shingle"])


def by_id(df: DataFrame, ids: DataFrame, n_ids: int) -> DataFrame:
    """Rows of df whose doc_id is in ids(id); ids are sent to the tasks while they are few."""
    return df.join(F.broadcast(ids) if n_ids <= BROADCAST_ROWS else ids, df["doc_id"] == ids["id"], "left_semi")


def alike(x: str, y: str) -> Column:
    return F.size(F.array_intersect(x, y)) >= LEAST_ALIKE


def bits_of(n: Column) -> Column:
    """range_bits of a column."""
    ranges = F.ceil(n / RANGE)
    return F.when(ranges > 1, F.length(F.bin(ranges - 1))).otherwise(F.lit(0)).cast("int")


def may_link(n: Column, m: Column) -> Column:
    return (n * 100 >= m * SHARE) & (m * 100 >= n * SHARE)


def side(df: DataFrame, name: str, keep: tuple[str, ...] = ()) -> DataFrame:
    """df with id as `name` and its other columns, but for those of `keep`, as {column}_{name}."""
    return df.select(*[F.col(c).alias(name if c == "id" else c if c in keep else f"{c}_{name}") for c in df.columns])


#: Two hashes of a set of classes.
SAME = ("these", "those")
#: A pair of classes: the representatives, their sets' hashes and sizes.
PAIR = ["a", "mark_a", "n_a", "b", "mark_b", "n_b"]


def confirm(pairs: DataFrame, docs: DataFrame) -> DataFrame:
    """a, b of distinct PAIRs that are linked, by their full sets. Of rows of one id the text is the one that the class is of; repeated rows count once."""
    pairs = cut(pairs)
    ids = cut(pairs.select(F.explode(F.array("a", "b")).alias("id")).distinct())
    sets = cut(by_id(docs, ids, ids.count()).mapInArrow(lean(set_batches), "id long, mark long, n long, bits int, part int, shingles array<long>"))
    parts = pairs.withColumn("bits", bits_of(F.greatest("n_a", "n_b"))).withColumn("part", F.explode(F.expr("sequence(0, shiftleft(1, bits) - 1)")))
    full, where = parts, ("bits", "part")
    for name in ("b", "a"):
        full = full.join(side(sets.drop("n"), name, where), [name, f"mark_{name}", *where])
    both = full.select(*PAIR, "part", F.size(F.array_intersect("shingles_a", "shingles_b")).cast("long").alias("both"))
    shared = both.groupBy(*PAIR, "part").agg(F.max("both").alias("both")).groupBy(*PAIR).agg(F.sum("both").alias("both"))
    links = cut(shared.where(F.lit(100) * F.col("both") >= F.lit(SHARE) * (F.col("n_a") + F.col("n_b") - F.col("both"))).select("a", "b").distinct())
    drop(sets, ids, pairs)
    return links


def first_edges(mates: DataFrame, classes: DataFrame) -> DataFrame:
    """PAIRs of each class and its most frequent and its least centre, if their sketches agree."""
    centres = mates.where("id <> centre").groupBy("id", "centre").agg(F.count("*").alias("n"))
    chosen = centres.groupBy("id").agg(F.max(F.struct("n", (-F.col("centre")).alias("c")))["c"].alias("often"), F.min("centre").alias("least"))
    pairs = chosen.select(F.explode(F.array_distinct(F.array(-F.col("often"), "least"))).alias("a"), F.col("id").alias("b"))
    own = classes.drop("bands")
    met = pairs.join(side(own, "b"), "b").join(side(own, "a"), "a")
    return met.where(may_link(F.col("n_a"), F.col("n_b")) & alike("alike_a", "alike_b")).select(*PAIR).distinct()


def enough() -> Column:
    """Whether a pair has enough left to share from the places on where it meets."""
    left = F.least(F.col("n_a") - F.col("place_a"), F.col("n_b") - F.col("place_b")) + 1
    return may_link(F.col("n_a"), F.col("n_b")) & (left * (100 + SHARE) >= (F.col("n_a") + F.col("n_b")) * SHARE)


def stars_of_holders(runs: DataFrame, docs: DataFrame) -> tuple[DataFrame, list[DataFrame]]:
    """runs (id, mark, n, component, place, before, SAME) with the components that links to centres give, and these links."""
    runs, links = runs.withColumn("met", F.lit(False)), []
    for _ in range(CENTRES):
        least = runs.groupBy(*SAME).agg(F.min(F.struct("met", "place", "id", "mark", "n", "component")).alias("c"))
        centres = cut(least.where("not c.met").select(*SAME, "c.place", "c.id", "c.mark", "c.n", "c.component"))
        met = side(centres, "a", SAME).join(side(runs, "b", SAME), list(SAME)).where("component_a <> component_b")
        pairs = cut(met.where(enough()).select(*PAIR, "component_a", "component_b").distinct())
        if pairs.isEmpty():
            drop(centres, pairs)
            break
        links.append(confirm(pairs.select(*PAIR).distinct(), docs))
        ties = links[-1].join(pairs, ["a", "b"]).select(F.col("component_a").alias("a"), F.col("component_b").alias("b"))
        merged = cut(components(ties).select(F.col("id").alias("component"), F.col("component").alias("to")))
        placed, at = (x.join(merged, "component", "left").withColumn("component", F.coalesce("to", "component")).drop("to") for x in (runs, centres))
        at = at.select(*SAME, F.col("component").alias("centre"))
        step = cut(placed.join(at, list(SAME), "left").withColumn("met", F.col("met") | F.coalesce(F.col("component") == F.col("centre"), F.lit(False))).drop("centre"))
        drop(runs, centres, pairs, merged)
        runs = step
    return runs, links


def missed(mates: DataFrame, found: DataFrame, docs: DataFrame, classes: DataFrame) -> DataFrame | None:
    """a, b of links between different components, of all classes in buckets of several components; None if no two of them meet."""
    placed = mates.select("bucket", "id").join(found, "id", "left").select("bucket", "id", F.coalesce("component", "id").alias("component"))
    mixed = placed.groupBy("bucket").agg(F.min("component").alias("low"), F.max("component").alias("high")).where("low <> high").select("bucket")
    own = cut(placed.join(mixed, "bucket", "left_semi").groupBy("id").agg(F.min("component").alias("component")))
    n_ids = own.count()
    if not n_ids:
        return None
    shingles = cut(by_id(docs, own.select("id"), n_ids).mapInArrow(lean(shingle_batches), "id long, mark long, n long, shingle long"))
    several = shingles.groupBy("shingle").agg(F.count("*").alias("held")).where("held > 1")
    # A document's list is no longer than its text. Shingles of one class alone stand before it.
    lists = shingles.join(several, "shingle").groupBy("id", "mark", "n").agg(F.sort_array(F.collect_set(F.struct("held", "shingle"))).alias("common"))
    lists = lists.join(classes.select("id", "mark"), ["id", "mark"], "left_semi").join(own, "id").withColumn("alone", F.col("n") - F.size("common"))
    placed = lists.withColumn("reach", (F.floor(F.col("n") * (100 - SHARE) / 100) + 1 - F.col("alone")).cast("int")).where("reach > 0")
    placed = placed.select("id", "mark", "n", "component", "alone", F.posexplode(F.slice("common", F.lit(1), F.col("reach"))).alias("k", "at"))
    early = cut(placed.select("id", "mark", "n", "component", (F.col("alone") + F.col("k") + 1).alias("place"), F.col("at.shingle").alias("shingle")))
    # The shingles of a passage that several classes share have the same holders: such holders meet once, at their first.
    holder = [F.bit_xor(F.xxhash64("id", "mark", F.lit(k))).alias(c) for k, c in enumerate(SAME)]
    holders = early.groupBy("shingle").agg(*holder, F.min("component").alias("low"), F.max("component").alias("high")).where("low <> high")
    own_first = early.join(holders.select("shingle", *SAME), "shingle").groupBy("id", "mark", "n", "component", *SAME).agg(F.min("place").alias("place"))
    # Places are in one order for all classes, so the first common holders of a pair are the first for both of it.
    before = Window.partitionBy("id", "mark").orderBy("place", *SAME).rowsBetween(-LAST, -1)
    holds = cut(own_first.withColumn("before", F.collect_list(SAME[0]).over(before)))
    runs, links = stars_of_holders(holds, docs)
    x = side(runs.where(F.col("place") <= F.floor(F.col("n") * (100 - SHARE) / (100 + SHARE)) + 1), "a", SAME)
    met = x.join(side(runs, "b", SAME), list(SAME)).where("component_a <> component_b and (n_a < n_b or n_a = n_b and a < b)")
    pairs = cut(met.where(enough() & ~F.arrays_overlap("before_a", "before_b")).select(*PAIR).distinct())
    if not pairs.isEmpty():
        links.append(confirm(pairs, docs))
    drop(own, shingles, early, holds, runs, pairs)
    return reduce(DataFrame.unionByName, links) if links else None


def similar(docs: DataFrame) -> DataFrame:
    """doc_id, n_shingles, component_id, kept for each row of docs."""
    rows = docs.select(F.col("doc_id").cast("long"), "text")
    sketched = cut(rows.mapInArrow(lean(sketch_batches), SKETCHES))
    known = sketched.where("n_shingles > 0 and doc_id is not null")
    # Classes of equal sets; the least id stands for the class. A large class is met by narrow rows, in a join of two
    # plain exchanges, which adaptive execution splits; sketches are looked up by id.
    key = ["set_a", "set_b", "n_shingles"]
    least = cut(known.groupBy(*key).agg(F.min("doc_id").alias("rep")))
    member = cut(known.select("doc_id", *key).join(least, key).select("doc_id", "rep").distinct())
    own = known.join(least.select(F.col("rep").alias("doc_id"), *key), ["doc_id", *key])
    # Rows of one id may be several sets, and repeated.
    classes = cut(own.groupBy("doc_id", *key).agg(F.first("bands").alias("bands"), F.first("alike").alias("alike")).select(F.col("doc_id").alias("id"), F.col("set_a").alias("mark"), F.col("n_shingles").alias("n"), "bands", "alike"))
    keyed = classes.select("id", F.explode("bands").alias("bucket"))
    multiple = keyed.groupBy("bucket").agg(F.min("id").alias("centre"), F.max("id").alias("last")).where("centre <> last").select("bucket", "centre")
    mates = cut(keyed.join(multiple, "bucket").select("bucket", "centre", "id").distinct())
    links = confirm(first_edges(mates, classes), rows)
    found = cut(components(links))
    more = missed(mates, found, rows, classes)
    drop(links, mates, classes, least)
    if more is not None and not more.isEmpty():
        found = cut(components(found.select(F.col("id").alias("a"), F.col("component").alias("b")).unionByName(more)))
    # Ids with several sets tie the sets' classes together.
    if not member.groupBy("doc_id").agg(F.min("rep").alias("x"), F.max("rep").alias("y")).where("x <> y").isEmpty():
        tied = found.select(F.col("id").alias("a"), F.col("component").alias("b")).unionByName(member.select(F.col("doc_id").alias("a"), F.col("rep").alias("b")))
        found = cut(components(tied))
    joined = member.join(found, member["rep"] == found["id"], "left").groupBy("doc_id").agg(F.min(F.coalesce("component", "rep")).alias("component_id"))
    out = sketched.select("doc_id", "n_shingles").join(joined, "doc_id", "left")
    return out.select("doc_id", "n_shingles", F.coalesce("component_id", "doc_id").alias("component_id")).withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))
