"""Interpolated modified Kneser-Ney model of word n-grams of order 3, with distributed counts and lookups.

Words are 63-bit hashes above a bit for their fold; a word before the text is START. All n-grams of trusted text are
counted, so the model grows with the corpus; no part of it is collected but the commonest words (at most OFTEN).

A trigram goes to the part of its middle word b: there meet all trigrams around b, so counts, contexts and what they
leave to the lower order are at hand, and so are positions that are looked up. A log probability is a sum of what each
n-gram that was seen adds to the one below it, so a part answers with a sum a document; b itself is answered there, a
document's last word on its own. For pairs a part needs the probabilities of single words c too: the commonest are sent
to all, others join by shuffle. Words that fill more
than a few parts (hot ones) are dealt over several by the words beside them; their pairs are summed up beforehand and sent to all of these.

The rows that are shuffled are more than the texts. They move in ROUNDS, each of some of the parts, and each gives its
disk back before the next; their number does not depend on the input, and so a share of the input is on disk at a time.

A word trigram of the training text itself is nearly always seen. So texts are of two folds by their id, and each
document, trusted or not, is scored by the model of the other fold; with trusted text in one fold only, by that one.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import quality
from .common import cut, drop, lean, mix64, slices, utf8

FOLDS = 2
#: Words that are sent to the tasks at most; rounds of counting and of scoring; positions of a round in a part; positions below which one round does.
OFTEN, COUNT_ROUNDS, ROUNDS, PART, FEW = 200_000, 2, 7, 1_000_000, 1_000_000
#: Parts that a word must fill to be dealt over several; share of a slice's words from which a word is counted for that.
HOT, SHARE = 4, 1 / 20_000
#: Words of more bytes are hashed one by one.
LONG = 64
#: Kinds of rows that meet in a part, and their columns (each an array).
LOOKUP, TRUSTED, WORD_P, PAIR, CONTEXT, BOTH, LAST, WORD = range(8)
MEET = "part int, kind int, u binary, v binary, w binary, n binary, keys binary"
COUNTED = "kind int, part int, x long, y long, n long, n1 long, n2 long, n3 long"

_SEPARATOR = np.zeros(256, bool)
_SEPARATOR[[0x20, *range(0x09, 0x0E)]] = True
_ODD = np.uint64(0x9E3779B97F4A7C15)


def fold() -> Column:
    return F.pmod(F.xxhash64(F.col("doc_id").cast("long"), F.lit("fold")), F.lit(FOLDS)).cast("int")


def key() -> Column:
    """Stands for a row: rows of one id and text have the same results."""
    return F.xxhash64(F.col("doc_id").cast("long"), "text")


def both(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """A hash of pairs."""
    return mix64(x * _ODD + y)


def hashes(at: np.ndarray, data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """A hash of each word of some texts, and where each text's words begin (one more than texts)."""
    text = data[at[0] : at[-1]]
    at, size = at - at[0], int(at[-1] - at[0])
    inside = ~_SEPARATOR[text]
    begins, ends = inside.copy(), inside.copy()
    begins[1:] &= ~inside[:-1]
    ends[:-1] &= ~inside[1:]
    inner = at[(at > 0) & (at < size)]
    begins[inner] = inside[inner]
    ends[inner - 1] = inside[inner - 1]
    starts = np.flatnonzero(begins)
    length = np.flatnonzero(ends) + 1 - starts
    # Eight bytes at a time, at any address.
    padded = np.concatenate([text, np.zeros(8, np.uint8)])
    eights = np.ndarray((size + 1,), "<u8", padded, strides=(1,))
    out, left = length.astype(np.uint64) * _ODD, np.flatnonzero(length <= LONG)
    for k in range(0, LONG, 8):
        left = left[length[left] > k]
        if not len(left):
            break
        over = np.maximum(8 * (k + 8 - length[left]), 0).astype(np.uint64)
        out[left] = mix64((out[left] ^ (eights[starts[left] + k] << over)) * _ODD)
    for i in np.flatnonzero(length > LONG):
        word = text[starts[i] : starts[i] + length[i]].tobytes()
        out[i] = int.from_bytes(hashlib.blake2b(word, digest_size=8).digest(), "little")
    return out, np.searchsorted(starts, at).astype(np.int64)


def positions(batch: pa.RecordBatch) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """Each word c of the batch's texts and the two before it, and its row: a, b, c, row, in slices. The lowest bit is the fold."""
    at, data = utf8(batch.column("text"))
    folds = batch.column("fold").to_numpy().astype(np.uint64)
    for low, high in slices(at):
        words, begin = hashes(at[low : high + 1], data)
        if not len(words):
            continue
        n = np.diff(begin)
        row = np.repeat(np.arange(high - low), n)
        padded = np.repeat(folds[low:high], n + 2)
        place = np.arange(len(words)) + 2 * (row + 1)
        padded[place] |= words << np.uint64(1)
        yield padded[place - 2], padded[place - 1], padded[place], row + low


def find(have: np.ndarray, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Whether keys are in a sorted array, and where."""
    if not len(have):
        return np.zeros(len(keys), bool), np.zeros(len(keys), np.int64)
    at = np.minimum(np.searchsorted(have, keys), len(have) - 1)
    return have[at] == keys, at


def sums(keys: np.ndarray, *values: np.ndarray) -> tuple[np.ndarray, ...]:
    """Distinct keys, where each is met first, and sums of values."""
    distinct, first, which = np.unique(keys, return_index=True, return_inverse=True)
    return distinct, first, *[np.bincount(which, v, len(distinct)) for v in values]


class Parts:
    """Which part a trigram belongs to, in either fold. Of hot words, `deal` parts in a row, by the words beside."""

    def __init__(self, n: int, hot: dict[int, int]) -> None:
        self.n = n
        self.hot = np.array(sorted(hot), np.uint64)
        self.deal = np.array([hot[int(h)] for h in self.hot], np.int64)

    def is_hot(self, b: np.ndarray) -> np.ndarray:
        return find(self.hot, b)[0]

    def home(self, b: np.ndarray) -> np.ndarray:
        return (mix64(b >> np.uint64(1) ^ _ODD) % np.uint64(self.n)).astype(np.int64)

    def of(self, a: np.ndarray, b: np.ndarray, c: np.ndarray) -> np.ndarray:
        out = self.home(b)
        hot, at = find(self.hot, b)
        if hot.any():
            out[hot] += (both(a[hot] >> np.uint64(1), c[hot] >> np.uint64(1)) % self.deal[at[hot]].astype(np.uint64)).astype(np.int64)
        return out % self.n

    def all_of(self, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Rows of hot words b, each once for every part of its word: row, part."""
        n = self.deal[find(self.hot, b)[1]]
        row = np.repeat(np.arange(len(b)), n)
        turn = np.arange(len(row)) - np.repeat(np.cumsum(n) - n, n)
        return row, (self.home(b)[row] + turn) % self.n

    def any_of(self, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Rows of words b, each once for every part of its word: row, part."""
        hot = self.is_hot(b)
        row, part = self.all_of(b[hot])
        cold = np.flatnonzero(~hot)
        return np.concatenate([cold, np.flatnonzero(hot)[row]]), np.concatenate([self.home(b[cold]), part])


def packed(part: np.ndarray, kind: int, columns: list[np.ndarray], keys: tuple[np.ndarray, np.ndarray] | None = None) -> pa.RecordBatch:
    """A row for each part: its values, in order. keys: of documents, and each value's row among them; values of a document stay together."""
    order = np.argsort(part.astype(np.int32), kind="stable")
    part, columns = part[order], [c[order] for c in columns]
    cuts = np.flatnonzero(np.diff(part)) + 1
    low, high = np.concatenate([[0], cuts]).astype(np.int64), np.concatenate([cuts, [len(part)]]).astype(np.int64)
    blobs = [[c[i:j].tobytes() for i, j in zip(low, high, strict=True)] for c in columns] + [[b""] * len(low)] * (5 - len(columns))
    if keys is not None:
        row = keys[1][order]
        runs = [np.concatenate([[i], i + 1 + np.flatnonzero(np.diff(row[i:j]))]).astype(np.int64) for i, j in zip(low, high, strict=True)]
        blobs[3] = [np.diff(np.append(r, j)).astype(np.int32).tobytes() for r, j in zip(runs, high, strict=True)]
        blobs[4] = [keys[0][row[r]].tobytes() for r in runs]
    arrays = [pa.array(part[low], pa.int32()), pa.array(np.full(len(low), kind), pa.int32()), *[pa.array(b, pa.binary()) for b in blobs]]
    return pa.RecordBatch.from_arrays(arrays, names=["part", "kind", "u", "v", "w", "n", "keys"])


def sent(parts, kind: int, turn: int, rounds: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Positions of texts, to the parts whose turn it is. LOOKUP: with their documents, as BOTH if trusted, and each text's last word."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keys = batch.column("key").to_numpy() if kind == LOOKUP else None
            trusted = batch.column("trusted").to_numpy(zero_copy_only=False) if kind == LOOKUP else None
            for a, b, c, row in positions(batch):
                part = parts.value.of(a, b, c)
                now = np.flatnonzero(part % rounds == turn)
                if kind == TRUSTED:
                    if len(now):
                        yield packed(part[now], kind, [a[now], b[now], c[now]])
                    continue
                own = trusted[row[now]]
                for as_kind, these in ((LOOKUP, now[~own]), (BOTH, now[own])):
                    if len(these):
                        yield packed(part[these], as_kind, [a[these], b[these], c[these]], (keys, row[these]))
                last = np.flatnonzero(np.append(np.diff(row), 1))
                part = parts.value.home(c[last])
                last = last[part % rounds == turn]
                if len(last):
                    yield packed(part[part % rounds == turn], LAST, [c[last], keys[row[last]]])

    return lean(run)


def sent_rows(parts, kind: int, turn: int, rounds: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Probabilities of words to their parts (WORD_P: to those with pairs that end in them); those, pairs and contexts of hot words b to all parts of these."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not len(batch):
                continue
            first, *columns = [batch.column(k).to_numpy(zero_copy_only=False) for k in range(batch.num_columns)]
            if kind == WORD_P:
                row, part = np.arange(len(batch)), first.astype(np.int64)
            else:
                columns = [first, *columns]
                row, part = parts.value.all_of(first.view(np.uint64)) if kind != WORD else parts.value.any_of(first.view(np.uint64))
            now = part % rounds == turn
            if now.any():
                yield packed(part[now], kind, [c[row[now]] for c in columns])

    return lean(run)


def joined(rows: pa.Table, kind: int, *types: type) -> list[np.ndarray]:
    """The columns of all rows of a kind."""
    kinds = rows.column("kind").to_numpy()
    here = rows.take(pa.array(np.flatnonzero(kinds == kind)))
    return [np.frombuffer(b"".join(here.column(name).to_pylist()), t) for name, t in zip(("u", "v", "w", "n", "keys"), types, strict=False)]


def cutoffs(n: np.ndarray, d: tuple[float, float, float]) -> np.ndarray:
    return np.array(d)[np.minimum(n.astype(np.int64), 3) - 1]


class Trigrams:
    """The distinct trigrams of a part, and the pairs (b, c) of words that are not hot with their counts."""

    def __init__(self, rows: pa.Table, parts: Parts, flip: int = 0) -> None:
        # Trusted positions that are looked up are in the other fold there.
        looked_up = joined(rows, BOTH, np.uint64, np.uint64, np.uint64)
        a, b, c = (np.concatenate([x, y ^ np.uint64(flip)]) for x, y in zip(joined(rows, TRUSTED, np.uint64, np.uint64, np.uint64), looked_up, strict=True))
        self.keys, first, self.n = sums(both(both(a, b), c), np.ones(len(a)))
        self.a, self.b, self.c = a[first], b[first], c[first]
        self.hot = parts.is_hot(self.b)
        # In how many words' company a shorter gram is seen; a text's first word keeps its own counts.
        self.company = np.where(self.b >> np.uint64(1) == 0, self.n, 1.0)
        cold = ~self.hot
        _, first, self.pair_n = sums(both(self.b[cold], self.c[cold]), self.company[cold])
        self.pair_b, self.pair_c = self.b[cold][first], self.c[cold][first]


def counted(parts) -> Callable[[pa.Table], pa.Table]:
    """Of a part: how many trigrams and pairs are met once to four times (kinds 0, 1); in how many pairs a word is last (WORD_P); counts of hot words' pairs and contexts."""

    def run(rows: pa.Table) -> pa.Table:
        part = rows.column("part")[0].as_py()
        t = Trigrams(rows, parts.value)
        out = []

        def put(kind: int, x: np.ndarray, y: np.ndarray, *n: np.ndarray) -> None:
            n = [*n, *[np.zeros(len(x))] * (4 - len(n))]
            out.append([np.full(len(x), kind, np.int32), np.full(len(x), part, np.int32), x.astype(np.uint64).view(np.int64), y.astype(np.uint64).view(np.int64), *[v.astype(np.int64) for v in n]])

        few = np.arange(1, 5)
        for kind, n in ((0, t.n), (1, t.pair_n)):
            put(kind, few, few, np.array([(n == k).sum() for k in few]))
        last, n = np.unique(t.pair_c, return_counts=True)
        put(WORD_P, last, np.zeros(len(last)), n)
        a, b, c, n = t.a[t.hot], t.b[t.hot], t.c[t.hot], t.n[t.hot]
        _, first, company = sums(both(b, c), t.company[t.hot])
        put(PAIR, b[first], c[first], company)
        _, first, *spread = sums(both(a, b), n, n == 1, n == 2, n >= 3)
        put(CONTEXT, b[first], a[first], *spread)
        return pa.Table.from_arrays([pa.array(np.concatenate(column)) for column in zip(*out, strict=True)], names=["kind", "part", "x", "y", "n", "n1", "n2", "n3"])

    return run


def answered(parts, common, unseen: dict[int, float], d2: tuple[float, float, float], d3: tuple[float, float, float]) -> Callable[[pa.Table], pa.Table]:
    """Of a part: key, log_p, words, copies: sums of a document's positions in it, and how often it begins in it."""
    never = np.log([unseen.get(f, 1.0) for f in range(FOLDS)])

    def run(rows: pa.Table) -> pa.Table:
        t = Trigrams(rows, parts.value, flip=len(unseen) - 1)
        # Pairs (b, c) with their counts and the probability of c.
        known, p = common.value
        words, word_p = joined(rows, WORD_P, np.uint64, np.float64)
        order = np.argsort(words)
        words, word_p = words[order], word_p[order]
        often, at = find(known, t.pair_c)
        p1 = np.zeros(len(t.pair_c))
        p1[often] = p[at[often]]
        p1[~often] = word_p[find(words, t.pair_c[~often])[1]]
        hot_b, hot_c, hot_n, hot_p = joined(rows, PAIR, np.uint64, np.uint64, np.int64, np.float64)
        b, c, n, p1 = (np.concatenate(x) for x in ((t.pair_b, hot_b), (t.pair_c, hot_c), (t.pair_n, hot_n), (p1, hot_p)))
        off = cutoffs(n, d2)
        middle, _, total, held = sums(b, n, off)
        at = find(middle, b)[1]
        order = np.argsort(pairs := both(b, c))
        p2 = ((n - off + held[at] * p1) / total[at])[order]
        pair_adds = np.log1p((n - off) / (held[at] * p1))[order]
        pairs = pairs[order]
        # Contexts (a, b) with what they hold back.
        off = cutoffs(t.n, d3)
        cold = ~t.hot
        contexts, _, all_n, back = sums(both(t.a[cold], t.b[cold]), t.n[cold], off[cold])
        hot_b, hot_a, hot_n, hot_back = joined(rows, CONTEXT, np.uint64, np.uint64, np.int64, np.float64)
        contexts, all_n, back = (np.concatenate(x) for x in ((contexts, both(hot_a, hot_b)), (all_n, hot_n), (back, hot_back)))
        order = np.argsort(contexts)
        contexts, all_n, back = contexts[order], all_n[order], back[order]
        adds = np.log1p((t.n - off) / (back[find(contexts, both(t.a, t.b))[1]] * p2[find(pairs, both(t.b, t.c))[1]]))
        singles, single_p = joined(rows, WORD, np.uint64, np.float64)
        order = np.argsort(singles)
        singles, single_p = singles[order], np.log(single_p[order])

        def single(words: np.ndarray) -> np.ndarray:
            seen, at = find(singles, words)
            out = never[(words & np.uint64(1)).astype(np.int64)]
            out[seen] = single_p[at[seen]]
            return out

        types = (np.uint64, np.uint64, np.uint64, np.int32, np.int64)
        a, b, c, runs, keys = (np.concatenate(x) for x in zip(joined(rows, LOOKUP, *types), joined(rows, BOTH, *types), strict=True))
        first = b >> np.uint64(1) == 0
        out = np.where(first, 0.0, single(b))
        for have, wanted, value in ((t.keys, both(both(a, b), c), adds), (contexts, both(a, b), np.log(back / all_n)), (pairs, both(b, c), pair_adds), (middle, b, np.log(held / total))):
            seen, at = find(have, wanted)
            out[seen] += value[at[seen]]
        last, last_keys = joined(rows, LAST, np.uint64, np.int64)
        # One sum a run of a document's positions, then one a document.
        begin = np.cumsum(runs) - runs
        by_run = [np.add.reduceat(x, begin) if len(begin) else np.zeros(0) for x in (out, first.astype(np.float64))]
        nothing = np.zeros(len(last))
        keys, _, log_p, words, copies = sums(np.concatenate([keys, last_keys]), *[np.concatenate(x) for x in ((by_run[0], single(last)), (runs, nothing), (by_run[1], nothing))])
        return pa.Table.from_arrays([pa.array(keys, pa.int64()), pa.array(log_p, pa.float64()), pa.array(words.astype(np.int64)), pa.array(copies.astype(np.int64))], names=["key", "log_p", "words", "copies"])

    return run


def common_words(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """word, n: middle words (fold left out) with a share of at least SHARE of a slice; word null: all positions."""
    for batch in batches:
        for _, b, _, _ in positions(batch):
            words, n = np.unique(b >> np.uint64(1) << np.uint64(1), return_counts=True)
            often = n >= max(2, len(b) * SHARE)
            yield pa.RecordBatch.from_arrays([pa.array([*words[often].view(np.int64).tolist(), None], pa.int64()), pa.array([*n[often].tolist(), len(b)], pa.int64())], names=["word", "n"])


def off(n: Column, d: tuple[float, float, float]) -> Column:
    return F.when(n >= 3, d[2]).when(n == 2, d[1]).otherwise(d[0])


def by_fold(values: dict[int, float], word: str) -> Column:
    return F.element_at(F.create_map(*[F.lit(x) for k, v in values.items() for x in (k, float(v))]), F.col(word).bitwiseAND(F.lit(1).cast("long")).cast("int"))


def spread(df: DataFrame) -> list[int]:
    """How many rows have n of 1 to 4."""
    many = {r["n"]: r["many"] for r in df.where("n <= 4").groupBy("n").agg(F.count("*").alias("many")).collect()}
    return [many.get(k, 0) for k in (1, 2, 3, 4)]


class WordModel:
    """Counts of trusted text, as far as all parts need them. docs: what will be scored, by which the parts are made (else trusted)."""

    def __init__(self, trusted: DataFrame, docs: DataFrame | None = None) -> None:
        self.trusted, self.context = self.texts(trusted), trusted.sparkSession.sparkContext
        found = self.texts(docs if docs is not None else trusted).mapInArrow(lean(common_words), "word long, n long")
        found = cut(found.groupBy("word").agg(F.sum("n").alias("n")))
        many = (found.where("word is null").first() or {"n": 0})["n"]
        self.rounds, self.count_rounds = (ROUNDS, COUNT_ROUNDS) if many > FEW else (1, 1)
        n = self.rounds * max(4 * self.context.defaultParallelism if many > FEW else 2, -(-many // (self.rounds * PART)))
        hot = {r["word"] & (1 << 64) - 1: min(n, -(-r["n"] * n // many)) for r in found.where(F.col("word").isNotNull() & (F.col("n") * n >= HOT * many)).collect()}
        drop(found)
        self.parts = self.context.broadcast(Parts(n, {word | f: k for word, k in hot.items() for f in range(FOLDS)}))
        self.count()

    @staticmethod
    def texts(df: DataFrame, *more: str) -> DataFrame:
        return df.select(key().alias("key"), fold().alias("fold"), F.coalesce("text", F.lit("")).alias("text"), *more)

    def count(self) -> None:
        files = [cut(self.trusted.mapInArrow(sent(self.parts, TRUSTED, k, self.count_rounds), MEET).groupBy("part").applyInArrow(counted(self.parts), COUNTED)) for k in range(self.count_rounds)]
        counts = files[0]
        for file in files[1:]:
            counts = counts.unionByName(file)
        of = {k: counts.where(F.col("kind") == k).drop("kind") for k in (WORD_P, PAIR, CONTEXT)}
        pairs = cut(of[PAIR].groupBy("x", "y").agg(F.sum("n").alias("n")))
        seen = {(r["kind"], r["x"]): r["n"] for r in counts.where("kind <= 1").groupBy("kind", "x").agg(F.sum("n").alias("n")).collect()}
        self.d3 = quality.discounts([seen.get((0, k), 0) for k in (1, 2, 3, 4)])
        self.d2 = quality.discounts([seen.get((1, k), 0) + m for k, m in zip((1, 2, 3, 4), spread(pairs), strict=True)])
        words = cut(of[WORD_P].select("x", "n").unionByName(pairs.select(F.col("y").alias("x"), F.lit(1).cast("long").alias("n"))).groupBy("x").agg(F.sum("n").alias("n")))
        d1 = quality.discounts(spread(words))
        totals = words.groupBy(F.col("x").bitwiseAND(F.lit(1).cast("long")).cast("int").alias("fold")).agg(F.sum("n").alias("total"), F.sum(off(F.col("n"), d1)).alias("held"), F.count("*").alias("many")).collect()
        self.unseen = {r["fold"]: r["held"] / r["total"] / (r["many"] + 1) for r in totals}  # one more for what was never seen
        if not self.unseen:
            return
        p = (F.col("n") - off(F.col("n"), d1)) / by_fold({r["fold"]: r["total"] for r in totals}, "x") + by_fold(self.unseen, "x")
        least = 0 if sum(r["many"] for r in totals) <= OFTEN else sum(r["total"] for r in totals) / OFTEN
        common = words.where(F.col("n") >= least).select("x", p.alias("p")).toArrow()
        known = common.column("x").to_numpy().view(np.uint64)
        order = np.argsort(known)
        self.common = self.context.broadcast((known[order], common.column("p").to_numpy()[order]))
        rare = words.where(F.col("n") < least).select("x", p.alias("p"))
        self.word_p = cut(of[WORD_P].select("part", "x").join(rare, "x").select("part", "x", "p"))
        self.words = words.select("x", p.alias("p"))
        self.pairs = cut(pairs.join(words.select(F.col("x").alias("y"), p.alias("p")), "y").select("x", "y", "n", "p"))
        held = self.d3[0] * F.sum("n1") + self.d3[1] * F.sum("n2") + self.d3[2] * F.sum("n3")
        self.contexts = cut(of[CONTEXT].groupBy("x", "y").agg(F.sum("n").alias("n"), held.alias("held")))
        drop(pairs, *files)

    def answers(self, docs: DataFrame, turn: int, more: DataFrame | None) -> DataFrame:
        """key, log_p, words, copies by a round's parts. more: trusted texts, if docs do not name them."""
        rows = docs.mapInArrow(sent(self.parts, LOOKUP, turn, self.rounds), MEET)
        if more is not None:
            rows = rows.unionByName(more.mapInArrow(sent(self.parts, TRUSTED, turn, self.rounds), MEET))
        for kind, table in ((WORD_P, self.word_p), (PAIR, self.pairs), (CONTEXT, self.contexts), (WORD, self.words)):
            rows = rows.unionByName(table.mapInArrow(sent_rows(self.parts, kind, turn, self.rounds), MEET))
        answers = rows.groupBy("part").applyInArrow(answered(self.parts, self.common, self.unseen, self.d2, self.d3), "key long, log_p double, words long, copies long")
        return cut(answers.groupBy("key").agg(*[F.sum(x).alias(x) for x in ("log_p", "words", "copies")]))

    def score(self, docs: DataFrame) -> DataFrame:
        """key, n_words, word_log_p: of a row of docs with words; rows of one key once. docs may hold all trusted texts, and say so in `trusted`."""
        named = "trusted" in docs.columns
        docs = self.texts(docs if named else docs.withColumn("trusted", F.lit(False)), "trusted")
        if not self.unseen:
            return docs.select("key", F.lit(0).cast("long").alias("n_words"), F.lit(None).cast("double").alias("word_log_p")).limit(0)
        docs = docs.withColumn("fold", (F.lit(next(iter(self.unseen))) if len(self.unseen) == 1 else F.lit(1) - F.col("fold")).cast("int"))
        rounds = [self.answers(docs, turn, None if named else self.trusted) for turn in range(self.rounds)]
        out = rounds[0]
        for more in rounds[1:]:
            out = out.unionByName(more)
        summed = out.groupBy("key").agg(*[F.sum(x).alias(x) for x in ("log_p", "words", "copies")])
        return summed.select("key", (F.col("words") / F.col("copies")).cast("long").alias("n_words"), (F.col("log_p") / F.col("copies")).alias("word_log_p"))
