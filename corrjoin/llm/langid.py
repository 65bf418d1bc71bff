"""Language identification with string kernels.

Kernel: k(x, y) counts the letter n-grams, n = 1 to 4, that both texts hold (presence, not frequency), divided
by the root of k(x, x) k(y, y). N-grams are of lower-cased letters, with one space for all between words, hashed
to DIMENSIONS places for each n. Landmarks are training texts; the Nystrom map is K_mm^(-1/2) applied to a
text's kernel with them; ridge regression on that map separates each language from the rest. A text's scores are
linear in its presence vector over its norm, so landmarks, map and weights fold into one matrix of
DIMENSIONS x languages that is sent to the tasks (its size does not depend on the data beyond the number of
languages) and batches of texts are scored by one sparse product.

Training uses a bounded sample: about PER_LANGUAGE texts of each language, drawn by a hash of the id, as far as they
hold CHARACTERS characters together (whole texts, one at least); counts per language that set the rate come from all rows.

Defined results: null text, or text without a letter: `und`, score 0; no labelled rows at all: `und` for all; one
language: that language for every text with letters; repeated rows are scored each; no documents give no rows.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import map_in_arrow

NGRAMS = (1, 2, 3, 4)
DIMENSIONS = 1 << 14
#: Bounds of the training sample: texts of a language (about), their characters; landmarks of all languages (one of each at least).
PER_LANGUAGE, CHARACTERS, LANDMARKS = 300, 4_000_000, 240
RIDGE = 1e-2
UNKNOWN = "und"

_letters: np.ndarray | None = None


def letters() -> np.ndarray:
    """For each code point whether it is a letter."""
    global _letters
    if _letters is None:
        _letters = np.fromiter((chr(i).isalpha() for i in range(0x110000)), bool, 0x110000)
    return _letters


def places(text: str | None) -> np.ndarray | None:
    """Sorted places of a text's n-grams among all hashed n-grams; None without a letter."""
    if not text:
        return None
    codes = np.frombuffer(text.lower().encode("utf-32-le", "replace"), np.uint32)
    is_letter = letters()[codes]
    if not is_letter.any():
        return None
    keep = is_letter.copy()
    keep[1:] |= is_letter[:-1]  # the first of what stands between words stays, as a space
    codes = np.where(is_letter, codes, 32)[keep].astype(np.uint64)
    codes = np.concatenate([[np.uint64(32)], codes, [np.uint64(32)]]) if len(codes) else codes
    flags = np.zeros(DIMENSIONS, bool)
    mixed = np.zeros(len(codes), np.uint64)
    with np.errstate(over="ignore"):
        for n in NGRAMS:
            if len(codes) < n:
                break
            mixed = mixed[: len(codes) - n + 1] * np.uint64(0x9E3779B97F4A7C15) + codes[n - 1 :] + np.uint64(n)
            flags[((mixed ^ (mixed >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9) >> np.uint64(50)).astype(np.int64)] = True
    return np.flatnonzero(flags)


def held_out(doc_id) -> F.Column:
    """The fold of the contract: crc32 of the id as text, modulo 5, is 0."""
    return F.coalesce(F.crc32(F.col(doc_id).cast("string").cast("binary")) % 5 == 0, F.lit(False))


class Model:
    def __init__(self, languages: list[str], weights: np.ndarray) -> None:
        self.languages, self.weights = languages, weights

    def scores(self, texts: list[np.ndarray]) -> np.ndarray:
        """Rows of texts, columns of languages: a product of the batch's sparse presence matrix and the weights."""
        at = np.concatenate([[0], np.cumsum([len(t) for t in texts])[:-1]]).astype(np.int64)
        sums = np.add.reduceat(self.weights[np.concatenate(texts)], at, axis=0)
        return sums / np.sqrt([[len(t)] for t in texts])


def train(texts: list[str], langs: list[str], landmarks: int = LANDMARKS, ridge: float = RIDGE) -> Model | None:
    found = [(p, y) for p, y in ((places(t), y) for t, y in zip(texts, langs, strict=True)) if p is not None]
    if not found:
        return None
    languages = sorted({y for _, y in found})
    if len(languages) == 1:
        return Model(languages, np.ones((DIMENSIONS, 1), np.float32))
    def dense(rows: list[int]) -> np.ndarray:
        x = np.zeros((len(rows), DIMENSIONS), np.float32)
        for k, i in enumerate(rows):
            x[k, found[i][0]] = 1 / np.sqrt(len(found[i][0]))
        return x

    by_language = [[i for i, (_, y) in enumerate(found) if y == lang] for lang in languages]
    each = max(1, landmarks // len(languages))
    marks = dense(sorted(i for own in by_language for i in own[:each]))
    values, vectors = np.linalg.eigh((marks @ marks.T).astype(np.float64))
    good = values > 1e-6 * values[-1]
    root = vectors[:, good] / np.sqrt(values[good])  # K_mm^(-1/2), in the eigenvectors' basis
    kernels = [dense(list(range(k, min(k + 512, len(found))))) @ marks.T for k in range(0, len(found), 512)]
    mapped = np.concatenate(kernels).astype(np.float64) @ root
    target = np.array([[1.0 if y == lang else -1.0 for lang in languages] for _, y in found])
    gram = mapped.T @ mapped + ridge * np.eye(mapped.shape[1])
    beta = np.linalg.solve(gram, mapped.T @ target)
    return Model(languages, np.ascontiguousarray((marks.T.astype(np.float64) @ (root @ beta)).astype(np.float32)))


def sample(docs: DataFrame, per_language: int = PER_LANGUAGE, characters: int = CHARACTERS) -> DataFrame:
    """text, lang of about per_language training rows of each language, chosen by a hash of the id."""
    usable = docs.where(~held_out("doc_id") & F.col("lang").isNotNull() & F.col("text").isNotNull())
    rates = usable.groupBy("lang").agg(F.count("*").alias("n")).collect()  # a row a language
    if not rates:
        return usable.select("text", "lang").limit(0)
    rate = F.coalesce(F.element_at(F.create_map(*[F.lit(v) for r in rates for v in (r["lang"], min(1.0, per_language / r["n"]))]), F.col("lang")), F.lit(0.0))
    unit = F.pmod(F.xxhash64("doc_id", F.lit("sample")), F.lit(1 << 30)) / F.lit(float(1 << 30))
    drawn = usable.where(unit < rate).select("text", "lang", unit.alias("at"), F.char_length("text").cast("long").alias("chars"))
    before = F.sum("chars").over(Window.partitionBy("lang").orderBy("at", F.xxhash64("text")).rowsBetween(Window.unboundedPreceding, -1))
    return drawn.withColumn("before", F.coalesce(before, F.lit(0))).where((F.col("before") == 0) | (F.col("before") + F.col("chars") <= characters)).select("text", "lang")


def fit(docs: DataFrame, per_language: int = PER_LANGUAGE) -> Model | None:
    rows = sorted(((r["lang"], zlib.crc32(r["text"].encode()), r["text"]) for r in sample(docs, per_language).toLocalIterator()), key=lambda r: r[:2])
    return train([r[2] for r in rows], [r[0] for r in rows])


def score_batches(shared):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = shared.value if shared is not None else None
        for batch in batches:
            n = len(batch)
            names, scores = [UNKNOWN] * n, np.zeros(n)
            texts = batch.column("text")
            for low in range(0, n, 256):
                own = [(i, p) for i in range(low, min(n, low + 256)) if model and (p := places(texts[i].as_py())) is not None]
                if not own:
                    continue
                raw = model.scores([p for _, p in own])
                best = raw.argmax(axis=1)
                for (i, _), b, s in zip(own, best, raw[np.arange(len(own)), best], strict=True):
                    names[i], scores[i] = model.languages[b], min(1.0, max(0.0, (float(s) + 1) / 2))
            kept = [name for name in batch.schema.names if name != "text"]
            yield pa.RecordBatch.from_arrays([*[batch.column(name) for name in kept], pa.array(names, pa.string()), pa.array(scores, pa.float64())], names=[*kept, "lang_pred", "score"])

    return run


def identify(docs: DataFrame, model: Model | None) -> DataFrame:
    """doc_id, held_out, lang_pred, score for each row of docs."""
    shared = docs.sparkSession.sparkContext.broadcast(model) if model else None
    rows = docs.select(F.col("doc_id").cast("long"), held_out("doc_id").alias("held_out"), "text")
    return rows.mapInArrow(score_batches(shared), "doc_id long, held_out boolean, lang_pred string, score double")


def label(docs: DataFrame, model: Model | None, names: tuple[str, str] = ("lang_pred", "score")) -> DataFrame:
    """docs with the prediction and the score, under names that docs doesn't have, beside its own columns."""
    shared = docs.sparkSession.sparkContext.broadcast(model) if model else None

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        score = score_batches(shared)
        for batch in batches:
            (out,) = score(iter([batch.select(["text"])]))
            yield pa.RecordBatch.from_arrays([*batch.columns, *out.columns], names=[*batch.schema.names, *names])

    from pyspark.sql.types import DoubleType, StringType, StructType

    schema = StructType([*docs.schema.fields]).add(names[0], StringType()).add(names[1], DoubleType())
    return map_in_arrow(docs, run, schema)
