"""Token counts of whole texts by the public byte-level BPE vocabulary.

Two encoders give the same ids: the `tokenizers` library with byte_bpe_50k.json, and the rank form of the same
vocabulary, which is about four times as fast. The fast one is used for texts made of the characters in PLAIN,
where both split words alike (tests compare them); every other text goes through `tokenizers`. Special strings
inside a text become their special id, the default of `tokenizers`.

Huge documents: the text is cut into chunks that overlap their right neighbour. Each chunk is encoded with the
offset of every token. Two neighbours are spliced at the first place in their overlap where both have a token
start and the splitting pattern must start a new piece whatever stands around it (STABLE); merges never cross
such a place, so what stands left of it and right of it are the tokens of the whole text. A document with an
overlap in which no such place exists is encoded again with wider overlaps, up to the whole text.

Defined results: null and empty text have 0 bytes and 0 tokens; repeated rows are counted each; no documents
give no rows.
"""

from __future__ import annotations

import base64
import os
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut

#: Characters of a chunk without its overlap, and of the first overlap.
CHUNK, OVERLAP, WIDEN = 65_536, 256, 16
#: A document of more tokens is over the limit.
LIMIT = 1024
SPECIAL, SPECIAL_ID = "<|endoftext|>", 50256
#: Printable ASCII, tab, line feed, carriage return, and Latin letters.
PLAIN = regex.compile(r"[\t\n\r\x20-\x7EÀ-ÖØ-öø-ſ]*+")
#: A space between two ASCII letters starts a piece: no alternative of the pattern has a space after a letter or
#: may end in a space before a letter.
STABLE = regex.compile(r"(?<=[A-Za-z]) (?=[A-Za-z])")


class Encoder:
    """Ids of texts; one for each worker process."""

    _own: Encoder | None = None

    def __init__(self) -> None:
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from corrjoin import _tokenizer_assets
        import tiktoken
        from tokenizers import Tokenizer

        self.exact = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
        self.exact.no_truncation()
        self.exact.no_padding()
        with open(_tokenizer_assets.path("byte_bpe_50k.tiktoken"), "rb") as lines:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
        self.fast = tiktoken.Encoding("byte_bpe_50k", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
        self.width = np.zeros(max(ranks.values()) + 2, np.int64)
        for token, rank in ranks.items():
            self.width[rank] = len(token)
        self.width[SPECIAL_ID] = len(SPECIAL)

    @classmethod
    def own(cls) -> Encoder:
        if cls._own is None:
            cls._own = cls()
        return cls._own

    def ids(self, text: str) -> list[int]:
        if SPECIAL in text or not PLAIN.fullmatch(text):
            return self.exact.encode(text, add_special_tokens=False).ids
        return self.fast.encode_ordinary(text)

    def whole(self, text: str, chunk: int = CHUNK, overlap: int = OVERLAP) -> list[int]:
        """Ids of a text of any length, a chunk at a time, spliced as described above."""
        if len(text) <= chunk + overlap:
            return self.ids(text)
        out: list[int] = []
        start = 0
        while start < len(text):
            wide = overlap
            while True:
                end = min(len(text), start + chunk + wide)
                ids = self.ids(text[start:end])
                if end == len(text):
                    return out + ids
                cut_at = splice(self, text, ids, start, start + chunk, end)
                if cut_at:
                    break
                wide *= WIDEN
            out += ids[: cut_at[0]]
            start = cut_at[1]
        return out


def splice(encoder: Encoder, text: str, ids: list[int], start: int, low: int, end: int) -> tuple[int, int] | None:
    """(tokens before, place) of the first stable boundary in text[low:end] at which a token of ids starts."""
    ends = None
    for m in STABLE.finditer(text, low + 1, end - 1):
        if ends is None:
            ends = np.cumsum(encoder.width[ids])
        n_bytes = len(text[start : m.start()].encode())
        k = int(np.searchsorted(ends, n_bytes))
        if k < len(ends) and ends[k] == n_bytes:
            return k + 1, m.start()
    return None


def chunks(docs: DataFrame, chunk: int, overlap: int) -> DataFrame:
    """docs with parts, part and piece in place of text: chunks, each with the first `overlap` characters of the next."""
    n = F.greatest(F.ceil(F.char_length("text") / F.lit(chunk)), F.lit(1)).cast("int")
    parted = docs.withColumn("parts", n).withColumn("part", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
    return parted.withColumn("piece", F.when(F.col("parts") == 1, F.col("text")).otherwise(F.expr(f"substring(text, part * {chunk} + 1, {chunk + overlap})"))).drop("text")


def count_chunks(chunk: int, overlap: int):
    """For mapInArrow over chunks(): tokens between a chunk's own two splicing places, and whether both exist."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = Encoder.own()
        for batch in batches:
            tokens, sound = [], []
            for text, part, parts in zip(batch.column("piece"), batch.column("part").to_pylist(), batch.column("parts").to_pylist(), strict=True):
                n, ok = count_part(encoder, text.as_py() or "", part, parts, chunk, overlap)
                tokens.append(n)
                sound.append(ok)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("row"), batch.column("n_bytes"), batch.column("part"), pa.array(tokens, pa.int64()), pa.array(sound, pa.bool_())], names=["doc_id", "row", "n_bytes", "part", "tokens", "sound"])

    return run


def count_part(encoder: Encoder, text: str, part: int, parts: int, chunk: int, overlap: int) -> tuple[int, bool]:
    """The chunk begins at its left neighbour's cut, found in the first `overlap` characters as the neighbour finds it."""
    start = 0
    if part:
        m = STABLE.search(text, 1, overlap - 1)
        if m is None:
            return 0, False
        start = m.start()
    ids = encoder.ids(text[start:])
    if part == parts - 1:
        return len(ids), True
    cut_at = splice(encoder, text, ids, start, chunk, len(text))
    first = STABLE.search(text, chunk + 1, len(text) - 1)
    if cut_at is None or first is None or cut_at[1] != first.start():
        return 0, False
    return cut_at[0], True


def count_tokens(docs: DataFrame, chunk: int = CHUNK, overlap: int = OVERLAP, limit: int = LIMIT) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit for each row of docs."""
    rows = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).withColumn("n_bytes", F.octet_length("text").cast("long")).withColumn("row", F.xxhash64("text"))
    schema = "doc_id long, row long, n_bytes long, part int, tokens long, sound boolean"
    short = rows.where(F.char_length("text") <= chunk)
    long = rows.where(F.char_length("text") > chunk)
    counted = chunks(short, chunk, overlap).mapInArrow(count_chunks(chunk, overlap), schema).select("doc_id", "n_bytes", F.col("tokens").alias("n_tokens"))
    # Chunks of one text meet again by id and text; a repeated row has each chunk as often, so sums are divided.
    todo, wide, done = long, overlap, []
    while True:
        step = cut(chunks(todo, chunk, wide).repartition(F.col("doc_id"), F.col("row"), F.col("part")).mapInArrow(count_chunks(chunk, wide), schema))
        whole = step.groupBy("doc_id", "row", "n_bytes").agg(F.sum("tokens").alias("tokens"), F.min("sound").alias("sound"), F.sum((F.col("part") == 0).cast("long")).alias("times"))
        done.append(whole.where("sound").select("doc_id", "n_bytes", (F.col("tokens") / F.col("times")).cast("long").alias("n_tokens"), F.explode(F.sequence(F.lit(1), F.col("times").cast("int"))).alias("copy")).drop("copy"))
        failed = step.where("not sound").select("doc_id", "row").distinct()
        if failed.isEmpty():
            break
        todo = long.join(failed, (long["doc_id"].eqNullSafe(failed["doc_id"])) & (long["row"] == failed["row"]), "left_semi")
        wide *= WIDEN
        if wide >= chunk:  # overlaps as wide as chunks: longer chunks from here on
            chunk *= WIDEN
    for part in done:
        counted = counted.unionByName(part)
    return counted.withColumn("over_limit", F.col("n_tokens") > limit)
