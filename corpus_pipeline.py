"""A corpus pipeline of five of the operators: documents in, packed training sequences out.

Each stage takes (spark, docs, sf_dir) and works on every row that its predecessor kept; all but the last return
the columns of documents. Each is written as Parquet and read again before the next.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from corrjoin.llm import langid, linededup, minhash, mixing, packing
from corrjoin.llm.common import BROADCAST_ROWS, cut, quoted, shared_folder, unused


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejects documents without a language (`und`: null text or no letter); a null lang takes the predicted one."""
    names = unused(docs.columns, "lang_pred", "score")
    labelled = langid.label(docs, langid.fit(docs), tuple(names)).where(F.col(names[0]) != langid.UNKNOWN)
    return labelled.withColumn("lang", F.coalesce("lang", names[0])).select(*map(quoted, docs.columns))


def delete_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Deletes later copies of line runs. A document of which nothing is left goes; n_chars follows the text."""
    clean, n_lines, removed = names = unused(docs.columns, "clean_text", "n_lines", "removed")
    out = linededup.dedup(docs, names=tuple(names)).where((F.size(removed) == 0) | (F.size(removed) < F.col(n_lines)))
    out = out.withColumn("n_chars", F.when(F.size(removed) > 0, F.char_length(clean).cast("long")).otherwise(F.col("n_chars")))
    return out.withColumn("text", F.col(clean)).select(*map(quoted, docs.columns))


def keep_one_of_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each component stays; of rows with the same doc_id and text, one."""
    gone = cut(minhash.similar(docs).where("not kept").select("doc_id").distinct())
    few = gone.count() <= BROADCAST_ROWS
    left = docs.join(F.broadcast(gone) if few else gone, "doc_id", "left_anti").select(*map(quoted, docs.columns))
    # Rows of one id are looked at together only if there are any such ids.
    twice = cut(docs.where("doc_id is not null").groupBy("doc_id").count().where("count > 1").select("doc_id"))
    if twice.isEmpty():
        return left
    return left.join(twice, "doc_id", "left_anti").unionByName(left.join(twice, "doc_id", "left_semi").dropDuplicates(["doc_id", "text"])).select(*map(quoted, docs.columns))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as often as its source's target asks for; a null text has size 0, a null source is a source of its own, columns pass through."""
    return mixing.mix(docs)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of sequences of every document; a null or empty text is the one id that ends it, columns other than doc_id and text are not read."""
    return packing.pack(docs)


STAGES = [
    ("language_id", identify_language),
    ("line_dedup", delete_repeated_lines),
    ("near_duplicates", keep_one_of_near_copies),
    ("mixing", mix_sources),
    ("packing", pack_sequences),
]

#: Stages with models and sketches are beyond SQL; tests hold the pipeline against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (name, stage) in enumerate(STAGES):
        out = stage(spark, docs, sf_dir)
        if k == len(STAGES) - 1:
            return out
        path = f"{shared_folder(spark)}/pipeline-{uuid.uuid4().hex}/{k}-{name}"
        out.write.parquet(path)
        docs = spark.read.schema(out.schema).parquet(path)
    return docs
