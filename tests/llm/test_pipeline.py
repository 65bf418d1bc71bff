"""The pipeline's stages take effect and keep what is clean."""

import numpy as np
from pyspark.sql import functions as F

import corpus_pipeline
from corrjoin.llm import linededup, minhash, mixing
from corrjoin.llm.common import table
from corrjoin.llm.queries import ORACLES, QUERIES

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def test_stages_on_the_smallest_table(spark, sf):
    docs = table(spark, sf, "documents")
    columns = docs.columns
    step = corpus_pipeline.identify_language(spark, docs, sf)
    assert step.columns == columns and step.count() == docs.where(F.col("text").rlike(r"\p{L}")).count()
    lines = corpus_pipeline.delete_repeated_lines(spark, step, sf)
    assert lines.columns == columns
    want = linededup.dedup(step).where("size(removed) = 0 or size(removed) < n_lines").select("doc_id", "clean_text")
    assert sorted(map(tuple, lines.select("doc_id", "text").collect())) == sorted(map(tuple, want.collect()))
    one = corpus_pipeline.keep_one_of_near_copies(spark, lines, sf)
    kept = {r.doc_id for r in minhash.similar(lines).where("kept").collect()}
    assert sorted(r.doc_id for r in one.collect()) == sorted(kept)
    mixed = corpus_pipeline.mix_sources(spark, one, sf)
    assert mixed.columns == columns
    copies = {r.doc_id: r.mix_copies for r in mixing.with_copies(one, mixing.words(F.col("text"))).collect()}
    assert {r.doc_id: r["count"] for r in mixed.groupBy("doc_id").count().collect()} == {i: c for i, c in copies.items() if c}
    packed = corpus_pipeline.pack_sequences(spark, mixed, sf)
    assert packed.select("doc_id").distinct().count() == mixed.select("doc_id").distinct().count()


def test_run_equals_its_stages(spark, sf):
    docs = table(spark, sf, "documents")
    for _, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, sf)
    pieces = lambda df: sorted(map(tuple, df.groupBy("doc_id", "doc_tokens").agg(F.sum("length").alias("n")).collect()))
    assert pieces(corpus_pipeline.run(spark, sf)) == pieces(docs)


def test_repeated_rows_and_copies(spark, sf):
    rng = np.random.default_rng(1)
    text = " ".join(f"w{x}" for x in rng.integers(0, 1 << 30, 80))
    rows = [(1, text, "en", "a", 1), (1, text, "en", "a", 1), (2, text + " end", "en", "a", 1), (3, "other words", None, None, 1), (4, None, None, None, None)]
    docs = spark.createDataFrame(rows, DOCS)
    got = corpus_pipeline.keep_one_of_near_copies(spark, docs, sf)
    assert sorted(r.doc_id for r in got.collect()) == [1, 3, 4]
    empty = docs.limit(0)
    for _, stage in corpus_pipeline.STAGES:
        empty = stage(spark, empty, sf)
    assert empty.count() == 0


def test_stages_pass_columns_of_any_name(spark, sf):
    """Columns with the names that operators give their results come out of every stage as they went in."""
    names = ["lang_pred", "score", "removed", "n_lines", "clean_text", "mix_size", "mix_copies", "mix_source", "mix_copy", "Mix_Rate", "row", "id", "mark", "spans", "held", "a.b", "c`d", "part", "bucket"]
    line = " ".join(f"w{i}" for i in range(60))
    rows = [(1, "first\n" + line, "en", "a", 3), (2, "second\n" + line, "de", "a", 3), (3, "a text of its own", None, None, None), (3, "a text of its own", None, None, None), (None, "without id", "en", "b", 1)]
    docs = spark.createDataFrame([(*r, *[f"{n} {r[0]}" for n in names]) for r in rows], f"{DOCS}, " + ", ".join(f"`{n.replace('`', '``')}` string" for n in names))
    step = docs
    for name, stage in corpus_pipeline.STAGES[:-1]:
        step = stage(spark, step, sf)
        assert step.columns == docs.columns, name
        for r in step.collect():
            assert list(r)[5:] == [f"{n} {r.doc_id}" for n in names], name
    assert {r.doc_id: r.text for r in step.collect() if r.doc_id in (1, 2)}.get(2, "second") == "second"
    assert corpus_pipeline.pack_sequences(spark, docs, sf).count() > 0


def test_ten_queries_are_registered():
    assert sorted(int(q.split("_")[0][2:]) for q in QUERIES) == list(range(1, 11))
    assert set(ORACLES) <= set(QUERIES)
