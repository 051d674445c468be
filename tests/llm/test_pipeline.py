from pyspark.sql import functions as F

import corpus_pipeline
from sdsearch.llm import exact_dedup, simhash


def test_stages_act_on_all_that_was_kept(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").cache()
    columns = docs.columns
    kept = corpus_pipeline.language(spark, docs, sf)
    assert kept.columns == columns
    once = corpus_pipeline.exact_copies(spark, kept, sf)
    keepers = {r["doc_id"] for r in exact_dedup.duplicates(kept).where("kept").collect()}
    assert {r["doc_id"] for r in once.collect()} == keepers
    near = corpus_pipeline.near_copies(spark, once, sf)
    assert {r["doc_id"] for r in near.collect()} == {r["component_id"] for r in simhash.near_duplicates(once).collect()}
    clean = corpus_pipeline.personal_data(spark, near, sf)
    assert clean.columns == columns and clean.count() == near.count()
    assert not clean.where("text rlike '[a-z]@[a-z]'").count()


def test_run_packs_the_rest(spark, sf):
    out = corpus_pipeline.run(spark, sf)
    assert out.columns == ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"]
    assert out.groupBy("sequence_id").sum("length").where("`sum(length)` > 4096").count() == 0


def test_a_null_row_goes_through(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").limit(20)
    rows = docs.union(spark.createDataFrame([(None, None, None, None, None)] * 2, docs.schema))
    counts = {name: stage(spark, rows, sf).count() for name, stage in corpus_pipeline.STAGES}
    equal = {r["text_sha256"] for r in exact_dedup.duplicates(rows).collect()}
    assert counts["personal_data"] == 22 and counts["exact_copies"] == len(equal) and 0 < counts["near_copies"] <= len(equal)
    assert 15 < counts["language"] <= 20 <= counts["packed"]


def test_an_empty_table_gives_empty_stages(spark, sf):
    none = spark.read.parquet(f"{sf}/documents.parquet").limit(0)
    assert [stage(spark, none, sf).count() for _, stage in corpus_pipeline.STAGES] == [0] * 5


def test_very_long_texts_go_through(spark):
    long = " ".join(f"the word of {k}" for k in range(60_000))
    docs = spark.createDataFrame([(1, long, "en", "w", len(long)), (2, long + " ", "en", "w", len(long)), (3, "the word of a short one", "en", "w", 1), (5, "the word", "en", "w", 1)], "doc_id long, text string, lang string, source string, n_chars long")
    once = corpus_pipeline.exact_copies(spark, docs, "")
    assert sorted(r["doc_id"] for r in once.select("doc_id").collect()) == [2, 3, 5]
    assert corpus_pipeline.near_copies(spark, once, "").count() == 3
    assert corpus_pipeline.packed(spark, corpus_pipeline.personal_data(spark, once, ""), "").where("doc_id = 2").count() > 10


def test_one_row_of_each_group_of_near_copies_stays(spark):
    body = [f"word{k}" for k in range(3000)]
    near = lambda k: " ".join(body[:k] + [f"other{k}"] * 2 + body[k:])
    rows = [(4, near(10)), (4, near(2900)), (4, near(10)), (None, near(1500)), (4, "apart one two three"), (None, "apart four five six"), (None, "apart four five six"), (7, None), (8, "")]
    docs = spark.createDataFrame([(d, t, "en", "web", len(t or "")) for d, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    named = docs.select(F.monotonically_increasing_id().alias("doc_id"), "text")
    groups = len({r["component_id"] for r in simhash.near_duplicates(named).collect()})
    assert len({r["fingerprint"] for r in simhash.near_duplicates(named).collect()}) > groups == 4
    got = corpus_pipeline.near_copies(spark, docs, "").collect()
    assert len(got) == groups and sorted(r["text"] for r in got if r["text"] and r["text"].startswith("apart")) == ["apart four five six", "apart one two three"]
    assert [r["doc_id"] for r in got if "word1 " in (r["text"] or "")] == [4] and [r["doc_id"] for r in got if not r["text"]] == [7]


def test_rows_of_one_or_no_id_stay_if_their_texts_differ(spark):
    texts = [(1, "alpha"), (1, "beta"), (1, "gam ma"), (2, "alpha"), (None, "delta"), (None, "epsilon"), (None, "del ta"), (0, "gamma"), (3, None), (4, " "), (5, "beta")]
    docs = spark.createDataFrame([(d, t, "en", "web", len(t or "")) for d, t in texts], "doc_id long, text string, lang string, source string, n_chars long")
    once = corpus_pipeline.exact_copies(spark, docs, "")
    assert once.columns == docs.columns
    assert sorted((r["doc_id"] or 0, r["text"]) for r in once.collect()) == [(0, "del ta"), (0, "epsilon"), (1, "alpha"), (1, "beta"), (1, "gam ma"), (4, " ")]
