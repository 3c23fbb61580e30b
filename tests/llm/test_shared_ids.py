"""Stages of the pipeline on rows with null and repeated ids."""

import corpus_pipeline as pipeline
from edgeloom.llm import ngram_join

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def rows_of(texts):
    return [(i, t, "en", "src", len(t) if t else 0) for i, t in texts]


def test_language_id_judges_rows(spark):
    prose = "the thing and the other of it were there"
    docs = spark.createDataFrame(rows_of([(None, "123 %%"), (None, prose), (None, None), (7, "..."), (7, prose + " too"), (8, prose), (9, "42")]), SCHEMA)
    kept = pipeline.language_id(spark, docs, "")
    assert kept.schema == docs.schema
    assert sorted((str(r.doc_id), r.text) for r in kept.collect()) == [("7", prose + " too"), ("8", prose), ("None", prose)]


def test_near_copies_judge_rows(spark):
    base = [f"word{k}" for k in range(60)]
    near = " ".join(base[:30] + ["changed"] + base[31:])
    alone = " ".join(f"other{k}" for k in range(60))
    texts = [(1, " ".join(base)), (5, near), (5, alone), (5, "..."), (None, near), (None, alone + " x"), (6, near.upper()), (2, "a b c d e f"), (2, "A, b c d e f"), (3, "q r s t u v"), (3, "q r s t u v")]
    docs = spark.createDataFrame(rows_of(texts), SCHEMA)
    kept = sorted((str(r.doc_id), r.text) for r in pipeline.near_copies(spark, docs, "").collect())
    two = next(t for i, t in kept if i == "2")
    assert two in ("a b c d e f", "A, b c d e f")
    assert kept == sorted([("1", texts[0][1]), ("5", alone), ("5", "..."), ("None", near), ("None", alone + " x"), ("2", two), ("3", "q r s t u v")])
    got = sorted((r.doc_id or 0, r.class_id or 0, r.n_links) for r in ngram_join.near_duplicates(docs).collect())
    assert got == sorted([(1, 1, 2), (5, 1, 2), (5, 5, 0), (5, 5, 0), (0, 0, 0), (0, 0, 0), (6, 1, 2), (2, 2, 1), (2, 2, 1), (3, 3, 1), (3, 3, 1)])


def test_near_copies_in_large_buckets(spark):
    """Different texts under one id, compared in block pairs."""
    base = [f"word{k}" for k in range(60)]
    copies = [(7, " ".join(base[:i] + ["changed"] + base[i + 1 :])) for i in range(40)]
    docs = spark.createDataFrame(rows_of(copies + [(7, " ".join(f"other{k}" for k in range(60)))]), SCHEMA)
    kept = ngram_join.keep_one(docs, small=2, block=8).collect()
    assert len(kept) == 2 and sum(r.text.startswith("other") for r in kept) == 1
