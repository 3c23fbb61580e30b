"""A training-data pipeline of five stages over ``documents``.

Every stage works on all that its predecessor kept.  All but the last return the columns of ``documents``;
the last returns the pieces of packed sequences.  :func:`run` writes each stage's result as Parquet in the
shared folder and rereads it as the next one's input, so a lost executor never costs more than one stage.

A document is a row: ids may be null or repeated, and every decision is made on the row's own text.  Rows with
another id or text never go along with a rejected one; rows without an id are never near copies of others.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from edgeloom.llm import exact_dedup, langid, mixing, ngram_join, packing
from edgeloom.storage import scratch_path, scratch_scope

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in a language that the identifier knows; those without text or without a letter go."""
    return langid.keep_known(docs.select(*COLUMNS))


def exact_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of texts that are equal without white space."""
    return exact_dedup.keep_first(docs).select(*COLUMNS)


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group linked by 5-word shingles at a similarity of 0.8 or more; those without an id stay."""
    return ngram_join.keep_one(docs).select(*COLUMNS)


def source_mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sources mixed to their target weights; a document that is taken several times is several rows."""
    return mixing.take_documents(docs).select(*COLUMNS)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of packed training sequences."""
    return packing.pack_documents(docs)


STAGES = [
    ("language ID", language_id),
    ("exact dedup", exact_copies),
    ("n-gram Jaccard join", near_copies),
    ("mixing", source_mix),
    ("packing", packed),
]

#: Language identification and the similarity join can't be said in SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (_, stage) in enumerate(STAGES[:-1]):
        path = scratch_path(spark, f"pipeline-{k}")
        with scratch_scope():  # a stage's own tables go when its result is written
            out = stage(spark, docs, sf_dir)
            out.write.parquet(path)
        docs = spark.read.schema(out.schema).parquet(path)
    return STAGES[-1][1](spark, docs, sf_dir)
