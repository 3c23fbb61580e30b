"""Operators whose main path is SQL only: edge cases and comparison with DuckDB."""

import duckdb
import pytest
from pyspark.sql import functions as F

from edgeloom.llm import exact_dedup, licenses, mixing, queries

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, size long, key string"
ODD = [
    (1, None, "en", "a", 0, 9, "k"),
    (2, "", None, None, 0, 9, "k"),
    (3, "one two three\tfour", "en", "b", 1, 9, "k"),
    (3, "one two three\tfour", "en", "b", 1, 9, "k"),
    (4, "onetwo three four ", "en", "a", 1, 9, "k"),
    (None, "x " * 5000, "en", "c", 1, 9, "k"),
    (6, "Copyright 2020 Somebody\nReleased under the MIT Licence!", "en", "c", 1, 9, "k"),
    (7, "LICENSED  under CC BY-NC 4.0", "en", None, 1, 9, "k"),
]


def run(spark, name, rows, tmp_path):
    path = str(tmp_path)
    spark.createDataFrame(rows, SCHEMA).write.parquet(f"{path}/documents.parquet")
    got = queries.QUERIES[name](spark, path)
    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM '{path}/documents.parquet/*.parquet'")
    want = con.execute(queries.oracles()[name]).fetchall()
    columns = [d[0] for d in con.description]
    return sorted(map(tuple, got.select(*columns).collect()), key=repr), sorted(want, key=repr)


@pytest.mark.parametrize("name", ["op6_license_scan", "op10_exact_dedup"])
@pytest.mark.parametrize("rows", [ODD, []])
def test_against_sql(spark, name, rows, tmp_path):
    got, want = run(spark, name, [r for r in rows if name != "op10_exact_dedup" or r[0] is not None], tmp_path)
    assert got == want


def test_mixing_against_sql(spark, tmp_path):
    rows = [(i, "w " * (1 + i * 7 % 23), "en", ["a", "b", None, "c", "d"][min(4, i % 9)], 1, 1, "") for i in range(400)]
    got, want = run(spark, "op1_mixing", rows, tmp_path)
    assert got == want


def test_mixing_targets_and_edges(spark):
    docs = spark.createDataFrame(ODD, SCHEMA)
    out = mixing.mix_sizes(docs).collect()
    assert len(out) == len(ODD)
    assert all(r.taken <= 3 * r["size"] for r in out)
    assert mixing.mix_sizes(docs.limit(0)).count() == 0
    # two sources: the first would get more than 3 times its size, the excess goes to the second
    docs = spark.createDataFrame([(i, "w", "en", "a" if i < 10 else "b", 1, 1, "") for i in range(1000)], SCHEMA)
    targets = {r.source: r.target for r in mixing.mix_sizes(docs).select("source", "target").distinct().collect()}
    assert targets == {"a": 30.0, "b": 970.0}
    taken = {r.source: r.t for r in mixing.mix_sizes(docs).groupBy("source").agg(F.sum("taken").alias("t")).collect()}
    assert taken == {"a": 30, "b": 970}
    kept = mixing.take_documents(docs)
    assert kept.columns == docs.columns and kept.filter("source = 'a'").count() == 30 and kept.filter("source = 'b'").count() == 970


def test_dedup_chains_collisions(spark):
    rows = [(i, f"text {i % 7}" + " " * (i % 3), "en", "a", 1, 1, "") for i in range(60)] + [(None, "text 1", "en", "a", 1, 1, "")]
    docs = spark.createDataFrame(rows, SCHEMA)
    strong = {tuple(r) for r in exact_dedup.dedup_index(docs).collect()}
    weak = {tuple(r) for r in exact_dedup.dedup_index(docs, key=lambda n: F.xxhash64(F.length(n)), digest=lambda n: F.lit("same")).collect()}
    assert strong == weak
    assert sum(r[3] for r in strong) == 7


def test_directory_splits_only_overfull_buckets(spark):
    rows = [(i,) for i in range(2000)]
    chains = spark.createDataFrame(rows, "i long").select(F.xxhash64("i").alias("key"))
    buckets = exact_dedup.directory(chains, capacity=100, max_depth=10).orderBy("lo").collect()
    assert sum(b.chains for b in buckets) == 2000 and all(b.chains <= 100 for b in buckets)
    assert buckets[0].lo == 0 and buckets[-1].hi == 1023
    assert all(a.hi + 1 == b.lo for a, b in zip(buckets, buckets[1:]))
    assert len({b.depth for b in buckets}) >= 1


def test_keep_first_with_repeated_ids(spark):
    docs = spark.createDataFrame(ODD, SCHEMA)
    kept = exact_dedup.keep_first(docs)
    assert kept.columns == docs.columns
    # 2 equals 1 (empty), both rows of id 3 and id 4 are equal without white space
    assert sorted(str(r.doc_id) for r in kept.collect()) == ["1", "3", "6", "7", "None"]


def test_licence_texts(spark):
    mit = next(t for n, t in licenses.LICENCES if n == "MIT" and len(t) > 500)
    docs = spark.createDataFrame([(1, "Copyright (c) 2001 A B\n\n" + mit.upper().replace("LICENSE", "LICENCE")), (2, mit + " more")], "doc_id long, text string")
    out = {r.doc_id: r.licence for r in licenses.scan(docs).collect()}
    assert out == {1: "MIT", 2: None}
