"""Edge cases of the dealt operators: repeated and null ids, clashing names, results that must not depend on block sizes."""

import pyarrow.parquet as pq
from edgeloom import _tokenizer_assets
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from edgeloom.llm import exact_dedup, html_extract, langid, ngram_join, ogg, packing, warc

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


@settings(deadline=None, max_examples=40)
@given(st.lists(st.text("abc ", max_size=120), min_size=1, max_size=5), st.integers(1, 40))
def test_phrases_do_not_depend_on_blocks(texts, block):
    parser = langid.Parser({"x": "abcabcaacbbabcacbacabcbabc", "y": "aaaabbbbccccaaaa bbbb"})
    whole, short = parser.phrases(texts, 1 << 20), parser.phrases(texts, block)
    assert (whole[0] == short[0]).all() and (whole[1] == short[1]).all()


def test_language_ties_and_clashing_names(spark):
    rows = [(1, "abcabc", "b", 1), (2, "abcabc", "a", 2), (3, "abcabc", None, 3), (3, "abcabc", None, 3)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, score long")
    out = langid.identify(docs, (("a", "abcabc"), ("b", "abcabc"))).collect()
    assert [r.lang_pred for r in out] == ["a"] * 4 and all(r.score == 0.0 for r in out)
    assert langid.keep_known(docs, (("a", "abcabc"),)).count() == 4


@pytest.mark.parametrize("text", ["", "a<|endoftext|>b", "<|endoftext|>", "plain words, 123!", "x" * 3000, "naïve café – “quoted”", "日本語 text nbsp", "<s> </s> <unk>"])
def test_ids_are_those_of_the_tokenizer_file(text):
    plain = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    assert packing.encoder()(text) == plain.encode(text, add_special_tokens=False).ids


def test_ids_on_all_given_texts():
    plain = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    encode = packing.encoder()
    for batch in pq.ParquetFile("/root/testdata/sf0.1/documents.parquet").iter_batches(2000, columns=["text"]):
        texts = [t or "" for t in batch.column(0).to_pylist()]
        assert [encode(t) for t in texts] == [e.ids for e in plain.encode_batch(texts, add_special_tokens=False)]


def test_packing_of_repeated_and_null_ids_with_clashing_names(spark):
    rows = [(1, "one two", 5, 6), (1, "one two", 5, 6), (None, "three", 7, 8), (None, None, 7, 8)]
    out = packing.pack_documents(spark.createDataFrame(rows, "doc_id long, text string, g long, sequence_id long")).collect()
    assert sorted(str(r.doc_id) for r in out if r.start == 0) == ["1", "1", "None", "None"]
    assert all(r.start == 0 and r.length == r.doc_tokens for r in out) or sum(r.length for r in out) == sum(r.doc_tokens for r in out if r.start == 0)


def test_media_of_null_and_repeated_rows(spark):
    rows = [(None, "same", "x"), (None, "same", "y"), (2, None, "x"), (2, "", "z")]
    out = ogg.media_features(ogg.to_media(spark.createDataFrame(rows, "doc_id long, text string, media string"))).collect()
    assert len(out) == 4 and len({r.media_sha256 for r in out}) == 2 and sum(r.doc_id is None for r in out) == 2


def test_archives_of_repeated_leading_ids(spark):
    page = "<html>" + "x" * 1200 + "</html>"
    rows = [(9, "u", page), (9, "u", page), (3, "u", page), (1, "u", None), (2, "u", "")]
    out = warc.archive_pages(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()
    assert len(out) == 5
    assert {(r.page_id, r.record_type, r.refers_to) for r in out if r.page_id in (1, 2, 3)} == {(1, "response", None), (2, "response", None), (3, "revisit", 9)}


def test_extraction_of_long_and_repeated_pages(spark):
    long = "<html><body><article>" + "".join(f"<p>Paragraph {i} holds a full sentence of plain words, and then some more of them.</p>" for i in range(3000)) + "</article></body></html>"
    out = html_extract.extract(spark.createDataFrame([(1, "u", long), (1, "u", long), (2, None, None), (3, "u", "")], "page_id long, url string, html string")).collect()
    texts = [r.text for r in out if r.page_id == 1]
    assert len(texts) == 2 and texts[0] == texts[1] and texts[0].count("\n\n") == 2999
    assert all(r.text == "" and r.n_chars == 0 for r in out if r.page_id != 1)


def test_dedup_of_null_ids_against_brute_force(spark):
    rows = [(None, "a b", "x", None, 3), (None, "ab", "x", None, 2), (4, "ab ", "x", None, 3), (5, "c", "x", None, 1), (None, "c", "x", None, 1)]
    docs = spark.createDataFrame(rows, SCHEMA)
    out = sorted((str(r.doc_id), r.keep_id, r.group_size, r.kept) for r in exact_dedup.dedup_index(docs).collect())
    # equal lengths: the smallest id stays, and null comes last
    assert out == sorted([("None", 4, 3, False), ("None", 4, 3, False), ("4", 4, 3, True), ("5", 5, 2, True), ("None", 5, 2, False)])


def test_lookup_goes_through_split_buckets(spark):
    rows = [(i, f"text {i % 700}" + " " * (i % 3), "en", "a", 1) for i in range(2000)]
    docs = spark.createDataFrame(rows, SCHEMA)
    index, directory, depth = exact_dedup.build_index(exact_dedup.entries_of(docs), capacity=50)
    buckets = {r.bucket: r.depth for r in directory.collect()}
    assert len(buckets) > 8 and len({r.bucket for r in index.select("bucket").collect()}) == len(buckets) and depth >= 12
    assert {tuple(r) for r in exact_dedup.dedup_index(docs, capacity=50).collect()} == {tuple(r) for r in exact_dedup.dedup_index(docs).collect()}
    clash = docs.withColumn("_sha", F.lit("x")).withColumn("bucket", F.lit(1)).withColumn("norm", F.lit("n"))
    kept = exact_dedup.keep_first(clash.union(clash), capacity=50)
    assert kept.columns == clash.columns and kept.count() == 700


def test_join_on_empty_table_and_clashing_names(spark):
    docs = spark.createDataFrame([(1, "a b c d e f g", "x", 1), (2, "a b c d e f g", "y", 2), (3, "", "z", 3)], "doc_id long, text string, set_key string, rep long")
    assert sorted((r.doc_id, r.class_id, r.n_links) for r in ngram_join.near_duplicates(docs).collect()) == [(1, 1, 1), (2, 1, 1), (3, 3, 0)]
    assert ngram_join.near_duplicates(docs.limit(0)).count() == 0
    assert sorted(r.doc_id for r in ngram_join.keep_one(docs).select("doc_id", "rep").collect()) == [1, 3]
