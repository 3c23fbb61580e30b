"""Language identification and the n-gram join against brute force."""

import re

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from edgeloom.llm import langid, ngram_join
from edgeloom.llm.components import connected_components


@settings(max_examples=50, deadline=None)
@given(st.text("abc ", min_size=1, max_size=40), st.text("abcd ", max_size=40))
def test_phrases_are_longest_matches(labelled, text):
    parser = langid.Parser({"x": labelled})
    import numpy as np

    model = parser.symbols(np.frombuffer(labelled.encode(), np.uint8)).tobytes()
    rest, want = parser.symbols(np.frombuffer(text.encode(), np.uint8)).tobytes(), 0
    while rest:
        n = 1
        while n < len(rest) and rest[: n + 1] in model:
            n += 1
        rest, want = rest[n:], want + 1
    assert parser.phrases([text])[0][0, 0] == want


def test_language_query(spark, data):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    rows = langid.identify(docs).join(docs.select("doc_id", "lang"), "doc_id").collect()
    held = [r for r in rows if r.held_out]
    assert len(held) > 100 and sum(r.lang == r.lang_pred for r in held) >= 0.97 * len(held)
    model = langid.fit(docs)
    odd = spark.createDataFrame([(1, None), (2, ""), (3, "123 %%% ²"), (None, "the thing and the other"), (5, "日本")], "doc_id long, text string")
    out = {r.doc_id: r for r in langid.identify(odd, model).collect()}
    assert all(out[i].lang_pred == "und" and out[i].score == 0 for i in (1, 2, 3))
    assert out[None].lang_pred == "en" and not out[None].held_out and out[5].lang_pred != "und"
    empty = docs.limit(0)
    assert langid.identify(empty).count() == 0
    assert {r.lang_pred for r in langid.identify(odd, ()).collect()} == {"und"}


def test_choose_bands():
    bands, rows = ngram_join.choose_bands(0.8, 0.99999, 160)
    assert 1 - (1 - 0.8**rows) ** bands >= 0.99999 and bands * rows <= 160


def brute(rows, n=5, threshold=0.8):
    sets = {}
    for i, t in rows:
        w = re.findall(r"(?:[^\W_]|[^\x00-\x7f])+", (t or "").lower())
        sets[i] = {tuple(w[k : k + n]) for k in range(max(1, len(w) - n + 1))} if w else set()
    ids = sorted(sets)
    links, root = {i: 0 for i in ids}, {i: i for i in ids}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for k, a in enumerate(ids):
        for b in ids[k + 1 :]:
            common = len(sets[a] & sets[b])
            if common and common >= threshold * (len(sets[a]) + len(sets[b]) - common) - 1e-9:
                links[a] += 1
                links[b] += 1
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    return {i: (find(i), links[i]) for i in ids}


@pytest.mark.parametrize("small,block", [(12, 64), (2, 8)])
def test_join_against_brute_force(spark, small, block):
    rows = [(r.doc_id, r.text) for r in spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text").collect()]
    base = [f"word{k}" for k in range(60)]
    rows += [(10_000 + i, " ".join(base[:i] + ["changed"] + base[i + 1 :])) for i in range(50)]
    rows += [(20_000, None), (20_001, ""), (20_002, "... ---"), (20_003, "one two"), (20_004, "One, TWO"), (20_005, "two one")]
    docs = spark.createDataFrame([(i, t, "c") for i, t in rows], "doc_id long, text string, grams string")
    got = {r.doc_id: (r.class_id, r.n_links) for r in ngram_join.near_duplicates(docs, small=small, block=block).collect()}
    assert got == brute(rows)


def test_keep_one(spark):
    docs = spark.createDataFrame([(1, "a b c d e f", 0), (2, "a b c d e f", 0), (3, None, 0), (4, "", 0), (None, "a b c d e f", 0)], "doc_id long, text string, rep int")
    kept = ngram_join.keep_one(docs)
    assert kept.columns == docs.columns and sorted(str(r.doc_id) for r in kept.collect()) == ["1", "3", "4", "None"]
    assert ngram_join.keep_one(docs.limit(0)).count() == 0


def test_components(spark):
    edges = [(i, i + 1) for i in range(30)] + [(100, 101), (102, 101), (7, 7)]
    out = {r.node: r.root for r in connected_components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert out == {i: 0 for i in range(31)} | {100: 100, 101: 100, 102: 100}


@settings(max_examples=200, deadline=None)
@given(st.text("ab Z1_-́é中。、，　กั—²½σΣ\n", max_size=40), st.integers(1, 9))
def test_sets_do_not_depend_on_the_stretch(text, stretch):
    whole, cut = ngram_join.shingle_set(text, stretch=1 << 20), ngram_join.shingle_set(text, stretch=stretch)
    assert whole.tolist() == cut.tolist()
