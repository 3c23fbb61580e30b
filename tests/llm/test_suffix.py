"""Induced sorting and the removal of repeated strings against brute force."""

from collections import Counter
from hashlib import sha256

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from edgeloom.llm import induced_sort, suffix_dedup


@settings(max_examples=150, deadline=None)
@given(st.lists(st.integers(1, 3), max_size=60), st.sampled_from([2, 5, 1000]), st.booleans())
def test_suffix_order(tmp_path_factory, symbols, memory, double):
    text = symbols + [9] + symbols if double else symbols
    text = [*text, 0]
    order = sorted(range(len(text)), key=lambda i: text[i:])
    common = [0]
    for a, b in zip(order, order[1:]):
        k = 0
        while text[a + k] == text[b + k]:
            k += 1
        common.append(k)
    positions, following = induced_sort.suffix_order(np.array(text), str(tmp_path_factory.mktemp("s")), memory)
    assert list(positions) == order and list(induced_sort.common_with_previous(following)) == common


def brute(texts, span):
    data = [(t or "").encode() for t in texts]
    seen = Counter(d[i : i + span] for d in data for i in range(len(d) - span + 1))
    out = []
    for d in data:
        gone = bytearray(len(d))
        for i in range(len(d) - span + 1):
            if seen[d[i : i + span]] > 1:
                gone[i : i + span] = b"\1" * span
        kept = bytes(b for b, g in zip(d, gone) if not g)
        runs = sum(1 for i, g in enumerate(gone) if g and (i == 0 or not gone[i - 1]))
        out.append((len(d), sum(gone), runs, sha256(kept).hexdigest()))
    return out


@pytest.mark.parametrize("memory,shard", [(1 << 21, 8 << 20), (500, 20_000)])
def test_removal_against_brute_force(spark, memory, shard):
    rows = [(r.doc_id, r.text) for r in spark.read.parquet("/root/testdata/sf0.001/documents.parquet").collect()]
    passage = "".join(chr(97 + (i * i + i // 7) % 26) for i in range(450))
    rows += [(10_000 + i, f"begin {i} " + passage[: 400 + i] + f" end {i * 7}") for i in range(12)]
    rows += [(20_000, None), (20_001, ""), (20_002, "x" * 399), (20_003, "y" * 1000), (20_004, "é" * 300), (20_005, "é" * 300), (20_006, passage), (20_006, passage), (20_007, "ab" * 600), (None, passage)]
    docs = spark.createDataFrame([(i, t, 1) for i, t in rows], "doc_id long, text string, start int")
    got = sorted((str(r.doc_id), r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in suffix_dedup.removal_report(docs, memory=memory, shard_bytes=shard).collect())
    assert got == sorted((str(i), *x) for (i, _), x in zip(rows, brute([t for _, t in rows], 400)))


def test_remove_repeats_keeps_columns(spark):
    docs = spark.createDataFrame([(1, "p" * 500, 7), (2, "short", 8), (3, None, 9)], "doc_id long, text string, k1 int")
    out = suffix_dedup.remove_repeats(docs)
    assert out.columns == docs.columns and {tuple(r) for r in out.collect()} == {(1, "", 7), (2, "short", 8), (3, None, 9)}
    assert suffix_dedup.removal_report(docs.limit(0)).count() == 0


def test_memory_does_not_grow_with_the_text(tmp_path):
    """A text of 40 times ``memory`` symbols: what is held at once does not grow with it (a value and a half per symbol here, less for longer texts)."""
    import tracemalloc

    memory, n = 1 << 12, 160_000
    rng = np.random.default_rng(5)
    text = rng.integers(2, 30, n).astype(np.int16)
    text[100_000:120_000] = text[10_000:30_000]
    text[-1] = 0
    tracemalloc.start()
    positions, following = induced_sort.suffix_order(text, str(tmp_path), memory, True, 400)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 12 * n
    raw = text.astype(">i2").tobytes()
    order = np.array(positions)
    assert (np.sort(order) == np.arange(n)).all()
    for k in range(0, n - 1, 997):
        a, b = raw[2 * order[k] : 2 * order[k] + 900], raw[2 * order[k + 1] : 2 * order[k + 1] + 900]
        assert a <= b
    assert (np.asarray(following) >= 400).sum() >= 19_000


def test_planted_passages_go_and_clean_texts_stay(spark):
    """Passages of 400 bytes and more, in documents that share nothing else."""
    rng = np.random.default_rng(7)
    letters = np.array(list("abcdefghijklmnopqrstuvwxyz "))
    words = lambda n: "".join(rng.choice(letters, n))
    passages = [words(400 + 30 * k) for k in range(20)]
    rows = [(i, f"{words(700)} {passages[i % 20]} {words(500)}") for i in range(120)] + [(1000 + i, words(1500)) for i in range(120)]
    rows += [(2000 + i, f"{words(700)} {passages[0][:399]}{i}{words(300)}") for i in range(3)]  # one byte short of what every other copy shares
    out = {r.doc_id: r for r in suffix_dedup.removal_report(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert all(out[i].n_removed >= 400 + 30 * (i % 20) and out[i].n_spans == 1 for i in range(120))
    assert all(out[i].n_removed == 0 for i in out if i >= 1000)


def test_long_texts_across_stretch_borders():
    """Anchors don't depend on where a long text is cut into stretches."""
    rng = np.random.default_rng(9)
    raw = rng.integers(97, 123, 70_000).astype(np.uint8)
    whole, cut = suffix_dedup.anchors(raw, stretch=1 << 20), suffix_dedup.anchors(raw, stretch=10_000)
    per_start = lambda s: (np.repeat(s[2], s[1]), np.repeat(s[3], s[1]))
    assert all((a == b).all() for a, b in zip(per_start(whole), per_start(cut)))


def test_work_arrays_don_t_grow_with_what_may_be_held(tmp_path, monkeypatch):
    """Naming, inducing and comparing go in pieces of a fixed size, though ``memory`` would hold the whole text."""
    monkeypatch.setattr(induced_sort, "NAMED", 500)
    monkeypatch.setattr(induced_sort, "FEED", 256)
    sizes = {"named": 0, "fed": 0, "compared": 0}

    def spy(name, f, at):
        def run(*args):
            sizes[name] = max(sizes[name], len(args[at]))
            return f(*args)

        return run

    monkeypatch.setattr(induced_sort, "_substring_names", spy("named", induced_sort._substring_names, 1))
    monkeypatch.setattr(induced_sort, "common_prefix", spy("compared", induced_sort.common_prefix, 1))
    monkeypatch.setattr(induced_sort._Inducer, "feed", spy("fed", induced_sort._Inducer.feed, 1))
    text = np.append(np.random.default_rng(3).integers(1, 6, 6000), 0)
    positions, _ = induced_sort.suffix_order(text, str(tmp_path), 1 << 21)
    data = text.tolist()
    assert list(positions) == sorted(range(len(data)), key=lambda i: data[i:])
    assert sizes["named"] <= 500 and sizes["fed"] <= 256 and sizes["compared"] <= 64


def test_a_substring_that_begins_another_and_fills_its_keys(tmp_path):
    """Names of substrings: 9 symbols fill a key here, and a longer substring begins with the same 9."""
    short, long = [3, 4, 5, 6, 7, 6, 5, 4, 4, 9, 2], [3, 4, 5, 6, 7, 6, 5, 4, 4, 3, 1, 8, 2]
    text = [120, *short, *long, *short, 0]
    positions, following = induced_sort.suffix_order(np.array(text), str(tmp_path))
    order = sorted(range(len(text)), key=lambda i: text[i:])
    assert list(positions) == order
    starts, ends = np.array([0, 11]), np.array([8, 21])
    names = induced_sort._substring_names(np.array([*short, *long, 120]), starts, ends)
    assert names[0] > names[1]  # a proper prefix ranks behind


def test_a_passage_of_just_the_span_at_the_end_of_a_text(spark):
    """Its suffix stands between one with the passage and one without its last byte, told apart by the end of a substring."""
    rng = np.random.default_rng(3)
    words = lambda n: "".join(rng.choice(list("etaoinshrdlu "), n))
    passage = words(389) + "z" + "abcdefdcb" + "a"
    texts = [words(500) + "1" + passage, words(700) + "2" + passage + "m" + words(300), words(600) + "3" + passage[:-1] + "q" + words(200)]
    got = suffix_dedup.removal_report(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).orderBy("doc_id").collect()
    assert [tuple(r)[1:] for r in got] == brute(texts, 400) and [r.n_removed for r in got] == [400, 400, 0]
