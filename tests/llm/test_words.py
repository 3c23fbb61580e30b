"""Words of the n-gram join against rules written down apart from it."""

import random
import unicodedata

import numpy as np

from edgeloom.llm import ngram_join

ALONE = ("CJK", "HIRAGANA", "KATAKANA", "THAI", "LAO", "KHMER", "MYANMAR", "BOPOMOFO", "IDEOGRAPHIC")


def words(text):
    out, joins = [], False
    for c in text.lower():
        kind = unicodedata.category(c)
        if kind[0] == "M" and out and joins is not None:
            out[-1] += c
        elif kind[0] in "LNM":
            alone = kind[0] == "L" and unicodedata.name(c, "").startswith(ALONE)
            if joins and not alone:
                out[-1] += c
            else:
                out.append(c)
            joins = not alone
        else:
            joins = None
    return out


def grams(text, n=5):
    w = words(text)
    return {tuple(w[i : i + n]) for i in range(max(1, len(w) - n + 1))} if w else set()


def similarity(a, b):
    return len(a & b) / len(a | b)


def test_words_of_random_texts():
    rng = random.Random(5)
    letters = "ab1_ -.é́ —’“中文かカー、。　กำ่ລ가हिं½²𠀀😀ßİ̀"
    for _ in range(400):
        a = "".join(rng.choice(letters) for _ in range(rng.randrange(60)))
        assert len(ngram_join.shingle_set(a)) == len(grams(a)), a
        assert len(ngram_join.shingle_set(a, 1)) == len(grams(a, 1)), a


def test_punctuation_beyond_ascii_separates():
    base = [f"word{k}" for k in range(40)]
    plain = ngram_join.shingle_set(" ".join(base))
    for mark in (" ", " — ", "—", "” “", "　", "。", "…"):
        assert np.array_equal(plain, ngram_join.shingle_set(mark.join(base))), mark


def test_near_copies_without_spaces(spark):
    rng = random.Random(1)
    text = "".join(chr(rng.randrange(0x4E00, 0x9FA5)) + ("、" if i % 9 == 8 else "。" if i % 23 == 22 else "") for i in range(200))
    thai = "".join(chr(rng.randrange(0x0E01, 0x0E2E)) + rng.choice(["", "ิ", "่"]) for _ in range(200))
    rows = [(1, text), (2, text[:100] + "変" + text[101:]), (3, thai), (4, thai + "ก"), (5, text[::-1])]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r.doc_id: r.class_id for r in ngram_join.near_duplicates(docs).collect()}
    assert similarity(grams(rows[0][1]), grams(rows[1][1])) >= 0.8 and similarity(grams(thai), grams(rows[3][1])) >= 0.8
    assert got == {1: 1, 2: 1, 3: 3, 4: 3, 5: 5}
