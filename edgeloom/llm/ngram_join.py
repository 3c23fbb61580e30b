"""N-gram Jaccard self-join: MinHash banding, then verification on full n-gram sets.

A document's set holds the hashes of its runs of ``n`` consecutive words; a document of fewer words has one
element, all its words.  Words are runs of letters, digits and their combining marks by Unicode category
(L, N, M), in lower case; everything else separates.  In scripts written without spaces (``UNSPACED``) each
letter with its marks is a word of its own.  Documents with equal sets form a text
class, which goes on as one node whatever its documents' ids.  Rows per band and bands are chosen for a target
recall at the threshold.  Buckets of up to ``small`` representatives give their pairs, which are verified on
the full sets by a native join.  Larger buckets are first merged into supergroups, and each supergroup is
compared in block pairs: a task holds two blocks of sets and returns link counts and a spanning forest,
never the pairs.  No bucket is capped, so every pair that shares a band is verified exactly once.

Edge cases: null texts and texts without words have no set and no link (each its own class); repeated
rows are members of their text class and count as links of each other; rows that share an id but differ in
text belong to the classes of their own texts; null ids get class null and no links; an empty table gives an empty result; further columns are ignored by
:func:`near_duplicates` and kept by :func:`keep_one`.
"""

from __future__ import annotations

import math
import re
import unicodedata
from collections.abc import Iterator
from functools import lru_cache
from hashlib import blake2b

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..storage import broadcast_if_small, discard, materialize
from .components import connected_components

WORDS = 5
SIMILARITY = 0.8
_BASE = np.uint64(0x9E3779B97F4A7C15 | 1)
_WORD_BYTE = np.zeros(256, bool)
for _c in range(256):
    _WORD_BYTE[_c] = _c >= 128 or chr(_c).isalnum()
# Code points of Thai, Lao, Myanmar, Khmer, Tai and Lanna letters, kana, bopomofo and ideographs.
UNSPACED = (
    (0x0E00, 0x0EFF), (0x1000, 0x109F), (0x1780, 0x17FF), (0x1950, 0x19DF), (0x1A20, 0x1AAF), (0x3005, 0x3007), (0x3021, 0x3029),
    (0x3031, 0x303C), (0x3041, 0x312F), (0x31A0, 0x31BF), (0x31F0, 0x31FF), (0x3400, 0x4DBF), (0x4E00, 0x9FFF), (0xA9E0, 0xA9FF),
    (0xAA60, 0xAADF), (0xF900, 0xFAFF), (0xFF66, 0xFF9F), (0x1AFF0, 0x1B16F), (0x20000, 0x3FFFD),
)
#: In texts without a match every byte beyond ASCII belongs to a word, so the byte table is exact.
_BY_CODE_POINT = re.compile("[^\\x00-\\x7f\\w]|[" + "".join(f"{chr(a)}-{chr(b)}" for a, b in UNSPACED) + "]")

#: Characters that separate words under both rules: ASCII without letters and digits, and CJK stops and spaces.
_SEPARATOR = re.compile("[\\x00-/:-@\\[-`{-\\x7f\\u3000-\\u3002\\uff0c\\uff0e]")


def choose_bands(threshold: float = SIMILARITY, recall: float = 0.99999, most_hashes: int = 160) -> tuple[int, int]:
    """(bands, rows): the most rows per band whose bands reach ``recall`` at ``threshold`` within ``most_hashes``."""
    best = (most_hashes, 1)
    for rows in range(1, most_hashes + 1):
        hit = threshold**rows
        bands = 1 if hit >= 1 else math.ceil(math.log(1 - recall) / math.log1p(-hit))
        if bands * rows > most_hashes:
            break
        best = (bands, rows)
    return best


@lru_cache(maxsize=4)
def _powers(size: int) -> tuple[np.ndarray, np.ndarray]:
    inverse = pow(int(_BASE), -1, 1 << 64)
    up, down = np.full(size, _BASE), np.full(size, np.uint64(inverse))
    up[0] = down[0] = 1
    return np.multiply.accumulate(up), np.multiply.accumulate(down)


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


@lru_cache(maxsize=1)
def _classes() -> np.ndarray:
    """Per code point: 0 separates, 1 belongs to a word, 2 is a word of its own, 3 is a mark of what stands before it."""
    kinds = {"L": 1, "N": 1, "M": 3}
    out = np.fromiter((kinds.get(unicodedata.category(chr(c))[0], 0) for c in range(0x110000)), np.uint8, 0x110000)
    for a, b in UNSPACED:
        part = out[a : b + 1]
        lone = np.fromiter((unicodedata.category(chr(c)) != "Nd" for c in range(a, b + 1)), bool, b - a + 1)
        part[(part == 1) & lone] = 2
    return out


def _words_by_code_point(text: str) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of the words, in bytes of UTF-8."""
    points = np.frombuffer(text.encode("utf-32-le"), "<u4")
    kind = _classes()[points]
    base = np.maximum.accumulate(np.where(kind != 3, np.arange(len(kind)), -1))
    of = np.where(base < 0, 1, kind[base])  # a mark is what its base is
    of[(kind == 3) & (of == 0)] = 1  # and a letter where it has none
    mark = (kind == 3) & (base >= 0) & (kind[base] != 0)
    before = np.concatenate(([0], of[:-1]))
    first = (of != 0) & ~mark & ((of == 2) | (before != 1))
    last = np.concatenate((first[1:] | (of[1:] == 0), [True])) & (of != 0)
    at = np.concatenate(([0], np.cumsum(1 + (points >= 0x80) + (points >= 0x800) + (points >= 0x10000))))
    return at[np.flatnonzero(first)], at[np.flatnonzero(last) + 1]


def _words_by_byte(raw: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    word = np.zeros(len(raw) + 2, bool)
    word[1:-1] = _WORD_BYTE[raw]
    edge = np.flatnonzero(word[1:] != word[:-1])
    return edge[::2], edge[1::2]


def _stretches(text: str, size: int) -> Iterator[str]:
    """The text in pieces of ``size`` characters and what follows up to the next separator, so no word is cut."""
    at = 0
    while at < len(text):
        cut = _SEPARATOR.search(text, at + size)
        end = cut.end() if cut else len(text)
        yield text[at:end]
        at = end


def _word_hashes(lower: str) -> np.ndarray:
    raw = np.frombuffer(lower.encode(), np.uint8)
    starts, ends = _words_by_byte(raw) if lower.isascii() or not _BY_CODE_POINT.search(lower) else _words_by_code_point(lower)
    up, down = _powers(1 << max(12, int(len(raw)).bit_length()))
    sums = np.zeros(len(raw) + 1, np.uint64)
    np.cumsum((raw.astype(np.uint64) + np.uint64(1)) * up[: len(raw)], out=sums[1:])
    return _mix((sums[ends] - sums[starts]) * down[starts] + (ends - starts).astype(np.uint64))


def shingle_set(text: str | None, n: int = WORDS, stretch: int = 1 << 16) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the text's word n-grams; ``stretch`` bounds memory, not the result."""
    parts = [_word_hashes(part) for part in _stretches(text.lower(), stretch)] if isinstance(text, str) else []
    words = np.concatenate(parts) if parts else np.zeros(0, np.uint64)
    if not len(words):
        return words
    k = min(n, len(words))
    grams = np.full(len(words) - k + 1, np.uint64(k))
    for i in range(k):
        grams = grams * np.uint64(0xD6E8FEB86659FD93) + words[i : len(words) - k + 1 + i]
    return np.unique(_mix(grams))


def signature(grams: np.ndarray, bands: int, rows: int, seed: int = 1) -> np.ndarray:
    """One key per band: a hash of the band's MinHash values and its number."""
    a, b = _permutations(bands * rows, seed)
    least = np.full(bands * rows, np.uint64(0xFFFFFFFFFFFFFFFF))
    for i in range(0, len(grams), 512):
        np.minimum(least, (grams[i : i + 512, None] * a + b).min(axis=0), out=least)
    keys = np.arange(1, bands + 1, dtype=np.uint64)
    for row in least.reshape(bands, rows).T:
        keys = _mix(keys * np.uint64(0x9FB21C651E98DF25) + row)
    return keys.view(np.int64)


@lru_cache(maxsize=4)
def _permutations(k: int, seed: int) -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.default_rng(seed)
    return rng.integers(0, 1 << 64, k, np.uint64) | np.uint64(1), rng.integers(0, 1 << 64, k, np.uint64)


def signatures(docs: DataFrame, n: int = WORDS, bands: int = 29, rows: int = 5, keyed: bool = True) -> DataFrame:
    """doc_id, text_key (digest of the text, null unless ``keyed``), set_key (digest of the set, null if empty), size, bands (one key each)."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            out = []
            for text in batch["text"]:
                grams = shingle_set(text, n)
                out.append((_set_key(grams), len(grams), signature(grams, bands, rows) if len(grams) else None))
            yield pd.DataFrame({"doc_id": batch["doc_id"].astype("Int64"), "text_key": batch["text_key"], "set_key": [x[0] for x in out], "size": [x[1] for x in out], "bands": [x[2] for x in out]})

    key = text_key() if keyed else F.lit(None).cast("binary")
    return docs.select("doc_id", key.alias("text_key"), "text").mapInPandas(run, "doc_id long, text_key binary, set_key binary, size long, bands array<long>")


def text_key() -> Column:
    return F.unhex(F.sha2(F.col("text").cast("binary"), 256))


def _set_key(grams: np.ndarray) -> bytes | None:
    return blake2b(grams.tobytes(), digest_size=16).digest() if len(grams) else None


def gram_sets(docs: DataFrame, n: int = WORDS) -> DataFrame:
    """doc_id, set_key, grams (the whole set)."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for at in range(0, len(batch), 512):
                part = batch.iloc[at : at + 512]
                grams = [shingle_set(t, n) for t in part["text"]]
                yield pd.DataFrame({"doc_id": part["doc_id"].astype("Int64"), "set_key": [_set_key(g) for g in grams], "grams": [g.view(np.int64) for g in grams]})

    return docs.select("doc_id", "text").mapInPandas(run, "doc_id long, set_key binary, grams array<long>")


def _block_pair(rows: pd.DataFrame, threshold: float) -> pd.DataFrame:
    """Links between (or, for a block with itself, within) two blocks: counts per member and a spanning forest."""
    rows = rows.sort_values("rep", kind="stable").reset_index(drop=True)
    left, right = rows[rows["side"] != 1], rows[rows["side"] != 0]
    both = np.unique(np.concatenate([np.asarray(g, np.int64) for g in left["grams"]]))
    shared = _products(left["grams"], right["grams"], both)
    na, nb = left["size"].to_numpy(np.float64), right["size"].to_numpy(np.float64)
    linked = shared >= threshold * (na[:, None] + nb[None, :] - shared) - 1e-9
    ra, rb = left["rep"].to_numpy(), right["rep"].to_numpy()
    linked &= ra[:, None] < rb[None, :] if (rows["side"] == 2).all() else True
    ca, cb = left["copies"].to_numpy(), right["copies"].to_numpy()
    counts = pd.concat([pd.DataFrame({"a": ra, "links": linked @ cb}), pd.DataFrame({"a": rb, "links": ca @ linked})]).groupby("a", as_index=False)["links"].sum()
    root = {int(x): int(x) for x in rows["rep"]}

    def find(x: int) -> int:
        while root[x] != x:
            root[x] = x = root[root[x]]
        return x

    tree = []
    for i in np.flatnonzero(linked.any(axis=1)):
        for j in np.flatnonzero(linked[i]):
            x, y = find(int(ra[i])), find(int(rb[j]))
            if x != y:
                root[max(x, y)] = min(x, y)
                tree.append((int(ra[i]), int(rb[j])))
    edges = pd.DataFrame(tree, columns=["a", "b"], dtype="int64").assign(links=0)
    counts = counts[counts["links"] > 0].assign(b=pd.NA)
    out = pd.concat([edges, counts[["a", "b", "links"]]], ignore_index=True)
    return out.astype({"a": "Int64", "b": "Int64", "links": "int64"})


def _cells(sets: pd.Series, vocabulary: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(set, position in the vocabulary) of every gram that the vocabulary has, by position."""
    grams = np.concatenate([np.asarray(g, np.int64) for g in sets])
    owner = np.repeat(np.arange(len(sets)), [len(g) for g in sets])
    at = np.searchsorted(vocabulary, grams)
    at[at == len(vocabulary)] = 0
    known = vocabulary[at] == grams
    order = np.argsort(at[known], kind="stable")
    return owner[known][order], at[known][order]


def _products(left: pd.Series, right: pd.Series, vocabulary: np.ndarray, width: int = 1 << 12) -> np.ndarray:
    """Sizes of all intersections, as matrix products over stretches of the left block's vocabulary."""
    (ra, ca), (rb, cb) = _cells(left, vocabulary), _cells(right, vocabulary)
    out = np.zeros((len(left), len(right)))
    for lo in range(0, len(vocabulary), width):
        a, b = np.zeros((len(left), width), np.float32), np.zeros((len(right), width), np.float32)
        for m, rows, cols in ((a, ra, ca), (b, rb, cb)):
            i, j = np.searchsorted(cols, (lo, lo + width))
            m[rows[i:j], cols[i:j] - lo] = 1
        out += a @ b.T
    return out


def near_duplicates(docs: DataFrame, n: int = WORDS, threshold: float = SIMILARITY, recall: float = 0.99999, most_hashes: int = 160, small: int = 12, block: int = 256) -> DataFrame:
    """One row per document: doc_id, class_id (smallest id of its component of links), n_links (documents linked to it)."""
    out = _classified(docs, n, threshold, recall, most_hashes, small, block, keyed=False)
    return out.select("doc_id", F.coalesce("class_id", "doc_id").alias("class_id"), F.when(F.col("doc_id").isNull(), 0).otherwise(F.coalesce("n_links", F.lit(0))).cast("long").alias("n_links"))


def _classified(docs: DataFrame, n: int = WORDS, threshold: float = SIMILARITY, recall: float = 0.99999, most_hashes: int = 160, small: int = 12, block: int = 256, keyed: bool = True) -> DataFrame:
    """One row per document: doc_id, text_key, root (its component, null without set or id), class_id, n_links."""
    bands, rows = choose_bands(threshold, recall, most_hashes)
    signed = materialize(signatures(docs, n, bands, rows, keyed), "join-signatures")
    texts = signed.filter("set_key is not null and doc_id is not null").groupBy("set_key").agg(F.min("doc_id").alias("rep"), F.count(F.lit(1)).alias("copies"), F.min("size").alias("size"))
    # ids may be shared by different texts, so classes are numbered; the numbers are written once
    texts = texts.select("set_key", F.col("rep").alias("least_id"), "copies", "size", F.monotonically_increasing_id().alias("rep"))
    texts = materialize(texts, "join-texts")
    leaders = signed.join(texts.select(F.col("least_id").alias("doc_id"), "set_key", "rep"), ["doc_id", "set_key"]).dropDuplicates(["rep"])
    rows_ = materialize(leaders.select("rep", F.explode("bands").alias("key")), "join-bands")
    buckets = rows_.groupBy("key").agg(F.count(F.lit(1)).alias("n"), F.min("rep").alias("first")).filter("n > 1")
    shared = materialize(rows_.join(buckets, "key"), "join-buckets")

    listed = shared.filter(F.col("n") <= small).groupBy("key").agg(F.array_sort(F.collect_list("rep")).alias("reps"))
    pairs = listed.select(F.explode(F.flatten(F.transform("reps", lambda x, i: F.transform(F.slice("reps", i + 2, F.size("reps")), lambda y: F.struct(x.alias("a"), y.alias("b")))))).alias("p")).select("p.a", "p.b").distinct()
    groups = materialize(connected_components(shared.filter(F.col("n") > small).select(F.col("rep").alias("a"), F.col("first").alias("b")), "join-supergroups"), "join-supergroups")
    ga, gb = groups.select(F.col("node").alias("a"), F.col("root").alias("ra")), groups.select(F.col("node").alias("b"), F.col("root").alias("rb"))
    pairs = pairs.join(ga, "a", "left").join(gb, "b", "left").filter("ra is null or rb is null or ra <> rb").select("a", "b")
    size = texts.select("rep", "size", "copies")
    sized = pairs.join(size.select(F.col("rep").alias("a"), F.col("size").alias("na"), F.col("copies").alias("ca")), "a").join(size.select(F.col("rep").alias("b"), F.col("size").alias("nb"), F.col("copies").alias("cb")), "b")
    sized = materialize(sized.filter(F.least("na", "nb") >= F.lit(threshold) * F.greatest("na", "nb") - 1e-9), "join-pairs")

    wanted = sized.select(F.col("a").alias("rep")).union(sized.select("b")).union(groups.select("node")).distinct()
    wanted = materialize(texts.join(wanted, "rep", "left_semi").select(F.col("least_id").alias("doc_id"), "set_key", "rep"), "join-wanted")
    # texts are only shuffled where the wanted ids are too many to send to their scan
    found = gram_sets(docs.join(broadcast_if_small(wanted.select("doc_id")), "doc_id", "left_semi"), n)
    sets = materialize(found.join(broadcast_if_small(wanted), ["doc_id", "set_key"]).select("rep", "grams").dropDuplicates(["rep"]), "join-sets")
    with_sets = sized.join(sets.select(F.col("rep").alias("a"), F.col("grams").alias("sa")), "a").join(sets.select(F.col("rep").alias("b"), F.col("grams").alias("sb")), "b")
    common = F.size(F.array_intersect("sa", "sb"))
    links = materialize(with_sets.filter(common >= F.lit(threshold) * (F.col("na") + F.col("nb") - common) - 1e-9).select("a", "b", "ca", "cb"), "join-links")

    # a task holds 2 * block sets; every set is sent once for each block of its supergroup
    members = groups.join(size, groups["node"] == size["rep"]).select("root", "rep", "size", "copies")
    blocks = F.broadcast(members.groupBy("root").agg(F.ceil(F.count(F.lit(1)) / block).cast("int").alias("blocks"))) if groups.limit(100_001).count() <= 100_000 else members.groupBy("root").agg(F.ceil(F.count(F.lit(1)) / block).cast("int").alias("blocks"))
    mine = F.pmod(F.xxhash64("rep"), F.col("blocks")).cast("int")
    placed = members.join(blocks, "root").withColumn("mine", mine).join(sets, "rep")
    dealt = placed.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    dealt = dealt.select("root", F.least("mine", "other").alias("i"), F.greatest("mine", "other").alias("j"), F.when(F.col("mine") == F.col("other"), 2).when(F.col("mine") < F.col("other"), 0).otherwise(1).alias("side"), "rep", "size", "copies", "grams")

    def compare(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        if key[1] != key[2]:
            if not ((rows["side"] == 0).any() and (rows["side"] == 1).any()):
                return pd.DataFrame({"a": pd.array([], "Int64"), "b": pd.array([], "Int64"), "links": np.zeros(0, np.int64)})
        return _block_pair(rows, threshold)

    dense = materialize(dealt.groupBy("root", "i", "j").applyInPandas(compare, "a long, b long, links long"), "join-dense")
    discard(rows_, shared, sized, wanted, sets, groups)
    edges = links.select("a", "b").union(dense.filter("b is not null").select("a", "b"))
    classes = materialize(connected_components(edges, "join-classes"), "join-classes")
    counted = links.select(F.col("a").alias("rep"), F.col("cb").alias("links")).union(links.select("b", "ca")).union(dense.filter("b is null").select("a", "links")).groupBy("rep").agg(F.sum("links").alias("links"))
    of_text = texts.join(counted, "rep", "left").join(classes.withColumnRenamed("node", "rep"), "rep", "left")
    of_text = of_text.select("set_key", "least_id", F.coalesce("root", "rep").alias("root"), (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"))
    least = of_text.groupBy("root").agg(F.min("least_id").alias("class_id"))
    of_text = of_text.join(least, "root").select("set_key", "root", "class_id", "n_links")
    return signed.filter("doc_id is not null").select("doc_id", "text_key", "set_key").join(of_text, "set_key", "left").drop("set_key").unionByName(signed.filter("doc_id is null").select("doc_id", "text_key"), allowMissingColumns=True)


def keep_one(docs: DataFrame, **options) -> DataFrame:
    """The document with the smallest id of each class, with the columns of ``docs``; documents without words or id stay.

    A document is an id with a text: rows that share an id are told apart by text (the smallest digest stays
    among equal ids of one class), and of rows equal in both one stays.
    """
    found = materialize(_classified(docs, **options).filter("root is not null").groupBy("root", "doc_id", "text_key").agg(F.count(F.lit(1)).alias("rows")), "join-found")
    first = found.groupBy("root").agg(F.min(F.struct("doc_id", "text_key")).alias("first"))
    dropped = found.join(first, "root").filter((F.col("doc_id") != F.col("first.doc_id")) | (F.col("text_key") != F.col("first.text_key"))).select("doc_id", F.col("text_key").alias("_text_key"))
    kept = docs.withColumn("_text_key", text_key()).join(dropped, ["doc_id", "_text_key"], "left_anti")
    repeated = materialize(found.filter("rows > 1").select("doc_id", F.col("text_key").alias("_text_key")), "join-repeated")
    if repeated.isEmpty():
        return kept.select(*docs.columns)
    again = kept.join(repeated, ["doc_id", "_text_key"], "left_semi").groupBy("doc_id", "_text_key").agg(F.min(F.struct(*docs.columns)).alias("row"))
    return kept.join(repeated, ["doc_id", "_text_key"], "left_anti").select(*docs.columns).unionByName(again.select("row.*"))
