"""Packing documents into fixed-length token sequences.

Documents are dealt into randomised groups by a hash of their id and text (many equal rows also by row); each group is packed by one task on its
own.  Within a group documents are cut into full sequences and a remainder, remainders are placed by
first-fit decreasing, and a tournament tree over the bins' free capacity finds the first bin that fits in
logarithmic time.  Then the emptiest bins are dissolved into the gaps of the others (documents may be cut
anywhere), and the one bin that stays partly filled is cut into sequences whose lengths are powers of two,
which need no padding.

Edge cases: null and empty texts are one token, the end token; rows that repeat an id are packed as
documents of their own; a null id is kept; an empty table gives an empty result; further columns are
ignored.
"""

from __future__ import annotations

import base64
import re
import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..storage import broadcast_if_small, materialize

SEQUENCE = 2048
END_ID = 1
TOKENIZER = "byte_bpe_50k"
#: Rows equal in id and text that may share a group; more of them are dealt over all groups.
EQUAL_ROWS = 64
SCHEMA = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"
_BEYOND = re.compile("[^\u0000-ɏ‐-›€]")


class Tournament:
    """First bin with at least a given free capacity: leaves hold capacities, inner nodes the larger child."""

    def __init__(self, bins: int, capacity: int):
        self.leaves = 1 << max(0, (bins - 1).bit_length())
        self.most = [capacity] * (2 * self.leaves)

    def place(self, size: int) -> int:
        """Take ``size`` from the first bin that has it and return the bin."""
        most, node = self.most, 1
        while node < self.leaves:
            node *= 2
            if most[node] < size:
                node += 1
        most[node] -= size
        bin_ = node - self.leaves
        while node > 1:
            node //= 2
            larger = max(most[2 * node], most[2 * node + 1])
            if most[node] == larger:
                break
            most[node] = larger
        return bin_


def first_fit_decreasing(sizes: list[int], capacity: int) -> list[int]:
    """Bin of each size; equal sizes keep their order."""
    tree, bins = Tournament(max(1, len(sizes)), capacity), [0] * len(sizes)
    for i in sorted(range(len(sizes)), key=lambda i: -sizes[i]):
        bins[i] = tree.place(sizes[i])
    return bins


def pack(lengths: list[int], capacity: int = SEQUENCE) -> list[list[tuple[int, int, int]]]:
    """Sequences of pieces (document, start, length) that hold every token of every document once."""
    full, rests = [], []
    for doc, n in enumerate(lengths):
        whole = n // capacity
        full += [[(doc, k * capacity, capacity)] for k in range(whole)]
        if n % capacity:
            rests.append((doc, whole * capacity, n % capacity))
    bins: dict[int, list[tuple[int, int, int]]] = {}
    for piece, bin_ in zip(rests, first_fit_decreasing([x[2] for x in rests], capacity)):
        bins.setdefault(bin_, []).append(piece)
    by_fill = sorted(bins.values(), key=lambda b: sum(x[2] for x in b), reverse=True)
    fill = [sum(x[2] for x in b) for b in by_fill]
    lo, hi = 0, len(by_fill) - 1
    while lo < hi:  # the emptiest bin, hi, gives to the fullest one with a gap, lo
        gap = capacity - fill[lo]
        if not gap:
            lo += 1
            continue
        doc, start, n = by_fill[hi].pop()
        moved = min(gap, n)
        by_fill[lo].append((doc, start + n - moved, moved))
        if moved < n:
            by_fill[hi].append((doc, start, n - moved))
        fill[lo] += moved
        fill[hi] -= moved
        if not fill[hi]:
            by_fill.pop()
            hi -= 1
    out = full + by_fill[:-1]
    if by_fill:
        out += _powers(by_fill[-1]) if fill[hi] < capacity else [by_fill[-1]]
    return out


def _powers(pieces: list[tuple[int, int, int]]) -> list[list[tuple[int, int, int]]]:
    """Cut a partly filled sequence into sequences whose lengths are powers of two, longest first."""
    total, out, queue = sum(x[2] for x in pieces), [], list(reversed(pieces))
    for bit in range(total.bit_length() - 1, -1, -1):
        need, row = total & (1 << bit), []
        while need:
            doc, start, n = queue.pop()
            take = min(need, n)
            row.append((doc, start, take))
            if take < n:
                queue.append((doc, start + take, n - take))
            need -= take
        if row:
            out.append(row)
    return out


@lru_cache(maxsize=2)
def encoder(name: str = TOKENIZER):
    """text -> ids of the public tokenizer ``name`` without its added frame of special tokens.

    Texts of common Latin characters that hold no special token's string go through the same vocabulary's
    rank file, whose reader is several times as fast; all others, and any it refuses, through the tokenizer
    file itself.  Ids are the tokenizer file's in every case.
    """
    from edgeloom import _tokenizer_assets
    import tiktoken
    from tokenizers import Tokenizer

    by_file = Tokenizer.from_file(_tokenizer_assets.path(f"{name}.json"))
    special = [t.content for t in by_file.get_added_tokens_decoder().values()]
    beyond = re.compile("|".join([_BEYOND.pattern, *map(re.escape, special)]))
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(_tokenizer_assets.path(f"{name}.tiktoken"), "rb"))}
    fast = tiktoken.Encoding(name, pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})

    def encode(text: str) -> list[int]:
        if not beyond.search(text):
            try:
                return fast.encode_ordinary(text)
            except BaseException as e:  # the rank reader panics on some very long runs; its class can't be imported
                if type(e).__name__ != "PanicException":
                    raise
        return by_file.encode(text, add_special_tokens=False).ids

    return encode


def pack_group(ids: list[np.ndarray], doc_ids: list, base: int, capacity: int = SEQUENCE) -> Iterator[tuple]:
    for k, row in enumerate(pack([len(x) for x in ids], capacity)):
        offset = 0
        for doc, start, n in row:
            yield doc_ids[doc], start, n, zlib.crc32(ids[doc][start : start + n].tobytes()), len(ids[doc]), base + k, offset
            offset += n


def pack_documents(docs: DataFrame, capacity: int = SEQUENCE, group_bytes: int = 4 << 20, seed: int = 17, tokenizer: str = TOKENIZER) -> DataFrame:
    """One row per piece; ``group_bytes`` of text make a group on average."""
    total = docs.select(F.sum(F.octet_length("text") + 64).alias("n")).first().n or 0
    groups = max(1, -(-total // group_bytes))
    dealt = docs.select(F.xxhash64("doc_id", "text", F.lit(seed)).alias("h"), F.monotonically_increasing_id().alias("row"), "doc_id", "text")
    often = materialize(dealt.groupBy("h").count().filter(F.col("count") > EQUAL_ROWS).select("h", F.lit(True).alias("often")), "pack-often")
    if not often.isEmpty():  # equal rows are interchangeable, so any number deals them
        dealt = dealt.join(broadcast_if_small(often), "h", "left").withColumn("h", F.when(F.col("often"), F.xxhash64("h", "row")).otherwise(F.col("h")))
    dealt = dealt.select(F.pmod("h", F.lit(groups)).alias("g"), "doc_id", "text")

    def run(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        encode = encoder(tokenizer)
        rows = rows.sort_values(["doc_id", "text"], kind="stable")  # the group's order doesn't depend on the shuffle's
        ids = [np.array([*(encode(t) if isinstance(t, str) else ()), END_ID], "<u4") for t in rows["text"]]
        names = [None if pd.isna(x) else int(x) for x in rows["doc_id"]]
        out = pd.DataFrame(pack_group(ids, names, int(key[0]) << 32, capacity), columns=[c.split()[0] for c in SCHEMA.split(", ")])
        return out.astype({"doc_id": "Int64"} | {c: "int64" for c in out.columns[1:]})

    return dealt.groupBy("g").applyInPandas(run, SCHEMA)
