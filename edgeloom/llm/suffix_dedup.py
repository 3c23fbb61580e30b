"""Removal of repeated byte strings with suffix arrays built by external induced sorting.

A byte goes if it is covered by a string of ``span`` bytes that also starts anywhere else.

1. Every start position is assigned to the smallest hash of a short gram inside its ``span`` bytes (its
   anchor).  Equal strings have equal anchors at equal offsets, so strings can only be equal within the same
   anchor hash.  Consecutive positions with one anchor form a segment.
2. Segments with equal bytes are pre-aggregated by digest.  A segment that occurs several times is repeated
   as a whole; one representative stands for it below.
3. Anchor hashes with several different segments are dealt to shards by hash.  A shard's segments are
   streamed to a file, thinned to starts that can be repeated, separated, and their suffix and common-prefix
   arrays are built by
   :mod:`edgeloom.llm.induced_sort`, whose queues are on disk, so a shard may be far larger than memory.  A
   start whose neighbour in suffix order shares ``span`` bytes is repeated.
4. Repeated starts go back to their documents; overlapping strings merge into removed runs.

Edge cases: null text is empty; texts below ``span`` bytes lose nothing; rows that repeat an id are told apart by
text, and rows equal in both count as copies of each other; a null id is kept; an empty table gives an
empty result; further columns are kept by :func:`remove_repeats` and ignored by :func:`removal_report`.
"""

from __future__ import annotations

import os
import shutil
import tempfile
from collections.abc import Iterator
from hashlib import blake2b, sha256

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..storage import broadcast_if_small, materialize
from . import induced_sort
from .ngram_join import _mix

SPAN = 400
GRAM = 32
_BASE = 0x5851F42D4C957F2D | 1


def document_key() -> list[Column]:
    """Two 64-bit keys of a row: of its id and of its text."""
    return [F.xxhash64(F.col("doc_id"), F.col("doc_id").isNull()).alias("k1"), F.xxhash64(F.coalesce("text", F.lit(""))).alias("k2")]


def _gram_hashes(raw: np.ndarray, gram: int) -> np.ndarray:
    n = len(raw)
    up = _power(_BASE, n)
    sums = np.zeros(n + 1, np.uint64)
    np.cumsum((raw.astype(np.uint64) + np.uint64(1)) * up[:n], out=sums[1:])
    down = _power(pow(_BASE, -1, 1 << 64), n)
    return _mix((sums[gram:] - sums[: n - gram + 1]) * down[: n - gram + 1])


_powers: dict[int, np.ndarray] = {}


def _power(base: int, n: int) -> np.ndarray:
    have = _powers.get(base)
    if have is None or len(have) < n:
        size = 1 << max(16, (n - 1).bit_length())
        have = np.full(size, np.uint64(base))
        have[0] = 1
        _powers[base] = have = np.multiply.accumulate(have)
    return have


def anchors(raw: np.ndarray, span: int = SPAN, gram: int = GRAM, stretch: int = 1 << 18) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(first start, number of starts, anchor position, anchor hash) of the segments of one text."""
    n, width = len(raw), span - gram + 1
    out = []
    for base in range(0, max(0, n - span + 1), stretch):
        part = raw[base : base + stretch + span - 1]
        hashes = _gram_hashes(part, gram)
        # hash above, position below: the smallest key of a window is its leftmost smallest hash
        keys = (hashes & ~np.uint64((1 << 20) - 1)) | np.arange(len(hashes), dtype=np.uint64)
        pad = -len(keys) % width
        blocks = np.concatenate((keys, np.full(pad, np.uint64(0xFFFFFFFFFFFFFFFF)))).reshape(-1, width)
        left = np.minimum.accumulate(blocks, axis=1).ravel()
        right = np.minimum.accumulate(blocks[:, ::-1], axis=1)[:, ::-1].ravel()
        starts = len(part) - span + 1
        at = (np.minimum(right[:starts], left[width - 1 : width - 1 + starts]) & np.uint64((1 << 20) - 1)).astype(np.int64)
        first = np.flatnonzero(np.concatenate(([True], at[1:] != at[:-1])))
        out.append((first + base, np.diff(np.append(first, starts)), at[first] + base, hashes[at[first]].view(np.int64)))
    if not out:
        empty = np.zeros(0, np.int64)
        return empty, empty, empty, empty
    return tuple(np.concatenate(x) for x in zip(*out))


def segments(docs: DataFrame, span: int = SPAN, gram: int = GRAM) -> DataFrame:
    """k1, k2, start, n (starts), off (of the anchor from start), anchor (hash), d1, d2 (digest of the segment's bytes)."""
    schema = "k1 long, k2 long, start long, n long, off long, anchor long, d1 long, d2 long"

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            out, size = [], 0
            for k1, k2, text in zip(batch["k1"], batch["k2"], batch["text"]):
                if not isinstance(text, str):
                    continue
                data = text.encode()
                if len(data) < span:
                    continue
                start, n, at, hashes = anchors(np.frombuffer(data, np.uint8), span, gram)
                digests = np.frombuffer(b"".join([blake2b(data[s : s + c + span - 1], digest_size=16).digest() for s, c in zip(start.tolist(), n.tolist())]), np.int64)
                out.append(np.stack([np.full(len(start), k1), np.full(len(start), k2), start, n, at - start, hashes, digests[::2], digests[1::2]], 1))
                size += len(start)
                if size > 100_000:
                    yield pd.DataFrame(np.concatenate(out), columns=[c.split()[0] for c in schema.split(", ")])
                    out, size = [], 0
            if out:
                yield pd.DataFrame(np.concatenate(out), columns=[c.split()[0] for c in schema.split(", ")])

    return docs.select(*document_key(), "text").mapInPandas(run, schema)


def repeated_starts(stream: Iterator[tuple[int, bytes]], folder: str, span: int = SPAN, memory: int = 1 << 21) -> Iterator[tuple[int, np.ndarray]]:
    """(segment's number, offsets of its starts whose string starts elsewhere in the stream too).

    Segments are written to ``folder`` as they come: symbols are bytes + 2, 1 ends a segment, 0 the text.
    """
    text = induced_sort.DiskArray(folder, "text", np.int16)
    begins = induced_sort.DiskArray(folder, "begins", np.int64)
    numbers = induced_sort.DiskArray(folder, "numbers", np.int64)
    for number, data in stream:
        begins.append(np.array([text.size]))
        numbers.append(np.array([number]))
        text.append(np.append(np.frombuffer(data, np.uint8).astype(np.int16) + 2, np.int16(1)))
    text.append(np.zeros(1, np.int16))
    begin, number = np.array(begins.map()), np.array(numbers.map())
    positions, following = induced_sort.suffix_order(text.map(), folder, memory, True, span)
    marks = np.memmap(os.path.join(folder, "marks"), np.bool_, "w+", shape=(text.size,))
    carry = False
    for k in range(0, len(positions), memory):
        # ``following`` is the common prefix with the next suffix in rising order
        near = np.asarray(following[k : k + memory]) >= span
        with_previous = np.concatenate(([carry], near[:-1]))
        carry = bool(near[-1])
        marks[np.asarray(positions[k : k + memory])[near | with_previous]] = True
    stop = np.append(begin[1:], text.size - 1)
    for i in range(len(begin)):
        inside = np.flatnonzero(marks[begin[i] : max(begin[i], stop[i] - span)])  # starts with ``span`` bytes of the segment behind them
        if len(inside):
            yield int(number[i]), inside


def _runs(x: np.ndarray) -> list[tuple[int, int]]:
    cut = np.flatnonzero(np.concatenate(([True], np.diff(x) != 1)))
    return list(zip(x[cut].tolist(), np.diff(np.append(cut, len(x))).tolist()))


class _Shard:
    """Segments of one shard on disk, thinned to the starts that can be repeated.

    A start ``l`` bytes before its anchor shares a core, fixed by ``l // step``, with every other start of that
    class.  Segments of one anchor that have no core in common have no string in common, so only classes
    whose core occurs in two segments are sorted.  Stretches of such starts that have equal bytes are repeated
    as a whole and stand in the text once.
    """

    def __init__(self, folder: str, span: int, memory: int, step: int = 25):
        self.folder, self.span, self.memory, self.step = folder, span, memory, step
        new = lambda name, kind: induced_sort.DiskArray(folder, name, kind)
        self.data = new("segments", np.uint8)
        self.names = new("names", np.int64)  # anchor, d1, d2
        self.place = new("place", np.int64)  # begin, starts, anchor's offset, first class
        self.cores = new("cores", np.int64)

    def add(self, anchor: int, d1: int, d2: int, off: int, data: bytes) -> None:
        n = len(data) - self.span + 1
        self.names.append(np.array([anchor, d1, d2]))
        self.place.append(np.array([self.data.size, n, off, self.cores.size]))
        lefts = range(off - self.step * ((off - n + 1) // self.step), off - self.step * (off // self.step) - 1, -self.step)
        width = self.span - self.step + 1
        self.cores.append(np.array([hash((anchor, (off - left) // self.step, data[max(0, left) : left + width])) for left in lefts], np.int64))
        self.data.append(np.frombuffer(data, np.uint8))

    def stretches(self) -> Iterator[tuple[int, int, int, bytes]]:
        """(segment, first start, starts, bytes) of neighbouring classes whose cores occur elsewhere."""
        shared, raw = _occurs_again(self.cores.map(), self.folder, "shared", self.memory), self.data.map()
        place = self.place.map().reshape(-1, 4)
        for i in range(len(place)):
            begin, n, off, at = place[i].tolist()
            lowest = (off - n + 1) // self.step
            mine = shared[at : at + off // self.step + 1 - lowest]
            if not mine.any():
                continue
            for first, many in _runs(np.flatnonzero(mine)):  # larger classes start further left
                lo = max(0, off - self.step * (lowest + first + many) + 1)
                hi = min(n, off - self.step * (lowest + first) + 1)
                yield i, lo, hi - lo, raw[begin + lo : begin + hi + self.span - 1].tobytes()

    def repeated(self) -> Iterator[tuple[tuple[int, int, int], list[tuple[int, int]]]]:
        """((anchor, d1, d2), runs of repeated starts); a segment may come several times."""
        spots, digests = (induced_sort.DiskArray(self.folder, name, np.int64) for name in ("spots", "digests"))
        for i, lo, n, data in self.stretches():
            spots.append(np.array([i, lo, n]))
            digests.append(np.frombuffer(blake2b(data, digest_size=8).digest(), np.int64))
        spot, names = spots.map().reshape(-1, 3), self.names.map().reshape(-1, 3)
        again = _occurs_again(digests.map(), self.folder, "again", self.memory)
        leader = _first_of_equals(digests.map(), again, self.folder, self.memory, lambda k: self._bytes(*spot[k].tolist()))

        def distinct() -> Iterator[tuple[int, bytes]]:
            for k in range(len(spot)):
                if leader[k] == k:
                    yield k, self._bytes(*spot[k].tolist())

        lone = np.zeros(0, bool) if not len(spot) else _alone(leader, self.folder, self.memory)
        for k in range(len(spot)):
            if not lone[k]:
                i, lo, n = spot[k].tolist()
                yield tuple(names[i].tolist()), [(lo, n)]
        for k, inside in repeated_starts(distinct(), self.folder, self.span, self.memory):
            if lone[k]:
                i, lo, _ = spot[k].tolist()
                yield tuple(names[i].tolist()), [(lo + a, n) for a, n in _runs(inside)]

    def _bytes(self, i: int, lo: int, n: int) -> bytes:
        begin = int(self.place.map()[4 * i]) + lo
        return self.data.map()[begin : begin + n + self.span - 1].tobytes()


def _parts(values: np.ndarray, memory: int) -> Iterator[np.ndarray]:
    """Positions of the values in parts that hold all equal ones, each of about ``memory`` or fewer different values."""
    parts = max(1, -(-len(values) // memory))
    for p in range(parts):
        yield np.concatenate([s.start + np.flatnonzero(_mix(np.asarray(values[s]).view(np.uint64)) % np.uint64(parts) == p) for s in induced_sort._pieces(len(values), memory)] or [np.zeros(0, np.int64)])


def _occurs_again(values: np.ndarray, folder: str, name: str, memory: int) -> np.ndarray:
    """Whether each value has an equal one elsewhere."""
    out = induced_sort._new(folder, name, np.bool_, len(values))
    for at in _parts(values, memory):
        _, inverse, seen = np.unique(np.asarray(values[at]), return_inverse=True, return_counts=True)
        out[at] = seen[inverse] > 1
    return out


def _first_of_equals(digests: np.ndarray, again: np.ndarray, folder: str, memory: int, bytes_of) -> np.ndarray:
    """For each stretch the first one with equal bytes; digests only say whose bytes to compare."""
    out = induced_sort._new(folder, "leader", np.int64, len(digests))
    for s in induced_sort._pieces(len(digests), memory):
        out[s] = np.arange(s.start, s.stop)
    for at in _parts(digests, memory):
        at = at[again[at]]
        mine = np.asarray(digests[at])
        order = np.argsort(mine, kind="stable")
        for group in np.split(at[order], np.flatnonzero(np.diff(mine[order])) + 1) if len(at) else ():
            kinds: list[tuple[int, bytes]] = []
            for k in group.tolist():
                data = bytes_of(k)
                first = next((j for j, known in kinds if known == data), None)
                if first is None:
                    kinds.append((k, data))
                else:
                    out[k] = first
    return out


def _alone(leader: np.ndarray, folder: str, memory: int) -> np.ndarray:
    """Whether a stretch is the only one with its bytes."""
    return ~_occurs_again(leader, folder, "same", memory)


def _sorted_shards(pieces: DataFrame, shards: int, span: int, memory: int) -> DataFrame:
    """anchor, d1, d2, runs (offset and number of repeated starts) of segments that hold some."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        # queues are a task's own spill, rebuilt by its retry: they go where the executor spills
        spill = os.environ.get("SPARK_LOCAL_DIRS", "").split(",")[0] or None
        folder = tempfile.mkdtemp(prefix="edgeloom-", dir=spill)
        try:
            shard = _Shard(folder, span, memory)
            for batch in batches:
                for row in zip(*(batch[c] for c in ("anchor", "d1", "d2", "off", "data"))):
                    shard.add(*row)
            rows = []
            for name, runs in shard.repeated() if shard.names.size else ():
                rows.append((*name, [{"at": a, "n": n} for a, n in runs]))
                if len(rows) == 5000:
                    yield pd.DataFrame(rows, columns=["anchor", "d1", "d2", "runs"])
                    rows = []
            if rows:
                yield pd.DataFrame(rows, columns=["anchor", "d1", "d2", "runs"])
        finally:
            shutil.rmtree(folder, ignore_errors=True)

    return pieces.repartition(shards, "anchor").mapInPandas(run, "anchor long, d1 long, d2 long, runs array<struct<at: long, n: long>>")


def repeated_spans(docs: DataFrame, span: int = SPAN, gram: int = GRAM, shard_bytes: int = 4 << 20, memory: int = 1 << 21) -> DataFrame:
    """k1, k2, spans (start and end of removed strings, unmerged) of documents that lose bytes."""
    found = materialize(segments(docs, span, gram), "repeat-segments")
    distinct = found.groupBy("anchor", "d1", "d2").agg(F.count(F.lit(1)).alias("copies"), *[F.first(c).alias(c) for c in ("k1", "k2", "start", "n", "off")])
    distinct = materialize(distinct, "repeat-distinct")
    several = distinct.groupBy("anchor").agg(F.count(F.lit(1)).alias("kinds")).filter("kinds > 1").select("anchor")
    compare = materialize(distinct.join(several, "anchor", "left_semi").select("anchor", "d1", "d2", "k1", "k2", "start", "n", "off"), "repeat-compare")
    load = compare.agg(F.sum(F.col("n") + span).alias("bytes")).first().bytes or 0

    lists = compare.groupBy("k1", "k2").agg(F.collect_list(F.struct("start", "n", "off", "anchor", "d1", "d2")).alias("cuts"))
    keyed = docs.select(*document_key(), "text")
    texts = keyed.join(broadcast_if_small(materialize(lists.select("k1", "k2"), "repeat-wanted")), ["k1", "k2"], "left_semi").dropDuplicates(["k1", "k2"])

    def cut(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            rows, size = [], 0
            for text, cuts in zip(batch["text"], batch["cuts"]):
                data = text.encode()
                for c in cuts:
                    rows.append((c["anchor"], c["d1"], c["d2"], c["off"], data[c["start"] : c["start"] + c["n"] + span - 1]))
                    size += c["n"] + span
                if size > 4 << 20:
                    yield pd.DataFrame(rows, columns=["anchor", "d1", "d2", "off", "data"])
                    rows, size = [], 0
            if rows:
                yield pd.DataFrame(rows, columns=["anchor", "d1", "d2", "off", "data"])

    pieces = texts.join(lists, ["k1", "k2"]).select("text", "cuts").mapInPandas(cut, "anchor long, d1 long, d2 long, off long, data binary")
    shards = max(1, -(-load // shard_bytes))
    by_sort = _sorted_shards(pieces, shards, span, memory)
    whole = distinct.filter("copies > 1").select("anchor", "d1", "d2", F.array(F.struct(F.lit(0).cast("long").alias("at"), F.col("n").alias("n"))).alias("runs"))
    partly = by_sort.join(distinct.filter("copies > 1").select("anchor", "d1", "d2"), ["anchor", "d1", "d2"], "left_anti")
    runs = materialize(whole.unionByName(partly), "repeat-runs")
    spans = found.join(runs, ["anchor", "d1", "d2"]).select("k1", "k2", F.explode("runs").alias("r"), "start")
    spans = spans.select("k1", "k2", (F.col("start") + F.col("r.at")).alias("a"), (F.col("start") + F.col("r.at") + F.col("r.n") + (span - 1)).alias("b")).distinct()
    return spans.groupBy("k1", "k2").agg(F.collect_list(F.struct("a", "b")).alias("spans"))


def _merged(spans, length: int) -> list[tuple[int, int]]:
    out: list[list[int]] = []
    for a, b in sorted((int(s["a"]), int(s["b"])) for s in spans):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    assert not out or out[-1][1] <= length
    return [tuple(x) for x in out]


def _with_spans(docs: DataFrame, columns: list[str], **options) -> DataFrame:
    """The given columns and ``_spans`` (null where nothing goes); other names can't clash with the keys."""
    spans = materialize(repeated_spans(docs, **options).select(F.col("k1").alias("_k1"), F.col("k2").alias("_k2"), F.col("spans").alias("_spans")), "repeat-spans")
    k1, k2 = document_key()
    return docs.select(k1.alias("_k1"), k2.alias("_k2"), *columns).join(spans, ["_k1", "_k2"], "left").select(*columns, "_spans")


def removal_report(docs: DataFrame, **options) -> DataFrame:
    """Per document: doc_id, n_bytes, n_removed, n_spans, kept_sha256."""
    schema = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string"

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            rows = []
            for text, spans in zip(batch["text"], batch["_spans"]):
                data = text.encode() if isinstance(text, str) else b""
                cuts = _merged(spans, len(data)) if spans is not None else []
                kept, at = sha256(), 0
                for a, b in [*cuts, (len(data), len(data))]:
                    kept.update(data[at:a])
                    at = b
                rows.append((len(data), sum(b - a for a, b in cuts), len(cuts), kept.hexdigest()))
            out = pd.DataFrame(rows, columns=["n_bytes", "n_removed", "n_spans", "kept_sha256"])
            out.insert(0, "doc_id", batch["doc_id"].astype("Int64").array)
            yield out

    return _with_spans(docs, ["doc_id", "text"], **options).mapInPandas(run, schema)


def remove_repeats(docs: DataFrame, **options) -> DataFrame:
    """``docs`` with the repeated bytes cut from ``text``; bytes left of cut characters become U+FFFD."""
    columns = docs.columns

    @F.pandas_udf("string")
    def cut(texts: pd.Series, spans: pd.Series) -> pd.Series:
        out = []
        for text, found in zip(texts, spans):
            if found is None or not isinstance(text, str):
                out.append(text)
                continue
            data, kept, at = text.encode(), [], 0
            for a, b in [*_merged(found, len(data)), (len(data), len(data))]:
                kept.append(data[at:a])
                at = b
            out.append(b"".join(kept).decode(errors="replace"))
        return pd.Series(out)

    return _with_spans(docs, columns, **options).withColumn("text", cut("text", "_spans")).select(*columns)
