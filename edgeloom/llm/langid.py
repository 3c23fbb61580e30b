"""Language identification by cross-parsing entropy.

For each language a suffix automaton of labelled text is built.  A text is parsed against each automaton
into phrases, each the longest match from where the last one ended; a language whose text is like the one
read needs few phrases.  With ``c`` phrases in ``m`` symbols and ``n`` symbols of labelled text, the
normalised count is ``c * log2(n) / m`` (bits per symbol), and the language with the fewest wins.

The automata are fitted on a bounded, documented sample: per language at most ``most_docs`` documents (those
with the smallest hash of their id), at most ``slice_chars`` characters of each, and ``total_symbols``
symbols over all languages.  Automata become one dense transition table, so that a batch of texts is parsed in lockstep
for all languages at once.  Every text is read whole.  Blocks of ``block`` symbols are parsed side by side and
those that were entered in another state than their predecessor ends in are parsed again, until none is: phrases run
over block borders and counts don't depend on ``block``.

Edge cases: null texts and texts without a letter are ``und`` with score 0; a null id is never used for
fitting and counts as not held out; if nothing can be learned every text is ``und``; ties go to the first
language by name; repeated rows are predicted alike; further columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

UNKNOWN = "und"


def held_out(doc_id: Column, folds: int = 5) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % folds == 0, F.lit(False))


def suffix_automaton(symbols: np.ndarray) -> list[dict[int, int]]:
    """Transitions of the suffix automaton, a dict for each state; state 0 is the root."""
    edges, link, length, last = [{}], [-1], [0], 0
    for c in symbols.tolist():
        now = len(edges)
        edges.append({})
        length.append(length[last] + 1)
        link.append(0)
        p = last
        while p >= 0 and c not in edges[p]:
            edges[p][c] = now
            p = link[p]
        if p >= 0:
            q = edges[p][c]
            if length[q] == length[p] + 1:
                link[now] = q
            else:
                clone = len(edges)
                edges.append(dict(edges[q]))
                length.append(length[p] + 1)
                link.append(link[q])
                while p >= 0 and edges[p].get(c) == q:
                    edges[p][c] = clone
                    p = link[p]
                link[q] = link[now] = clone
        last = now
    return edges


class Parser:
    """Cross-parser against several languages' automata.

    Bytes of lower-case UTF-8 are mapped to symbols: 0 for white space, digits and ASCII punctuation
    (runs of them count once), one symbol for each other byte that labelled texts hold, and one for bytes
    they don't hold.
    """

    def __init__(self, texts: dict[str, str]):
        self.languages = sorted(texts)
        raw = {k: np.frombuffer(texts[k].lower().encode(), np.uint8) for k in self.languages}
        known = [c for c in range(256) if (c >= 128 or chr(c).isalpha()) and any((r == c).any() for r in raw.values())]
        self.classes = np.zeros(256, np.uint8)
        for c in range(256):
            if c >= 128 or chr(c).isalpha():
                self.classes[c] = known.index(c) + 1 if c in known else len(known) + 1
        self.width = len(known) + 2
        tables, self.roots, self.bits, base = [], [], [], 0
        for k in self.languages:
            symbols = self.symbols(raw[k])
            edges = suffix_automaton(symbols)
            target = np.full((len(edges), self.width), -1, np.int64)
            for s, row in enumerate(edges):
                for c, t in row.items():
                    target[s, c] = t
            start = np.where(target[0] >= 0, target[0], 0)  # a phrase of one symbol, known or not
            broken = target < 0
            broken[0] = True  # whatever leaves the root begins a phrase
            state = (base + np.where(target < 0, start[None, :], target)) * self.width
            tables.append((state * 2 + broken).astype(np.int32))
            self.roots.append(base * self.width)
            self.bits.append(np.log2(max(2, len(symbols))))
            base += len(edges)
        self.table = np.concatenate(tables).ravel() if tables else np.zeros(0, np.int32)

    def symbols(self, raw: np.ndarray) -> np.ndarray:
        s = self.classes[raw]
        return s[(s != 0) | (np.concatenate(([1], s[:-1])) != 0)] if len(s) else s

    def phrases(self, texts: list[str], block: int = 2048) -> tuple[np.ndarray, np.ndarray]:
        """(phrases per language and text, symbols per text)."""
        parts = [self.symbols(np.frombuffer(t.lower().encode(), np.uint8)) for t in texts]
        sizes = np.array([len(p) for p in parts])
        counts = np.zeros((len(self.languages), len(texts)), np.int64)
        if not len(texts) or not sizes.any():
            return counts, sizes
        flat = np.concatenate(parts)
        begin = np.concatenate(([0], np.cumsum(sizes)[:-1]))
        owner = np.repeat(np.arange(len(texts)), -(-sizes // block))
        number = np.arange(len(owner)) - np.searchsorted(owner, owner)
        starts = begin[owner] + number * block
        lengths = np.minimum(block, sizes[owner] - number * block)
        entered = np.repeat(np.array(self.roots, np.int32)[:, None], len(owner), axis=1)
        left, seen, todo = np.empty_like(entered), np.zeros(entered.shape, np.int32), np.arange(len(owner))
        while len(todo):
            left[:, todo], seen[:, todo] = self._parsed(flat, starts[todo], lengths[todo], entered[:, todo])
            before = np.maximum(0, np.arange(len(owner)) - 1)
            todo = np.flatnonzero((number > 0) & (entered != left[:, before]).any(axis=0))
            entered[:, todo] = left[:, todo - 1]
        for i in range(len(self.languages)):
            counts[i] = np.bincount(owner, seen[i], len(texts)).astype(np.int64)
        return counts, sizes

    def _parsed(self, flat: np.ndarray, starts: np.ndarray, lengths: np.ndarray, state: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(state at the end, phrases begun) of blocks that are entered in the given states."""
        order = np.argsort(-lengths, kind="stable")
        starts, lengths, state = starts[order], lengths[order], state[:, order]
        alive = np.searchsorted(-lengths, -np.arange(lengths[0]), side="left")  # blocks longer than t
        seen = np.zeros(state.shape, np.int32)
        for t, k in enumerate(alive.tolist()):
            step = self.table.take(state[:, :k] + flat[starts[:k] + t].astype(np.int32)[None, :])
            seen[:, :k] += step & 1
            state[:, :k] = step >> 1
        back = np.argsort(order, kind="stable")
        return state[:, back], seen[:, back]

    def predict(self, texts: list[str | None], block: int = 2048) -> list[tuple[str, float]]:
        """(language, score): the score is the share of phrases saved against the second-best language."""
        lettered = [i for i, t in enumerate(texts) if isinstance(t, str) and any(map(str.isalpha, t))]
        out = [(UNKNOWN, 0.0)] * len(texts)
        if not self.languages:
            return out
        counts, sizes = self.phrases([texts[i] for i in lettered], block)
        cost = counts * np.array(self.bits)[:, None] / np.maximum(1, sizes)[None, :]
        for k, i in enumerate(lettered):
            order = np.argsort(cost[:, k], kind="stable")
            second = cost[order[1], k] if len(order) > 1 else 0.0
            score = 1 - cost[order[0], k] / second if second > 0 else float(len(order) == 1)
            out[i] = (self.languages[order[0]], float(min(1.0, max(0.0, score))))
        return out


@lru_cache(maxsize=1)
def _parser(texts: tuple[tuple[str, str], ...]) -> Parser:
    return Parser(dict(texts))


def fit(docs: DataFrame, most_docs: int = 200, slice_chars: int = 2000, total_symbols: int = 160_000) -> tuple[tuple[str, str], ...]:
    """(language, labelled text) pairs from documents that are not held out; the sample's bounds are the parameters."""
    labelled = docs.filter(~held_out(F.col("doc_id")) & F.col("doc_id").isNotNull() & F.col("lang").isNotNull() & (F.length("text") > 0))
    turn = F.row_number().over(Window.partitionBy("lang").orderBy(F.xxhash64("doc_id"), "doc_id"))
    rows = labelled.select("lang", "doc_id", F.substring("text", 1, slice_chars).alias("text")).withColumn("turn", turn).filter(F.col("turn") <= most_docs).collect()
    by: dict[str, list] = {}
    for r in sorted(rows, key=lambda r: (r.lang, r.turn)):
        by.setdefault(r.lang, []).append(r.text)
    each = total_symbols // max(1, len(by))
    out = []
    for lang, texts in sorted(by.items()):
        share = max(1, each // len(texts))
        spare = "\n".join(t for t in texts)
        out.append((lang, spare[:each] if len(spare) <= each else "\n".join(t[: max(200, share)] for t in texts)[:each]))
    return tuple(out)


def _predicted(parser: Parser, texts: list[str | None], block: int) -> Iterator[tuple[int, int, list[tuple[str, float]]]]:
    """(from, to, predictions) of stretches of the texts; about 4 MB of text are parsed together."""
    at = 0
    while at < len(texts):
        end, size = at, 0
        while end < len(texts) and (end == at or size < 4 << 20):
            size += len(texts[end]) if isinstance(texts[end], str) else 0
            end += 1
        yield at, end, parser.predict(texts[at:end], block)
        at = end


def identify(docs: DataFrame, model: tuple[tuple[str, str], ...] | None = None, block: int = 2048) -> DataFrame:
    """Per document: doc_id, held_out, lang_pred, score."""
    model = fit(docs) if model is None else model
    held = docs.sparkSession.sparkContext.broadcast(model)  # at most ``total_symbols`` characters

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        parser = _parser(held.value)
        for batch in batches:
            for at, end, found in _predicted(parser, list(batch["text"]), block):
                part = batch.iloc[at:end]
                yield pd.DataFrame({"doc_id": part["doc_id"].astype("Int64"), "held_out": part["held_out"], "lang_pred": [x[0] for x in found], "score": [x[1] for x in found]})

    return docs.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "text").mapInPandas(run, "doc_id long, held_out boolean, lang_pred string, score double")


def keep_known(docs: DataFrame, model: tuple[tuple[str, str], ...] | None = None, block: int = 2048) -> DataFrame:
    """The rows in a known language, with the columns of ``docs``; each row is judged by its own text, whatever its id."""
    model = fit(docs) if model is None else model
    held = docs.sparkSession.sparkContext.broadcast(model)  # at most ``total_symbols`` characters

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parser = _parser(held.value)
        for batch in batches:
            known = [x[0] != UNKNOWN for _, _, found in _predicted(parser, batch.column("text").to_pylist(), block) for x in found]
            yield batch.filter(pa.array(known, pa.bool_()))

    return docs.mapInArrow(run, docs.schema)
