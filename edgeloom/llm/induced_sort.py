"""Suffix and common-prefix arrays by external induced sorting.

Suffixes are tuples (first symbol, rank of the rest, position) in a priority queue that lives on disk.  In
induced sorting ranks only grow and symbols are taken in one direction, so a full buffer is spilled as one sorted run and the
runs are merged by a heap.  Text, types, turns, names,
orders and common prefixes are files too, written and read in pieces of ``memory`` values; what is held in memory is
some pieces, a heap entry per run and, at the top, where symbols are bytes, one common prefix per symbol.

1. Positions where a suffix begins to rise after falling (turns) are sorted by the substrings between them: turns are
   dealt into key ranges on disk until a range fits, and the ranges are named in order.  Names
   of equal substrings form a shorter text.  It is sorted in memory if it has at most ``memory`` symbols, and
   by this same procedure on disk otherwise (the recursion).
2. Common prefixes of neighbours among those suffixes are measured (up to ``cap`` symbols).
3. Falling suffixes are induced in rising order, then rising suffixes in falling order.  A tuple carries the
   common prefix with its predecessor in its run: one more than the least common prefix between the two
   inducing suffixes.
"""

from __future__ import annotations

import heapq
import os
from collections.abc import Iterator

import numpy as np

CAP = 1 << 30
#: Values induced at once (and four times the pairs compared at once), whatever ``memory`` allows to be held: work arrays
#: take some hundred bytes a value.
FEED = 1 << 16
#: Turns named at once, likewise.
NAMED = 1 << 18


class DiskArray:
    """An array written front to back in pieces and then read by slices."""

    def __init__(self, folder: str, name: str, dtype):
        self.path, self.dtype, self.size = os.path.join(folder, name), np.dtype(dtype), 0
        self.file = open(self.path, "wb", buffering=1 << 12)

    def append(self, values: np.ndarray) -> None:
        self.file.write(np.ascontiguousarray(values, self.dtype).tobytes())
        self.size += len(values)

    def map(self) -> np.ndarray:
        self.file.flush()
        return np.memmap(self.path, self.dtype, "r", shape=(self.size,)) if self.size else np.zeros(0, self.dtype)

    def drop(self) -> None:
        self.file.close()
        os.unlink(self.path)


class SymbolQueue:
    """Disk-backed priority queue of (symbol, rank) tuples (position, common prefix).

    Ranks only rise and symbols are taken in one direction, so a full buffer is spilled as one run sorted by symbol, and a
    heap of the runs' next symbols says which to read on.  Held are at most ``memory`` tuples of the buffer and as many of the runs.
    """

    def __init__(self, folder: str, name: str, memory: int, falling: bool = False):
        self.path = os.path.join(folder, name)
        self.file = open(self.path, "w+b")
        self.memory, self.held, self.at, self.sign = memory, 0, 0, -1 if falling else 1
        self.buffers: dict[int, list[np.ndarray]] = {}
        self.runs: list[list] = []  # next place in the file, tuples left, tuples read but not taken
        self.heads: list[tuple[int, int]] = []

    def push(self, symbols: np.ndarray, tuples: np.ndarray) -> None:
        """symbols sorted; tuples of a symbol in rank order and behind those it has."""
        cuts = np.flatnonzero(np.concatenate(([True], symbols[1:] != symbols[:-1], [True])))
        for lo, hi in zip(cuts[:-1].tolist(), cuts[1:].tolist()):
            self.buffers.setdefault(int(symbols[lo]), []).append(tuples[lo:hi].copy())
        self.held += len(symbols)
        if self.held > self.memory:
            begin = self.at
            self.file.seek(begin)
            for c in sorted(self.buffers, key=lambda c: self.sign * c):
                raw = np.concatenate(self.buffers.pop(c))
                self.file.write(np.column_stack((np.full(len(raw), c), raw)).tobytes())
                self.at += 24 * len(raw)
            self.runs.append([begin, (self.at - begin) // 24, np.zeros((0, 3), np.int64)])
            self.held = 0
            self._next(len(self.runs) - 1)

    def _next(self, r: int) -> None:
        """Reads on in a run and says which symbol is its next."""
        at, left, ahead = self.runs[r]
        if not len(ahead) and left:
            n = min(left, max(64, self.memory // len(self.runs)))
            self.file.seek(at)
            ahead = np.frombuffer(self.file.read(24 * n), np.int64).reshape(-1, 3)
            self.runs[r] = [at + 24 * n, left - n, ahead]
        if len(ahead):
            heapq.heappush(self.heads, (self.sign * int(ahead[0, 0]), r))

    def pop(self, symbol: int) -> Iterator[np.ndarray]:
        """The tuples of ``symbol`` in order, piece by piece; those pushed meanwhile come with a later call."""
        parts = self.buffers.pop(symbol, [])  # now: later pushes are behind them
        self.held -= sum(map(len, parts))
        last = len(self.runs)
        while self.heads and self.heads[0][0] == self.sign * symbol and self.heads[0][1] < last:
            _, r = heapq.heappop(self.heads)
            ahead = self.runs[r][2]
            n = int(np.searchsorted(self.sign * ahead[:, 0], self.sign * symbol, "right"))
            self.runs[r][2] = ahead[n:]
            self._next(r)
            yield ahead[:n, 1:]
        if parts:
            yield np.concatenate(parts)

    def has(self, symbol: int) -> bool:
        return symbol in self.buffers or bool(self.heads and self.heads[0][0] == self.sign * symbol)

    def drop(self) -> None:
        self.file.close()
        os.unlink(self.path)


def rising(text: np.ndarray, out: np.ndarray | None = None, piece: int = 1 << 21) -> np.ndarray:
    """Whether each suffix is smaller than the one behind it; the last (the sentinel) counts as rising.

    Pieces are taken from the end, so a piece needs one value of the piece behind it.
    """
    n = len(text)
    out = np.ones(n, bool) if out is None else out
    out[n - 1] = True
    behind = True
    for hi in range(n - 1, 0, -piece):
        lo = max(0, hi - piece)
        sign = np.sign(np.diff(np.asarray(text[lo : hi + 1]).astype(np.int64)))
        where = np.where(sign != 0, np.arange(hi - lo), hi - lo)
        nearest = np.minimum.accumulate(where[::-1])[::-1]  # next place where neighbours differ
        part = np.append(sign > 0, behind)[nearest]
        out[lo:hi], behind = part, bool(part[0])
    return out


def _new(folder: str, name: str, dtype, size: int) -> np.ndarray:
    """An array on disk that is written in any order."""
    return np.memmap(os.path.join(folder, name), dtype, "w+", shape=(max(1, size),))[:size]


def _pieces(n: int, piece: int) -> Iterator[slice]:
    for k in range(0, n, piece):
        yield slice(k, min(n, k + piece))


def common_prefix(text: np.ndarray, a: np.ndarray, b: np.ndarray, cap: int) -> np.ndarray:
    """Length of the common prefix of suffix pairs, at most ``cap``."""
    out, left, n = np.zeros(len(a), np.int64), np.arange(len(a)), len(text)
    step = 1
    while len(left):
        pa, pb, done = a[left] + out[left], b[left] + out[left], np.zeros(len(left), bool)
        span = np.arange(step)
        ia, ib = pa[:, None] + span, pb[:, None] + span
        same = (ia < n) & (ib < n)
        same &= text[np.minimum(ia, n - 1)] == text[np.minimum(ib, n - 1)]
        run = np.where(same.all(axis=1), step, same.argmin(axis=1))
        out[left] += run
        done = (run < step) | (out[left] >= cap)
        left = left[~done]
        step = min(64, 2 * step)
    return np.minimum(out, cap)


def _substring_names(text: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Rank of text[start..end] among all such substrings; a proper prefix of another ranks behind it.

    Substrings are compared a few packed symbols at a time; those that are told apart drop out, and those whose end was
    part of a key.
    """
    bits = max(1, int(text.max() + 1).bit_length())
    per = max(1, 63 // bits)
    beyond = (1 << bits) - 1
    names = np.zeros(len(starts), np.int64)
    open_, offset = np.arange(len(starts)), 0
    while len(open_):
        key = np.zeros(len(open_), np.int64)
        s, e = starts[open_], ends[open_]
        for k in range(per):
            at = s + offset + k
            key = (key << bits) | np.where(at <= e, text[np.minimum(at, e)], beyond)
        order = np.lexsort((key, names[open_]))
        group, value = names[open_][order], key[order]
        fresh = np.concatenate(([True], (group[1:] != group[:-1]) | (value[1:] != value[:-1])))
        head = np.concatenate(([True], group[1:] != group[:-1]))
        begin = np.flatnonzero(head)[np.cumsum(head) - 1]
        names[open_[order]] = group + np.maximum.accumulate(np.where(fresh, np.arange(len(order)), 0)) - begin
        count = np.diff(np.append(np.flatnonzero(fresh), len(order)))
        alone = np.empty(len(order), bool)
        alone[order] = np.repeat(count == 1, count)
        offset += per
        open_ = open_[~alone & (s + offset <= e + 1)]  # one that fills its keys is not yet told from those it begins
    return np.unique(names, return_inverse=True)[1]


def _packed(text: np.ndarray, starts: np.ndarray, ends: np.ndarray, offset: int, bits: int, per: int) -> np.ndarray:
    """The ``per`` symbols from ``offset`` on as one key; what is behind the end counts as the largest symbol."""
    key = np.zeros(len(starts), np.int64)
    for k in range(per):
        at = starts + offset + k
        key = (key << bits) | np.where(at <= ends, text[np.minimum(at, ends)], (1 << bits) - 1)
    return key


def _names_on_disk(text: np.ndarray, turns: np.ndarray, symbols: int, folder: str, tag: str, memory: int) -> tuple[np.ndarray, int]:
    """(names, how many): rank of the substring from each turn to the next among all such substrings.

    Turns are dealt by ranges of their packed symbols until a range has at most ``memory`` of them.
    """
    n, m = len(text), len(turns)
    names, count = _new(folder, f"nm{tag}", np.int64, m), 0
    bits = max(1, int(symbols).bit_length())
    per = max(1, 63 // bits)
    ends_of = lambda i: np.where(i + 1 < m, turns[np.minimum(i + 1, m - 1)], n - 1)
    parts: list[tuple[DiskArray | None, int]] = [(None, 0)]  # the next in order is last; None stands for all turns
    made = 0
    while parts:
        held, offset = parts.pop()
        size = m if held is None else held.size
        index = np.arange(m) if held is None and size <= memory else None if held is None else held.map()
        if size <= memory:
            index = np.asarray(index)
            local = _substring_names(text, np.asarray(turns[index]), ends_of(index))
            names[index] = local + count
            count += int(local.max()) + 1 if size else 0
            if held is not None:
                held.drop()
            continue
        read = (lambda s: np.arange(s.start, s.stop)) if held is None else (lambda s, index=index: np.asarray(index[s]))
        step = max(1, size // 4096)
        spots = np.arange(0, size, step)
        some = spots if held is None else np.asarray(index[::step])
        sample = np.unique(_packed(text, np.asarray(turns[some]), ends_of(some), offset, bits, per))
        wanted = min(len(sample), 2 * -(-size // memory) + 1, 256)
        cuts = np.unique(sample[np.linspace(0, len(sample) - 1, wanted).astype(np.int64)])
        # a cut's own key is a range by itself: one key never shares a range with its neighbours
        files: dict[int, DiskArray] = {}
        whole: dict[int, bool] = {}
        for s in _pieces(size, memory):
            i = read(s)
            start, end = np.asarray(turns[i]), ends_of(i)
            key = _packed(text, start, end, offset, bits, per)
            left = np.searchsorted(cuts, key, "left")
            exact = (left < len(cuts)) & (cuts[np.minimum(left, len(cuts) - 1)] == key)
            where = 2 * left + exact
            order = np.argsort(where, kind="stable")
            bounds = np.flatnonzero(np.concatenate(([True], np.diff(where[order]) != 0, [True])))
            for a, b in zip(bounds[:-1].tolist(), bounds[1:].tolist()):
                g, mine = int(where[order[a]]), order[a:b]
                if g not in files:
                    files[g] = DiskArray(folder, f"p{tag}-{made}", np.int64)
                    made += 1
                files[g].append(i[mine])
                # substrings of one key that all end within it are equal
                whole[g] = whole.get(g, True) and bool(g & 1) and bool((start[mine] + offset + per > end[mine]).all())
        if held is not None:
            held.drop()
        for g in sorted(files, reverse=True):
            parts.append((files[g], -1 if whole[g] else offset + per if g & 1 else offset))
        while parts and parts[-1][1] < 0:  # equal substrings, which are next in order: one name
            same, _ = parts.pop()
            index = same.map()
            for s in _pieces(same.size, memory):
                names[np.asarray(index[s])] = count
            count += 1
            same.drop()
    return names, count


def sort_in_memory(text: np.ndarray) -> np.ndarray:
    """Suffix order of a short text by prefix doubling."""
    n = len(text)
    kind = np.int32 if n < 1 << 31 else np.int64
    rank, width = np.unique(text, return_inverse=True)[1].astype(kind), 1
    order = np.argsort(rank, kind="stable")
    while width < n and rank[order[-1]] < n - 1:
        second = np.full(n, -1, kind)
        second[:-width] = rank[width:]
        order = np.lexsort((second, rank))
        change = (rank[order][1:] != rank[order][:-1]) | (second[order][1:] != second[order][:-1])
        fresh = np.zeros(n, kind)
        fresh[order[1:]] = np.cumsum(change)
        rank, width = fresh, 2 * width
    return order


class _RangeMin:
    """Least value of ranges of one piece."""

    def __init__(self, x: np.ndarray):
        self.levels = [x]
        k = 1
        while 2 * k <= len(x):
            top = self.levels[-1]
            self.levels.append(np.minimum(top[: len(top) - k], top[k:]))
            k *= 2

    def __call__(self, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
        """min of x[lo..hi] for lo <= hi."""
        level = np.frexp((hi - lo + 1).astype(np.float64))[1] - 1
        out = np.empty(len(lo), np.int64)
        for k in np.unique(level):
            at = level == k
            out[at] = np.minimum(self.levels[k][lo[at]], self.levels[k][hi[at] - (1 << int(k)) + 1])
        return out


class _Inducer:
    """Pushes predecessors of one type for suffixes that arrive in order (rising or falling)."""

    def __init__(self, text: np.ndarray, up: np.ndarray, wanted: bool, queue: SymbolQueue, symbols: int, lcp: bool, cap: int):
        self.text, self.up, self.wanted, self.queue, self.cap = text, up, wanted, queue, cap
        self.least = np.full(symbols, -1, np.int64) if lcp else None  # least common prefix since the symbol's last push; -1: none yet

    def feed(self, pos: np.ndarray, prefix: np.ndarray) -> None:
        """Suffixes in order with their common prefixes with the one before."""
        before = pos - 1
        ok = np.flatnonzero((pos > 0) & (self.up[np.maximum(before, 0)] == self.wanted))
        symbols = self.text[before[ok]].astype(np.int64)
        if self.least is None:
            if len(ok):
                order = np.argsort(symbols, kind="stable")
                self.queue.push(symbols[order], np.stack([before[ok][order], np.zeros(len(ok), np.int64)], 1))
            return
        seen = self.least >= 0
        if not len(ok):
            self.least[seen] = np.minimum(self.least[seen], prefix.min())
            return
        order = np.argsort(symbols, kind="stable")
        at, symbols = ok[order], symbols[order]
        first = np.concatenate(([True], symbols[1:] != symbols[:-1]))
        last = np.concatenate((first[1:], [True]))
        ranges = _RangeMin(prefix)
        lo = np.where(first, 0, np.concatenate(([0], at[:-1] + 1)))
        common = ranges(lo, at)
        old = self.least[symbols]
        common = np.where(first, np.where(old < 0, -1, np.minimum(old, common)), common) + 1
        self.queue.push(symbols, np.stack([before[at], np.minimum(common, self.cap)], 1))
        tail = np.concatenate((np.minimum.accumulate(prefix[::-1])[::-1], [self.cap]))
        self.least[seen] = np.minimum(self.least[seen], prefix.min())
        self.least[symbols[last]] = tail[at[last] + 1]


def _run_at(text: np.ndarray, at: int, cap: int) -> int:
    """How often the symbol at ``at`` repeats from there on (at most ``cap`` times)."""
    symbol, k, step = text[at], 0, 64
    while k < cap:
        part = np.asarray(text[at + k : at + k + step])
        other = np.flatnonzero(part != symbol)
        if len(other) or not len(part):
            return min(cap, k + (int(other[0]) if len(other) else 0))
        k, step = k + len(part), min(1 << 16, 2 * step)
    return cap


def suffix_order(text: np.ndarray, folder: str, memory: int = 1 << 20, lcp: bool = True, cap: int = CAP, depth: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """(positions in rising order, common prefix with the one before) as maps of files in ``folder``.

    ``text`` holds non-negative integers and ends with a 0 that occurs nowhere else.
    """
    tag = f"{os.getpid()}-{depth}"
    n, symbols = len(text), max(int(np.max(text[s])) for s in _pieces(len(text), memory)) + 1
    up = rising(text, _new(folder, f"up{tag}", np.bool_, n), min(memory, 1 << 18))
    step = min(memory, FEED)
    found = DiskArray(folder, f"t{tag}", np.int64)
    for s in _pieces(n, memory):
        before = up[s.start - 1 : s.stop - 1] if s.start else np.append(True, up[: s.stop - 1])
        found.append(s.start + np.flatnonzero(up[s] & ~before))
    if not found.size or int(found.map()[-1]) != n - 1:
        found.append(np.array([n - 1]))
    turns = found.map()
    names, kinds = _names_on_disk(text, turns, symbols, folder, tag, min(memory, NAMED))
    # the shorter text; its sentinel is the name of the last turn, which only the end has
    if kinds == len(turns):
        order = _new(folder, f"o{tag}", np.int64, len(turns))
        for s in _pieces(len(turns), memory):
            order[names[s]] = np.arange(s.start, s.stop)
    elif len(turns) <= memory:
        order = sort_in_memory(np.asarray(names))
    else:
        order = suffix_order(names, folder, memory, False, cap, depth + 1)[0]
    starts, common = _new(folder, f"s{tag}", np.int64, len(turns)), _new(folder, f"c{tag}", np.int64, len(turns))
    heads = _new(folder, f"h{tag}", np.int64, symbols + 1)  # where a symbol's turns begin
    for s in _pieces(len(turns), memory):
        starts[s] = turns[np.asarray(order[s])]
        seen, many = np.unique(text[np.asarray(starts[s])], return_counts=True)
        heads[seen.astype(np.int64) + 1] += many
    before = 0
    for s in _pieces(symbols + 1, memory):
        heads[s] = np.cumsum(heads[s]) + before
        before = int(heads[s.stop - 1])
    if lcp and len(starts) > 1:
        for s in _pieces(len(starts) - 1, min(memory, FEED >> 2)):
            common[s.start + 1 : s.stop + 1] = common_prefix(text, np.asarray(starts[s]), np.asarray(starts[s.start + 1 : s.stop + 1]), cap)

    def border(a: int, b: int) -> int:
        return min(_run_at(text, a, cap), _run_at(text, b, cap)) if lcp else 0

    # falling suffixes, in rising order: per symbol first those induced, then the turns
    falling_pos, falling_lcp = DiskArray(folder, f"fp{tag}", np.int64), DiskArray(folder, f"fl{tag}", np.int64)
    queue = SymbolQueue(folder, f"q{tag}", memory)
    inducer = _Inducer(text, up, False, queue, symbols, lcp, cap)
    extent = _new(folder, f"e{tag}", np.int64, symbols + 1)
    for c in range(symbols):
        last = -1
        while queue.has(c):
            for piece in (popped[s] for popped in queue.pop(c) for s in _pieces(len(popped), step)):
                pos, prefix = piece[:, 0], piece[:, 1].copy()
                if last < 0:
                    prefix[0] = 0
                last = int(pos[-1])
                falling_pos.append(pos)
                falling_lcp.append(prefix)
                inducer.feed(pos, prefix)
        extent[c + 1] = falling_pos.size
        lo, hi = heads[c], heads[c + 1]
        for k in range(int(lo), int(hi), step):
            pos, prefix = np.array(starts[k : min(hi, k + step)]), np.array(common[k : min(hi, k + step)])
            if k == lo:
                prefix[0] = border(last, int(pos[0])) if last >= 0 else 0
            inducer.feed(pos, prefix)
    queue.drop()
    # rising suffixes, in falling order: per symbol first those induced, then the falling ones
    fp, fl = falling_pos.map(), falling_lcp.map()
    out_pos, out_lcp = DiskArray(folder, f"op{tag}", np.int64), DiskArray(folder, f"ol{tag}", np.int64)
    queue = SymbolQueue(folder, f"r{tag}", memory, falling=True)
    inducer = _Inducer(text, up, True, queue, symbols, lcp, cap)
    for c in range(symbols - 1, -1, -1):
        last = -1
        while queue.has(c):
            for piece in (popped[s] for popped in queue.pop(c) for s in _pieces(len(popped), step)):
                pos, prefix = piece[:, 0], piece[:, 1].copy()
                if last < 0:
                    prefix[0] = 0
                last = int(pos[-1])
                out_pos.append(pos)
                out_lcp.append(prefix)
                inducer.feed(pos, prefix)
        if c == 0:  # the sentinel, which nothing induces
            out_pos.append(np.array([n - 1]))
            out_lcp.append(np.array([0]))
        lo, hi = int(extent[c]), int(extent[c + 1])
        for top in range(hi, lo, -step):
            bottom = max(lo, top - step)
            pos = np.array(fp[bottom:top][::-1])
            prefix = np.array(fl[bottom + 1 : top + 1][::-1]) if top < hi else np.concatenate(([0], np.array(fl[bottom + 1 : top][::-1])))
            if top == hi:
                prefix[0] = border(last, int(pos[0])) if last >= 0 else 0
            out_pos.append(pos)
            out_lcp.append(prefix)
            inducer.feed(pos, prefix)
    queue.drop()
    del fp, fl
    falling_pos.drop()
    falling_lcp.drop()
    # written from the largest suffix down: reversing puts the common prefix with the larger neighbour first
    positions, prefixes = out_pos.map()[::-1], out_lcp.map()[::-1]
    for x in (out_pos, out_lcp):
        x.file.close()
    return positions, prefixes


def common_with_previous(prefixes: np.ndarray) -> np.ndarray:
    """Turn prefixes with the next suffix (as :func:`suffix_order` leaves them) into prefixes with the previous one."""
    return np.concatenate(([0], np.asarray(prefixes)[:-1]))
