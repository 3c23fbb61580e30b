"""The bundle tree of one level in memory: the exact sequential rules on arrays, for the batches of a progressive answer."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np

PSEUDO_ROOT = 0
#: Edges in a tile of the search for pairs: its matrices stay in a core's cache.
TILE = 256
#: Edges that the scan for groups takes at once.
BLOCK = 1024
#: Bytes of matrices that the full bundler keeps from one iteration to the next; beyond, each iteration finds pairs again.
KEPT_PAIRS = 1 << 25


def compat(e: np.ndarray, q: np.ndarray) -> np.ndarray:
    """Compatibility of one edge (x1, y1, x2, y2) with many, or of as many edges pairwise."""
    e = np.broadcast_to(e, q.shape)
    d, dq = e[:, 2:] - e[:, :2], q[:, 2:] - q[:, :2]
    l2, lq2 = (d * d).sum(1), (dq * dq).sum(1)
    with np.errstate(divide="ignore", invalid="ignore"):
        ln, lq = np.sqrt(l2), np.sqrt(lq2)
        angle = np.abs((d * dq).sum(1)) / (lq * ln)
        mean = (ln + lq) / 2
        length = 2 / (mean / np.minimum(ln, lq) + np.maximum(ln, lq) / mean)
        gap = (e[:, :2] + e[:, 2:]) / 2 - (q[:, :2] + q[:, 2:]) / 2
        position = mean / (mean + np.sqrt((gap * gap).sum(1)))

        def sight(base, along, whole, ends):
            t = [((p - base) * along).sum(1) / whole for p in ends]
            return np.maximum(0, 1 - 2 * np.abs(0.5 - (t[0] + t[1]) / 2) / np.abs(t[0] - t[1]))

        seen = np.minimum(sight(e[:, :2], d, l2, (q[:, :2], q[:, 2:])), sight(q[:, :2], dq, lq2, (e[:, :2], e[:, 2:])))
        out = angle * length * position * seen
    return np.where((l2 == 0) | (lq2 == 0) | (angle < 1e-12), 0.0, out)


def edges_of(sums: np.ndarray) -> np.ndarray:
    return sums[:, :4] / sums[:, 4:]


def friends_among(ids: list[int], ends: np.ndarray, delta: float, fresh: int = 0) -> list[tuple[int, int]]:
    """Compatible pairs of which at least one is behind position ``fresh``."""
    out = []
    for i in range(max(1, fresh), len(ids)):
        near = np.flatnonzero(compat(ends[i], ends[:i]) >= delta)
        out += [(ids[j], ids[i]) for j in near.tolist()]
    return out


class _Shape:
    """What compatibility needs of edges: unit vector, middle (from the middle of all) and length, and products of these."""

    def __init__(self, ends: np.ndarray):
        self.ends, d = ends, ends[:, 2:] - ends[:, :2]
        self.length = np.sqrt((d * d).sum(1))
        self.mid = (ends[:, :2] + ends[:, 2:]) / 2
        if len(ends):
            self.mid -= self.mid.mean(0)
        with np.errstate(divide="ignore", invalid="ignore"):
            self.unit = d / self.length[:, None]
            # rows whose products are u.u, the distance of middles along u over a length, and parts of the term of lengths
            self.along = np.column_stack([self.unit, (self.unit * self.mid).sum(1)])
            self.place = np.column_stack([-self.mid, np.ones(len(ends))]) / self.length[:, None]
            self.scale = np.column_stack([self.length**2, self.length, np.ones(len(ends))])
            self.reach = np.abs(self.mid).max(1, initial=0)
        self.single = [v.astype(np.float32) for v in (self.along, self.place, self.scale, self.mid, self.length)]

    def take(self, at) -> _Shape:
        out = object.__new__(_Shape)
        out.__dict__.update({k: [v[at] for v in x] if k == "single" else x[at] for k, x in self.__dict__.items()})
        return out


_rooms: dict[str, np.ndarray] = {}


def _room(shape: tuple[int, int], kind: type, many: int) -> list[np.ndarray]:
    """Matrices to work in, the same memory each time: fresh pages cost more than the arithmetic on them."""
    cells, key = shape[0] * shape[1], np.dtype(kind).name
    if key not in _rooms or _rooms[key].size < many * cells:
        _rooms[key] = np.empty(many * cells, kind)
    return [_rooms[key][i * cells : (i + 1) * cells].reshape(shape) for i in range(many)]


def _cells(mask: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Rows and columns of what is true; over one axis this takes a fraction of the time that it does over two."""
    return np.divmod(np.flatnonzero(mask), mask.shape[1])


def _meet(one: _Shape, two: _Shape, delta: float) -> np.ndarray:
    """Which edges, none without a length, are compatible with which.

    Single precision tells nearly all; values that its error could put on the wrong side of ``delta`` are decided by
    :func:`compat`.  Where edges are so short for their distance that this error is large, double precision comes first.
    """
    reach = 30 + 8 * (one.reach.max() + two.reach.max()) / min(one.length.min(), two.length.min())
    sizes = one.length.min(), two.length.min(), one.length.max(), two.length.max()
    f = np.float32 if reach < 5e3 and 1e-15 < min(sizes) and max(sizes) < 1e15 else np.float64
    slack = max(1e-9, float(np.finfo(f).eps) * reach)
    (u, m, s, x, a), (v, w, t, y, b) = (e.single if f is np.float32 else (e.along, e.place, e.scale, e.mid, e.length) for e in (one, two))
    seen, off, other = _room((len(a), len(b)), f, 3)
    np.matmul(u[:, :2], v[:, :2].T, out=seen)
    np.matmul(u, w.T, out=off)
    np.matmul(m, v.T, out=other)
    for z in (seen, off, other):
        np.abs(z, out=z)
    np.maximum(off, other, out=off)
    off *= f(2)
    seen -= off  # angle times visibility; no other term is above 1
    if seen.max() < delta - slack:
        return np.zeros(seen.shape, bool)
    gap = np.subtract(x[:, :1], y[:, 0], out=off)
    np.subtract(x[:, 1:], y[:, 1], out=other)
    gap *= gap
    other *= other
    gap += other
    np.sqrt(gap, out=gap)
    gap += a[:, None] / f(2)
    gap += b / f(2)
    # times 2 mean^2 min / ((mean^2 + product) (mean + gap))
    seen *= np.minimum(a[:, None], b, out=other)
    seen *= np.matmul(s * np.array([0.5, 1, 0.5], f), t[:, ::-1].T, out=other)
    gap *= np.matmul(s * np.array([0.25, 1.5, 0.25], f), t[:, ::-1].T, out=other)
    seen /= gap
    mask = seen >= f(delta + slack)
    close = seen >= f(delta - slack)
    if np.count_nonzero(close) > np.count_nonzero(mask):
        close ^= mask
        i, j = _cells(close)
        mask[i, j] = compat(one.ends[i], two.ends[j]) >= delta
    return mask


class _Tiles:
    """Edges that have a length, halved by place, direction and length until a tile holds at most ``tile`` of them.

    ``at`` gives positions in the order of the tiles.  A tile has some finer parts, whose bounds tell which tiles can meet.
    """

    def __init__(self, ends: np.ndarray, tile: int, dealt: bool = False):
        """dealt: the edges come in the order of :func:`tile_order` for this size of tiles."""
        shape = _Shape(ends)
        have = np.flatnonzero(shape.length > 0)
        shape = shape.take(have)
        traits = np.column_stack([shape.mid, np.arctan2(shape.unit[:, 1], shape.unit[:, 0]) % np.pi, np.log(shape.length)])
        order, fine = np.arange(len(have)), max(1, tile // 8)
        todo, parts = [(0, len(have))] if len(have) else [], []
        while todo:
            lo, hi = todo.pop()
            if hi - lo <= fine:
                parts.append((lo, hi))
                continue
            unit = tile if hi - lo > tile else fine
            half = unit * (-(-(hi - lo) // unit) // 2)
            if not dealt:
                t = traits[order[lo:hi]]
                wide = np.ptp(t, axis=0)
                wide[:2] /= np.exp(t[:, 3].mean())
                order[lo:hi] = order[lo:hi][np.argpartition(t[:, int(wide.argmax())], half)]
            todo += [(lo, lo + half), (lo + half, hi)]
        parts.sort()
        self.at, self.shape = have[order], shape.take(order)
        self.starts = np.array([lo for lo, _ in parts], np.int64)
        self.stops = np.array([hi for _, hi in parts], np.int64)
        #: first part of each tile, and the number of parts at the end
        self.tiles = np.append(np.flatnonzero(np.diff(self.starts // tile, prepend=-1)), len(parts))
        if parts:
            s, turn = self.shape, traits[order, 2]
            low, high = (lambda v: np.minimum.reduceat(v, self.starts)), (lambda v: np.maximum.reduceat(v, self.starts))
            self.mid, self.unit, self.length = (low(s.mid), high(s.mid)), (low(s.unit), high(s.unit)), (low(s.length), high(s.length))
            self.turn, self.spread = (low(turn) + high(turn)) / 2, (high(turn) - low(turn)) / 2

    def __len__(self) -> int:
        return len(self.tiles) - 1

    def best(self, p: slice, q: slice) -> np.ndarray:
        """Bounds of the compatibility between parts: the best length, position, direction and visibility taken for themselves."""
        (ml, mh), (ul, uh), (least, most) = self.mid, self.unit, self.length
        one = lambda v: v[p][:, None]
        least_p, most_p = one(least), one(most)
        mean = (most_p + most[q]) / 2
        ratio = np.minimum(1, np.minimum(most_p / least[q], most[q] / least_p))
        turn = np.abs(one(self.turn) - self.turn[q])
        turn = np.maximum(0, np.minimum(turn, np.pi - turn) - one(self.spread) - self.spread[q])
        gap2, across = 0, [[0, 0], [0, 0]]
        for c in (0, 1):
            lo, hi = one(ml[:, c]) - mh[q, c], one(mh[:, c]) - ml[q, c]
            gap2 = gap2 + np.maximum(0, np.maximum(lo, -hi)) ** 2
            for side, (a, b) in enumerate(((one(ul[:, c]), one(uh[:, c])), (ul[q, c], uh[q, c]))):
                ends = (lo * a, lo * b, hi * a, hi * b)
                across[side][0] = across[side][0] + np.minimum(np.minimum(*ends[:2]), np.minimum(*ends[2:]))
                across[side][1] = across[side][1] + np.maximum(np.maximum(*ends[:2]), np.maximum(*ends[2:]))
        off = [np.maximum(0, np.maximum(lo, -hi)) for lo, hi in across]
        seen = np.cos(np.minimum(turn, np.pi / 2)) - 2 * np.maximum(off[0] / most[q], off[1] / most_p)
        return 2 / ((1 + ratio) / (2 * ratio) + 2 / (1 + ratio)) * mean / (mean + np.sqrt(gap2)) * seen

    def partners(self, p: int, stop: int, delta: float) -> Iterator[tuple[slice, slice]]:
        """Ranges of edges, of tile ``p`` and of each tile before ``stop``, that can hold compatible pairs."""
        mine = slice(int(self.tiles[p]), int(self.tiles[p + 1]))
        can = self.best(mine, slice(0, int(self.tiles[stop]))) >= delta - 1e-9
        for q in np.flatnonzero(np.logical_or.reduceat(can.any(0), self.tiles[:stop])).tolist():
            first = int(self.tiles[q])
            block = can[:, first : int(self.tiles[q + 1])]
            rows, columns = np.flatnonzero(block.any(1)), np.flatnonzero(block.any(0)) + first
            rows += mine.start
            yield slice(int(self.starts[rows[0]]), int(self.stops[rows[-1]])), slice(int(self.starts[columns[0]]), int(self.stops[columns[-1]]))


def _meetings(ends: np.ndarray, delta: float, tile: int | None = None) -> tuple[np.ndarray, Iterator[tuple[slice, slice, np.ndarray]]]:
    """An order of positions, and all compatible pairs as matrices over two ranges of that order; a pair comes once.

    Edges are dealt into tiles of like place, direction and length; tiles that can't hold a pair for ``delta`` don't meet.
    """
    tile = tile or TILE
    if delta <= 0:  # all pairs, also of edges without a length
        parts = [slice(s, min(s + tile, len(ends))) for s in range(0, len(ends), tile)]
        size = lambda one: one.stop - one.start
        return np.arange(len(ends)), ((one, two, np.tri(size(one), size(two), -1 if one == two else tile, dtype=bool)) for p, one in enumerate(parts) for two in parts[: p + 1])
    tiles = _Tiles(ends, tile)
    return tiles.at, _pairs_of(tiles, range(len(tiles)), delta)


def _pairs_of(tiles: _Tiles, some: range, delta: float) -> Iterator[tuple[slice, slice, np.ndarray]]:
    """Compatible pairs of ``some`` tiles with themselves and with all tiles before them."""
    for p in some:
        begin = int(tiles.starts[tiles.tiles[p]])
        for one, two in tiles.partners(p, p + 1, delta):
            mask = _meet(tiles.shape.take(one), tiles.shape.take(two), delta)
            if two.start >= begin:
                mask &= np.tri(*mask.shape, one.start - two.start - 1, dtype=bool)
            if mask.any():
                yield one, two, mask


def tile_order(ends: np.ndarray) -> np.ndarray:
    """All positions in the order of the tiles, edges without a length behind the others."""
    at = _Tiles(ends, TILE).at
    return np.concatenate([at, np.setdiff1d(np.arange(len(ends)), at)])


def near_pairs(ends: np.ndarray, delta: float, tile: int | None = None) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """All compatible pairs in pieces: positions (later, earlier), as 32-bit numbers."""
    at, pairs = _meetings(ends, delta, tile)
    for one, two, mask in pairs:
        i, j = _cells(mask)
        i, j = at[i + one.start], at[j + two.start]
        yield np.maximum(i, j).astype(np.int32), np.minimum(i, j).astype(np.int32)


def _befriended(ends: np.ndarray, some: np.ndarray, delta: float) -> np.ndarray:
    """Those positions ``some`` whose edge is compatible with any other."""
    tiles, wanted = _Tiles(ends, TILE), np.zeros(len(ends), bool)
    wanted[some] = True
    wanted, found = wanted[tiles.at], []
    for p in range(len(tiles)):
        lo, hi = int(tiles.starts[tiles.tiles[p]]), int(tiles.stops[tiles.tiles[p + 1] - 1])
        # neighbours first: most find a friend in their own tile
        for one, two in sorted(tiles.partners(p, len(tiles), delta), key=lambda r: abs(r[1].start - lo)) if wanted[lo:hi].any() else ():
            left = np.flatnonzero(wanted[one]) + one.start
            if len(left):
                mask = _meet(tiles.shape.take(left), tiles.shape.take(two), delta)
                self_ = np.flatnonzero((left >= two.start) & (left < two.stop))
                mask[self_, left[self_] - two.start] = False
                done = left[mask.any(1)]
                wanted[done] = False
                found.append(tiles.at[done])
    return np.concatenate(found) if found else np.empty(0, np.int64)


def first_cliques(ends: np.ndarray, delta: float, order: np.ndarray) -> list[list[int]]:
    """:func:`greedy_cliques` over all compatible pairs of edges, by positions, without making these pairs.

    A block of edges meets the founders of all groups; only groups whose founder is a friend are looked into, member after
    member in widening steps, until one is no friend.  Within the block the scan goes edge by edge.
    """
    if delta <= 0:
        return [order.tolist()] if len(order) > 1 else []
    shape = _Shape(ends)
    order = order[shape.length[order] > 0]
    shape = shape.take(order)
    n, groups, of = len(order), [], np.full(len(order), -1, np.int64)
    for lo in range(0, n, BLOCK):
        here = shape.take(slice(lo, min(lo + BLOCK, n)))
        fits = _fitting(shape, here, lo, of, groups, delta)
        inside, known = _meet(here, here, delta), len(groups)
        founders, joined = np.empty(len(here.length), np.int64), {}
        for b in range(len(here.length)):
            friend, g = inside[b], -1
            for c in fits.get(b, ()):
                if c not in joined or friend[joined[c]].all():
                    g = c
                    break
            if g < 0:
                for c in np.flatnonzero(friend[founders[: len(groups) - known]]).tolist():
                    if friend[joined[c + known]].all():
                        g = c + known
                        break
            if g < 0:
                g = len(groups)
                founders[g - known] = b
                groups.append([])
            groups[g].append(lo + b)
            joined.setdefault(g, []).append(b)
            of[lo + b] = g
    alone = np.array([g[0] for g in groups if len(g) == 1], np.int64)
    kept = set(_befriended(shape.ends, alone, delta).tolist()) if len(alone) else set()
    return [order[g].tolist() for g in groups if len(g) > 1 or g[0] in kept]


def _fitting(shape: _Shape, here: _Shape, lo: int, of: np.ndarray, groups: list[list[int]], delta: float) -> dict[int, list[int]]:
    """For edges of a block, by their place in it: the groups, in order, all of whose members before the block are friends."""
    member = np.argsort(of[:lo], kind="stable")
    size = np.bincount(of[:lo], minlength=len(groups))
    begin = np.cumsum(size) - size
    founder, out = np.array([g[0] for g in groups], np.int64), []
    for at in range(0, len(groups), BLOCK):
        edge, group = _cells(_meet(here, shape.take(founder[at : at + BLOCK]), delta))
        group += at
        done, step = 1, 1
        while len(edge):
            over = size[group] <= done
            out.append((edge[over], group[over]))
            edge, group = edge[~over], group[~over]
            for part in np.array_split(np.arange(len(edge)), -(-len(edge) * step // BLOCK**2) or 1) if len(edge) else ():
                many = np.minimum(step, size[group[part]] - done)
                first = np.cumsum(many) - many
                whose = np.repeat(part, many)
                m = member[begin[group[whose]] + done + np.arange(len(whose)) - np.repeat(first, many)]
                ok = np.logical_and.reduceat(_friends(shape, lo + edge[whose], m, delta), first)
                edge[part[~ok]] = -1
            stay = edge >= 0
            edge, group = edge[stay], group[stay]
            done, step = done + step, step * 2
    fits: dict[int, list[int]] = {}
    if out:
        edge, group = (np.concatenate(v) for v in zip(*out))
        by = np.lexsort((group, edge))
        for e, g in zip(edge[by].tolist(), group[by].tolist()):
            fits.setdefault(e, []).append(g)
    return fits


def _friends(shape: _Shape, i: np.ndarray, j: np.ndarray, delta: float) -> np.ndarray:
    """Whether edges i and j, none without a length, are compatible, pair by pair."""
    la, lb, ua, ub = shape.length[i], shape.length[j], shape.unit[i], shape.unit[j]
    g = shape.mid[i] - shape.mid[j]
    off = np.maximum(np.abs((g * ua).sum(1)) / lb, np.abs((g * ub).sum(1)) / la)
    mean, small_ = (la + lb) / 2, np.minimum(la, lb)
    value = 2 * mean * mean * small_ / ((mean * mean + la * lb) * (mean + np.sqrt((g * g).sum(1)))) * (np.abs((ua * ub).sum(1)) - 2 * off)
    out = value >= delta
    close = np.flatnonzero(np.abs(value - delta) < 1e-9)
    if len(close):
        out[close] = compat(shape.ends[i[close]], shape.ends[j[close]]) >= delta
    return out


def greedy_cliques(order: list[int], friends: dict[int, set[int]]) -> list[list[int]]:
    """Groups by a scan: a node joins the first group all of whose members are its friends; loners found none."""
    groups: list[list[int]] = []
    of: dict[int, int] = {}
    for node in order:
        mine = friends.get(node)
        if not mine:
            continue
        g = next((g for g in sorted({of[f] for f in mine if f in of}) if mine.issuperset(groups[g])), None)
        if g is None:
            g = len(groups)
            groups.append([])
        groups[g].append(node)
        of[node] = g
    return groups


class SmallTree:
    """Nodes of one level.  Children that are not leaves are rows of one array per parent (sums and weight).

    strict: an adopted leaf that doesn't fit all leaves of its parent splits that parent's children into groups that
    are mutually compatible again, and the split goes on upwards (the costly variant).  max_children: a node with
    more children groups them under new inner nodes.  max_depth: leaves lie at most that deep.
    """

    def __init__(self, delta: float, strict: bool = False, max_children: int | None = None, max_depth: int | None = None):
        self.delta, self.strict, self.max_children, self.max_depth = delta, strict, max_children, max_depth
        self.parent: dict[int, int] = {}
        self.kind: dict[int, str] = {}
        self.row: dict[int, int] = {}
        self.kids: dict[int, list[int]] = {}
        self.sums: dict[int, np.ndarray] = {}
        self.leaf: dict[int, np.ndarray] = {}
        self.members: dict[int, dict[int, None]] = {}
        self.work = self.splits = 0

    # --- structure ---------------------------------------------------------------------------------------

    def add(self, node: int, parent: int, sums: np.ndarray, kind: str = "inner") -> None:
        """A non-leaf node under ``parent``."""
        kids = self.kids.setdefault(parent, [])
        table = self.sums.get(parent)
        if table is None or len(kids) == len(table):
            grown = np.zeros((max(4, 2 * len(kids)), 5))
            if table is not None:
                grown[: len(kids)] = table[: len(kids)]
            self.sums[parent] = table = grown
        table[len(kids)] = sums
        self.parent[node], self.row[node], self.kind[node] = parent, len(kids), kind
        kids.append(node)

    def drop(self, node: int) -> None:
        """Takes a non-leaf node from its parent's rows."""
        up = self.parent.pop(node)
        at, last = self.row.pop(node), len(self.kids[up]) - 1
        self.kind.pop(node)
        if at != last:
            moved = self.kids[up][last]
            self.kids[up][at], self.row[moved] = moved, at
            self.sums[up][at] = self.sums[up][last]
        self.kids[up].pop()

    def put_leaf(self, leaf: int, parent: int, sums: np.ndarray) -> None:
        self.parent[leaf], self.leaf[leaf], self.kind[leaf] = parent, sums, "leaf"
        self.members.setdefault(parent, {})[leaf] = None

    def sums_of(self, node: int) -> np.ndarray:
        if node in self.leaf:
            return self.leaf[node]
        if node == PSEUDO_ROOT:
            return self.sums[0][: len(self.kids[0])].sum(0) if self.kids.get(0) else np.zeros(5)
        return self.sums[self.parent[node]][self.row[node]]

    def shift(self, node: int, change: np.ndarray) -> None:
        """Adds to the node and all nodes above it."""
        while node != PSEUDO_ROOT:
            self.sums[self.parent[node]][self.row[node]] += change
            node = self.parent[node]

    def depth_of(self, node: int) -> int:
        d = 0
        while node != PSEUDO_ROOT:
            node, d = self.parent[node], d + 1
        return d

    def below(self, node: int) -> list[int]:
        return [*self.kids.get(node, ()), *self.members.get(node, ())]

    def fresh_id(self, members: list[int], turn: int) -> int:
        """Id of a node over leaves whose smallest is k: -(64 k + turn), or the next free turn."""
        low = min(self.low(m) for m in members)
        node = -(low * 64 + turn)
        while node in self.parent:
            turn += 1
            node = -(low * 64 + turn)
        return node

    def low(self, node: int) -> int:
        """The smallest leaf that named the node."""
        return node if node > 0 else (-node) >> 6

    # --- building and inserting ----------------------------------------------------------------------------

    def build(self, ids: list[int], ends: np.ndarray, w: np.ndarray) -> None:
        """The first batch: group mutually compatible tops, add a parent, repeat until no pair is left."""
        sums = {i: np.append(e * k, k) for i, e, k in zip(ids, ends, w)}
        low, tops, turn, above = {i: i for i in ids}, list(ids), 0, {}
        while tops:
            turn += 1
            table = edges_of(np.array([sums[t] for t in tops]))
            order_ = np.array(sorted(range(len(tops)), key=lambda k: (-sums[tops[k]][4], tops[k])))
            cliques = first_cliques(table, self.delta, order_)
            if not cliques:
                break
            grouped, made = set(), []
            for members in ([tops[k] for k in g] for g in cliques if len(g) > 1):
                k = min(low[m] for m in members)
                node = -(k * 64 + min(turn, 62))
                while node in sums:  # past 62 rounds: an id that the round can't name
                    node -= 1 << 62
                sums[node], low[node] = sum(sums[m] for m in members), k
                above |= {m: node for m in members}
                grouped.update(members)
                made.append(node)
            tops = [t for t in tops if t not in grouped] + made
        order: dict[int, list[int]] = {}
        for child, up in above.items():
            order.setdefault(up, []).append(child)
        todo = []
        for t in tops:
            if t > 0:
                node = -(t * 64 + 63)
                self.add(node, 0, sums[t].copy(), "replica")
                self.put_leaf(t, node, sums[t])
            else:
                self.add(t, 0, sums[t])
                todo.append(t)
        while todo:
            up = todo.pop()
            for child in sorted(order[up]):
                if child > 0:
                    self.put_leaf(child, up, sums[child])
                else:
                    self.add(child, up, sums[child])
                    todo.append(child)
        if self.max_children:
            for node in [n for n, k in list(self.kind.items()) if k != "leaf"]:
                self._bound(node)

    def home(self, e: np.ndarray) -> int:
        """Deepest node reached by following the most compatible non-leaf child; 0 if none fits."""
        at, depth = PSEUDO_ROOT, 0
        while (kids := self.kids.get(at)) and (self.max_depth is None or depth + 1 < self.max_depth):
            self.work += len(kids)
            ce = np.round(compat(e, edges_of(self.sums[at][: len(kids)])), 9)
            most = ce.max()
            if most < self.delta:
                break
            at, depth = min(kids[i] for i in np.flatnonzero(ce == most)), depth + 1
        return at

    def insert(self, leaf: int, e: np.ndarray, w: float = 1.0) -> int:
        """Adopts a leaf and returns its parent (a new replica where nothing fits)."""
        at, sums = self.home(e), np.append(e * w, w)
        if at == PSEUDO_ROOT:
            at = -(leaf * 64 + 63)
            while at in self.parent:  # the edge's earlier replica, kept by other leaves
                at += 1
            self.add(at, 0, np.zeros(5), "replica")
        self.put_leaf(leaf, at, sums)
        self.shift(at, sums)
        if self.strict:
            self._keep_strict(at)
        if self.max_children:
            self._bound(self.parent[leaf])
        return self.parent[leaf]

    def delete(self, leaf: int) -> None:
        """Found by pointer, subtracted upwards; nodes left without weight go."""
        up, sums = self.parent.pop(leaf), self.leaf.pop(leaf)
        self.kind.pop(leaf)
        del self.members[up][leaf]
        self.shift(up, -sums)
        while up != PSEUDO_ROOT and not self.below(up):
            above = self.parent[up]
            self.drop(up)
            self.members.pop(up, None)
            self.kids.pop(up, None)
            self.sums.pop(up, None)
            up = above

    # --- the rejected variant and the bounds ----------------------------------------------------------------

    def _groups(self, children: list[int]) -> list[list[int]]:
        """Children in mutually compatible groups, loners as groups of one."""
        table = edges_of(np.array([self.sums_of(c) for c in children]))
        friends: dict[int, set[int]] = {}
        for a, b in friends_among(children, table, self.delta):
            friends.setdefault(a, set()).add(b)
            friends.setdefault(b, set()).add(a)
        self.work += len(children) * (len(children) - 1) // 2
        groups = greedy_cliques(sorted(children, key=lambda c: (-self.sums_of(c)[4], c)), friends)
        held = {m for g in groups for m in g}
        return groups + [[c] for c in children if c not in held]

    def _hang(self, child: int, up: int) -> None:
        """Moves a child with all that is below it under another parent; sums above are the caller's."""
        sums = self.sums_of(child).copy()
        if child in self.leaf:
            del self.members[self.parent[child]][child]
            self.put_leaf(child, up, sums)
        else:
            kind = self.kind[child]
            self.drop(child)
            self.add(child, up, sums, kind)

    def _keep_strict(self, node: int) -> None:
        """Splits the node's children into mutually compatible groups, which become its siblings, and so on upwards."""
        while node != PSEUDO_ROOT:
            up = self.parent[node]
            groups = self._groups(self.below(node))
            if len(groups) == 1:
                return
            self.splits += 1
            for members in groups[1:]:
                fresh = self.fresh_id(members, 1)
                total = sum(self.sums_of(m) for m in members)
                self.sums[up][self.row[node]] -= total
                self.add(fresh, up, total)
                for m in members:
                    self._hang(m, fresh)
            node = up

    def _bound(self, node: int) -> None:
        """Groups the children of a node that has too many; halves that no group makes smaller are cut by order."""
        children = self.below(node)
        if node == PSEUDO_ROOT or len(children) <= self.max_children or (self.max_depth and self.depth_of(node) + 2 > self.max_depth):
            return
        groups = [g for g in self._groups(children) if len(g) > 1]
        if not groups or len(groups[0]) == len(children):
            half = -(-len(children) // 2)
            groups = [children[:half], children[half:]]
        self.splits += 1
        for members in groups:
            if len(members) < 2:
                continue
            fresh = self.fresh_id(members, 1)
            self.add(fresh, node, sum(self.sums_of(m) for m in members))
            for m in members:
                self._hang(m, fresh)
            self._bound(fresh)

    # --- the size cap ----------------------------------------------------------------------------------------

    def size(self) -> int:
        return len(self.kind) + 1

    def compact(self, max_nodes: int) -> dict[int, int]:
        """Merges the closest siblings until at most ``max_nodes`` (3 or more) nodes are left: leaves, then other nodes.

        Returns the leaf that stands for each leaf that was merged away.
        """
        into: dict[int, int] = {}
        while self.size() > max(3, max_nodes):
            merged = 0
            for pool in (self.members, self.kids):
                pairs = []
                for children in pool.values():
                    ids = sorted(children)
                    if len(ids) < 2:
                        continue
                    table = edges_of(np.array([self.sums_of(i) for i in ids]))
                    for k in range(1, len(ids)):
                        ce = compat(table[k], table[:k])
                        j = int(ce.argmax())
                        pairs.append((-round(float(ce[j]), 9), ids[j], ids[k]))
                used: set[int] = set()
                for _, a, b in sorted(pairs):
                    if self.size() <= max(3, max_nodes):
                        break
                    if a in used or b in used:
                        continue
                    used |= {a, b}
                    merged += 1
                    if a in self.leaf:
                        keep, gone = min(a, b), max(a, b)
                        self.leaf[keep] = self.leaf[keep] + self.leaf.pop(gone)
                        del self.members[self.parent.pop(gone)][gone]
                        self.kind.pop(gone)
                        into[gone] = keep
                    else:
                        keep, gone = max(a, b), min(a, b)
                        total = self.sums_of(gone).copy()
                        for child in self.below(gone):
                            self._hang(child, keep)
                        self.sums[self.parent[keep]][self.row[keep]] += total
                        self.drop(gone)
                if merged:
                    break
            if not merged:  # no siblings of one sort: the smallest node below a top gives its children to its parent
                lower = [n for n, k in self.kind.items() if k != "leaf" and self.parent[n] != PSEUDO_ROOT]
                if not lower:
                    break
                node = min(lower, key=lambda n: (len(self.below(n)), n))
                for child in self.below(node):
                    self._hang(child, self.parent[node])
                self.drop(node)
        return {k: self._end(v, into) for k, v in into.items()}

    @staticmethod
    def _end(leaf: int, into: dict[int, int]) -> int:
        while leaf in into:
            leaf = into[leaf]
        return leaf

    # --- rows ------------------------------------------------------------------------------------------------

    def rows(self) -> list[tuple]:
        """(node, parent or None, kind, depth, path, sums of four ends, weight) of all nodes, root included."""
        path: dict[int, list[int]] = {PSEUDO_ROOT: [PSEUDO_ROOT]}

        def route(n: int) -> list[int]:
            chain = []
            while n not in path:
                chain.append(n)
                n = self.parent[n]
            for c in reversed(chain):
                path[c] = path[self.parent[c]] + [c]
            return path[chain[0]] if chain else path[n]

        out = [(0, None, "root", 0, [0], *map(float, self.sums_of(0)[:4]), int(round(self.sums_of(0)[4])))]
        for n, kind in self.kind.items():
            s = self.sums_of(n)
            out.append((n, self.parent[n], kind, len(route(n)) - 1, route(n), *map(float, s[:4]), int(round(s[4]))))
        return out

    def load(self, rows: list[tuple]) -> None:
        """rows: (node, parent, kind, sums of four ends, weight) in any order, root excepted."""
        known = {r[0]: r for r in rows}
        placed: set[int] = {PSEUDO_ROOT}
        for r in rows:
            chain = []
            node = r[0]
            while node not in placed:
                chain.append(node)
                node = known[node][1]
            for n in reversed(chain):
                _, up, kind, *sums = known[n]
                if kind == "leaf":
                    self.put_leaf(n, up, np.array(sums, float))
                else:
                    self.add(n, up, np.array(sums, float), kind)
                placed.add(n)


# --- curves ------------------------------------------------------------------------------------------------


def lines(e: np.ndarray, m: int) -> np.ndarray:
    """Control points of straight edges."""
    t = np.arange(m + 1) / m
    return e[:, None, :2] + (e[:, None, 2:] - e[:, None, :2]) * t[None, :, None]


def stiff(e: np.ndarray, m: int, stiffness: float) -> np.ndarray:
    length = np.sqrt(((e[:, :2] - e[:, 2:]) ** 2).sum(1))
    return np.where(length > 0, stiffness * m / np.where(length > 0, length, 1), 0)[:, None, None]


def bend(e: np.ndarray, proxy: np.ndarray, weight: np.ndarray, m: int, iters: int, step: float, stiffness: float, eps: float, clamp: str = "proxy") -> np.ndarray:
    """Control points of edges that each bend to their own weighted proxy."""
    p, goal, w, k = lines(e, m), lines(proxy, m), weight[:, None, None], stiff(e, m, stiffness)
    for _ in range(iters):
        pull = k * (p[:, :-2] + p[:, 2:] - 2 * p[:, 1:-1])
        d = goal[:, 1:-1] - p[:, 1:-1]
        d2 = (d**2).sum(2, keepdims=True)
        move = step * d * np.where(d2 < eps * eps, 0, w / np.where(d2 < eps * eps, 1, d2))
        if clamp == "proxy":
            move = np.where((move**2).sum(2, keepdims=True) > d2, d, move)
        p[:, 1:-1] += step * pull + move
    return p


def _pull(x: np.ndarray, y: np.ndarray, one: slice, two: slice, mask: np.ndarray, force: np.ndarray, eps: float) -> None:
    """Adds to ``force`` (point, axis, edge) what the pairs of ``mask`` pull each other's inner points."""
    if 8 * np.count_nonzero(mask) < mask.size:
        i, j = _cells(mask)
        for k in range(1, len(x) - 1):
            dx, dy = x[k, two][j] - x[k, one][i], y[k, two][j] - y[k, one][i]
            d2 = dx * dx + dy * dy
            d2[d2 < eps * eps] = np.inf
            for c, d in ((0, dx / d2), (1, dy / d2)):
                force[k, c, one] += np.bincount(i, d, mask.shape[0])
                force[k, c, two] -= np.bincount(j, d, mask.shape[1])
        return
    d2, share = _room(mask.shape, float, 2)
    for k in range(1, len(x) - 1):
        xa, ya, xb, yb = x[k, one], y[k, one], x[k, two], y[k, two]
        np.subtract(xa[:, None], xb, out=d2)
        np.subtract(ya[:, None], yb, out=share)
        d2 *= d2
        share *= share
        d2 += share
        if d2.min() < eps * eps:
            d2[d2 < eps * eps] = np.inf
        np.divide(mask, d2, out=share)
        for at, rows, (ax, ay), (bx, by) in ((one, share, (xa, ya), (xb, yb)), (two, share.T, (xb, yb), (xa, ya))):
            whole = rows @ np.ones(len(bx))
            force[k, 0, at] += rows @ bx - ax * whole
            force[k, 1, at] += rows @ by - ay * whole


def pulls(e: np.ndarray, points: np.ndarray, delta: float, eps: float, share: int, shares: int) -> tuple[np.ndarray, int]:
    """What the pairs of one of ``shares`` parts of the tiles pull the points of edges, and how many pairs these are.

    The edges come in :func:`tile_order`.  Over all shares each pair comes once.
    """
    tiles = _Tiles(e, TILE, dealt=True)
    x, y = (np.ascontiguousarray(points[tiles.at, :, c].T) for c in (0, 1))
    sums, many = np.zeros((len(x), 2, len(tiles.at))), 0
    for one, two, mask in _pairs_of(tiles, range(len(tiles) * share // shares, len(tiles) * (share + 1) // shares), delta):
        many += int(np.count_nonzero(mask))
        _pull(x, y, one, two, mask, sums, eps)
    force = np.zeros_like(points)
    force[tiles.at] = sums.transpose(2, 0, 1)
    return force, many


def moved(p: np.ndarray, force: np.ndarray, k: np.ndarray, step: float) -> np.ndarray:
    """Control points after an iteration of the full bundler."""
    inner = k * (p[:, :-2] + p[:, 2:] - 2 * p[:, 1:-1])
    return np.concatenate([p[:, :1], p[:, 1:-1] + step * (inner + force[:, 1:-1]), p[:, -1:]], 1)


def bend_all(e: np.ndarray, delta: float, m: int, iters: int, step: float, stiffness: float, eps: float) -> tuple[np.ndarray, int]:
    """Control points of edges that all pull each compatible one (the full bundler), and the number of pairs."""
    kept: list[tuple[slice, slice, np.ndarray, tuple[int, int]]] | None = []
    many, size = sum(len(a) for a, _ in near_pairs(e, delta)) if not iters else 0, 0
    p, k = lines(e, m), stiff(e, m, stiffness)
    for turn in range(iters):
        force = np.zeros_like(p)
        if turn and kept is not None:
            pairs = ((one, two, np.unpackbits(bits, count=rows * columns).reshape(rows, columns).view(bool)) for one, two, bits, (rows, columns) in kept)
        else:
            at, pairs = _meetings(e, delta)
        x, y = (np.ascontiguousarray(p[at, :, c].T) for c in (0, 1))
        sums = np.zeros((m + 1, 2, len(at)))
        for one, two, mask in pairs:
            if not turn:
                many += int(np.count_nonzero(mask))
                size += mask.size // 8 + 1
                if size > KEPT_PAIRS or iters == 1:
                    kept = None
                if kept is not None:
                    kept.append((one, two, np.packbits(mask), mask.shape))
            _pull(x, y, one, two, mask, sums, eps)
        force[at] = sums.transpose(2, 0, 1)
        p = moved(p, force, k, step)
    return p, many
