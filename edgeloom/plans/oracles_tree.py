"""SQL (DuckDB) for the bundle tree: grouping by rounds, guided insertion, curves bent to proxies.

A tree under construction is one row that holds its nodes as a list; rounds and insertions are steps of a recursion.
"""

from __future__ import annotations

from .oracles import BASE_BOLT, FEW, _grid, _levels, _subdivided, _terms

ENDS = ("x1", "y1", "x2", "y2")
SUMS = ("s1", "s2", "s3", "s4")
NODE = "STRUCT(id BIGINT, up BIGINT, kind VARCHAR, low BIGINT, s1 DOUBLE, s2 DOUBLE, s3 DOUBLE, s4 DOUBLE, w BIGINT)"
PACKED = "((c_lo // 1000000) % 10000 * 10000 + c_lo % 10000) * 100000000 + (c_hi // 1000000) % 10000 * 10000 + c_hi % 10000"


def _flat(source: str) -> str:
    """Edges from left to right."""
    return f"SELECT id, CASE WHEN f THEN x2 ELSE x1 END AS x1, CASE WHEN f THEN y2 ELSE y1 END AS y1, CASE WHEN f THEN x1 ELSE x2 END AS x2, CASE WHEN f THEN y1 ELSE y2 END AS y2 FROM (SELECT *, x1 > x2 OR (x1 = x2 AND y1 > y2) AS f FROM ({source}))"


TWO_BATCHES = f"""{BASE_BOLT}, {_levels(5)}, {_grid('h1')}, {_grid('h2', '2')},
e1 AS ({_flat(f'SELECT {PACKED} AS id, x1, y1, x2, y2 FROM dr')}),
e2 AS ({_flat(f'SELECT {PACKED} AS id, x1, y1, x2, y2 FROM dr2 ANTI JOIN dr USING (c_lo, c_hi)')})"""


def _ce(p: str, q: str) -> str:
    """Compatibility of two nodes: their edges are sums over weight."""
    return _terms(tuple(f"({p}.{s} / {p}.w)" for s in SUMS), tuple(f"({q}.{s} / {q}.w)" for s in SUMS))["ce"]


def _leaf(up: str = "NULL::BIGINT") -> str:
    return f"{{'id': id, 'up': {up}, 'kind': 'leaf', 'low': id, 's1': x1, 's2': y1, 's3': x2, 's4': y2, 'w': 1}}::{NODE}"


def build(edges: str, name: str = "n0") -> str:
    """``name``: nodes without the root.  A round groups mutually compatible tops, in order of weight and id, under new parents."""
    friends = f"list_transform(tops, lambda t: {{'nw': -t.w, 'id': t.id, 'fr': list_transform(list_filter(tops, lambda u: u.id <> t.id AND {_ce('t', 'u')} >= 0.6), lambda u: u.id), 'gs': []::BIGINT[][]}})"
    fits = "list_position(list_transform(a.gs, lambda g: list_has_all(x.fr, g)), true)"
    place = f"{{'nw': 0::BIGINT, 'id': 0::BIGINT, 'fr': []::BIGINT[], 'gs': CASE WHEN len(x.fr) = 0 THEN a.gs WHEN {fits} IS NULL THEN list_append(a.gs, [x.id]) ELSE list_transform(a.gs, lambda g, i: CASE WHEN i = {fits} THEN list_append(g, x.id) ELSE g END) END}}"
    total = lambda s: f"list_sum(list_transform(list_filter(tops, lambda t: list_contains(g, t.id)), lambda t: t.{s}))"
    low = "list_min(list_transform(list_filter(tops, lambda t: list_contains(g, t.id)), lambda t: t.low))"
    parent = f"{{'id': -({low} * 64 + r), 'up': NULL::BIGINT, 'kind': 'inner', 'low': {low}, {', '.join(repr(s) + ': ' + total(s) for s in SUMS)}, 'w': {total('w')}::BIGINT}}::{NODE}"
    under = "{'id': t.id, 'up': list_filter(made, lambda m: list_contains(m.g, t.id))[1].p.id, 'kind': t.kind, 'low': t.low, 's1': t.s1, 's2': t.s2, 's3': t.s3, 's4': t.s4, 'w': t.w}::" + NODE
    first = "[{'nw': 0::BIGINT, 'id': 0::BIGINT, 'fr': []::BIGINT[], 'gs': []::BIGINT[][]}]"
    return f"""{name}_r AS (
  SELECT 0::BIGINT AS r, list({_leaf()} ORDER BY id) AS tops, []::{NODE}[] AS placed, true AS going FROM {edges}
  UNION ALL
  SELECT r, list_concat(list_filter(tops, lambda t: NOT list_contains(grouped, t.id)), list_transform(made, lambda m: m.p)), list_transform(list_filter(tops, lambda t: list_contains(grouped, t.id)), lambda t: {under}), len(made) > 0
  FROM (SELECT *, flatten(list_transform(made, lambda m: m.g)) AS grouped FROM (
    SELECT *, list_transform(groups, lambda g: {{'g': g, 'p': {parent}}}) AS made FROM (
      SELECT r + 1 AS r, tops, list_filter(list_reduce(list_concat({first}, list_sort({friends})), lambda a, x: {place}).gs, lambda g: len(g) > 1) AS groups FROM {name}_r WHERE going)))),
{name}_top AS (SELECT unnest(tops, recursive := true) FROM {name}_r WHERE r = (SELECT max(r) FROM {name}_r)),
{name} AS (SELECT id, up, kind, s1, s2, s3, s4, w FROM (SELECT unnest(placed, recursive := true) FROM {name}_r)
  UNION ALL SELECT id, CASE WHEN kind = 'leaf' THEN -(id * 64 + 63) ELSE 0 END, kind, s1, s2, s3, s4, w FROM {name}_top
  UNION ALL SELECT -(id * 64 + 63), 0, 'replica', s1, s2, s3, s4, w FROM {name}_top WHERE kind = 'leaf')"""


def insert_one_by_one(tree: str, edges: str, name: str = "n1", deepest: int = 16) -> str:
    """``name``: nodes of ``tree`` with the edges inserted in id order, each into the tree that the ones before left."""
    e = "{'s1': x1, 's2': y1, 's3': x2, 's4': y2, 'w': 1}"
    kids = f"list_sort(list_filter(list_transform(list_filter(nodes, lambda n: n.up = a.pos), lambda n: {{'nc': -round({_ce('n', 'e')}, 9), 'id': n.id}}), lambda c: c.nc <= -0.6))"
    down = f"CASE WHEN a.done THEN a ELSE list_transform([{kids}[1]], lambda best: CASE WHEN best IS NULL THEN {{'pos': a.pos, 'path': a.path, 'done': true}} ELSE {{'pos': best.id, 'path': list_append(a.path, best.id), 'done': false}} END)[1] END"
    begin = f"list_transform(range({deepest}), lambda i: {{'pos': 0::BIGINT, 'path': []::BIGINT[], 'done': false}})"
    added = ", ".join(f"'{s}': n.{s} + {c}" for s, c in zip(SUMS, ENDS))
    return f"""{name}_o AS (SELECT *, row_number() OVER (ORDER BY id) AS k FROM {edges}),
{name}_s AS (
  SELECT 0::BIGINT AS k, (SELECT list({{'id': id, 'up': up, 'kind': kind, 's1': s1, 's2': s2, 's3': s3, 's4': s4, 'w': w::BIGINT}}) FROM {tree} WHERE kind <> 'leaf') AS nodes, NULL::BIGINT AS leaf, NULL::BIGINT AS home
  UNION ALL
  SELECT k, list_transform(CASE WHEN h.pos = 0 THEN list_append(nodes, {{'id': -(id * 64 + 63), 'up': 0::BIGINT, 'kind': 'replica', 's1': 0.0::DOUBLE, 's2': 0.0::DOUBLE, 's3': 0.0::DOUBLE, 's4': 0.0::DOUBLE, 'w': 0::BIGINT}}) ELSE nodes END,
      lambda n: CASE WHEN list_contains(h.path, n.id) OR (h.pos = 0 AND n.id = -(id * 64 + 63)) THEN {{'id': n.id, 'up': n.up, 'kind': n.kind, {added}, 'w': n.w + 1}} ELSE n END), id, CASE WHEN h.pos = 0 THEN -(id * 64 + 63) ELSE h.pos END
  FROM (SELECT *, list_reduce({begin}, lambda a, x: {down}) AS h FROM (SELECT o.*, nodes, {e} AS e FROM {name}_s s JOIN {name}_o o ON o.k = s.k + 1))),
{name} AS (SELECT id, up, kind, s1, s2, s3, s4, w FROM (SELECT unnest(nodes, recursive := true) FROM {name}_s WHERE k = (SELECT max(k) FROM {name}_s))
  UNION ALL SELECT id, up, kind, s1, s2, s3, s4, w FROM {tree} WHERE kind = 'leaf' UNION ALL SELECT id, home, 'leaf', x1, y1, x2, y2, 1 FROM {name}_s JOIN {edges} ON leaf = id)"""


def insert_at_once(tree: str, edges: str, name: str = "n1") -> str:
    """``name``: nodes of ``tree`` with the edges inserted against the tree as it was; those that fit nowhere group first come, first served."""
    sums = ", ".join(f"n.{s} / n.w AS {s}" for s in SUMS)
    ce = _terms(tuple(f"n.{s}" for s in SUMS), tuple(f"e.{c}" for c in ENDS))["ce"]
    pair = _terms(tuple(f"a.{c}" for c in ENDS), tuple(f"b.{c}" for c in ENDS))["ce"]
    return f"""{name}_in AS (SELECT id, up, {sums} FROM {tree} n WHERE kind <> 'leaf'),
{name}_d AS (
  SELECT id AS leaf, 0::BIGINT AS pos, 0::BIGINT AS depth, 0.0::DOUBLE AS ce, x1, y1, x2, y2 FROM {edges}
  UNION ALL
  SELECT leaf, pos, depth, ce, x1, y1, x2, y2 FROM (SELECT e.leaf, n.id AS pos, e.depth + 1 AS depth, round({ce}, 9) AS ce, e.x1, e.y1, e.x2, e.y2 FROM {name}_d e JOIN {name}_in n ON n.up = e.pos) WHERE ce >= 0.6
  QUALIFY row_number() OVER (PARTITION BY leaf ORDER BY ce DESC, pos) = 1),
{name}_h AS (SELECT leaf, pos FROM {name}_d WHERE depth > 0 QUALIFY row_number() OVER (PARTITION BY leaf ORDER BY depth DESC) = 1),
{name}_l AS (SELECT *, row_number() OVER (ORDER BY id) AS k FROM {edges} WHERE id NOT IN (SELECT leaf FROM {name}_h)),
{name}_p AS (SELECT a.id AS a, b.id AS b, round({pair}, 9) AS ce, {pair} >= 0.6 AS fits FROM {name}_l a JOIN {name}_l b ON a.id < b.id),
{name}_n AS (SELECT b, list(a) FILTER (WHERE fits) AS fr FROM {name}_p GROUP BY b),
{name}_f AS (
  SELECT 0::BIGINT AS k, []::BIGINT[] AS fs
  UNION ALL SELECT l.k, CASE WHEN list_has_any(coalesce(n.fr, []), fs) THEN fs ELSE list_append(fs, l.id) END FROM {name}_f f JOIN {name}_l l ON l.k = f.k + 1 LEFT JOIN {name}_n n ON n.b = l.id),
{name}_fs AS (SELECT unnest(fs) AS id FROM {name}_f WHERE k = (SELECT max(k) FROM {name}_f)),
{name}_seed AS (SELECT id AS leaf, id AS founder FROM {name}_fs UNION ALL SELECT b, a FROM (SELECT b, a FROM {name}_p WHERE fits AND a IN (FROM {name}_fs) AND b NOT IN (FROM {name}_fs) QUALIFY row_number() OVER (PARTITION BY b ORDER BY ce DESC, a) = 1)),
{name}_new AS (SELECT e.id, coalesce(h.pos, -(s.founder * 64 + 63)) AS up, x1, y1, x2, y2 FROM {edges} e LEFT JOIN {name}_h h ON h.leaf = e.id LEFT JOIN {name}_seed s ON s.leaf = e.id),
{name}_ups AS (SELECT id AS leaf, up AS node, x1, y1, x2, y2 FROM {name}_new UNION ALL SELECT u.leaf, t.up, x1, y1, x2, y2 FROM {name}_ups u JOIN {tree} t ON t.id = u.node WHERE t.up <> 0),
{name}_add AS (SELECT node, sum(x1) AS a1, sum(y1) AS a2, sum(x2) AS a3, sum(y2) AS a4, count(*) AS aw FROM {name}_ups GROUP BY node),
{name} AS (SELECT t.id, t.up, t.kind, s1 + coalesce(a1, 0) AS s1, s2 + coalesce(a2, 0) AS s2, s3 + coalesce(a3, 0) AS s3, s4 + coalesce(a4, 0) AS s4, w + coalesce(aw, 0) AS w FROM {tree} t LEFT JOIN {name}_add a ON a.node = t.id
  UNION ALL SELECT node, 0, 'replica', a1, a2, a3, a4, aw FROM {name}_add WHERE node NOT IN (SELECT id FROM {tree}) UNION ALL SELECT id, up, 'leaf', x1, y1, x2, y2, 1 FROM {name}_new)"""


def _nodes(tree: str) -> str:
    """The rows of a tree, root included, with depths."""
    return f"""deep AS (SELECT id, up, kind, s1, s2, s3, s4, w, 1::INT AS depth FROM {tree} WHERE up = 0 UNION ALL SELECT t.id, t.up, t.kind, t.s1, t.s2, t.s3, t.s4, t.w, d.depth + 1 FROM {tree} t JOIN deep d ON t.up = d.id),
every AS (SELECT id, up, kind, depth, s1, s2, s3, s4, w FROM deep UNION ALL SELECT 0, NULL, 'root', 0, sum(s1), sum(s2), sum(s3), sum(s4), sum(w) FROM deep WHERE depth = 1)"""


ROWS = "SELECT 5::INT AS level, id AS node_id, up AS parent_id, kind, depth, w::BIGINT AS w, " + ", ".join(f"round({s}, 4) AS s{c}" for s, c in zip(SUMS, ENDS)) + " FROM every"
MOVED = f"m1 AS ({_flat('SELECT id, x1 + 0.5 AS x1, y1, x2, y2 FROM e1')}), none AS (SELECT * FROM n0 WHERE false)"
SHAPE = f"""SELECT 5::INT AS level, count(*) AS nodes, sum((kind = 'leaf')::BIGINT)::BIGINT AS leaves, max(depth) AS depth, sum((depth = 1)::BIGINT)::BIGINT AS tops, max(fan)::BIGINT AS largest_fan, sum(CASE WHEN kind <> 'leaf' THEN abs(w - below) ELSE 0 END)::BIGINT AS weight_error,
  (SELECT count(*) FROM every c JOIN every p ON p.id = c.up WHERE c.up <> 0 AND round({_ce('c', 'p')}, 9) < 0.6) AS unfit
FROM every LEFT JOIN (SELECT up AS node, count(*) AS fan, sum(w) AS below FROM every WHERE up IS NOT NULL GROUP BY up) ON node = id"""


def _bent(edges: str, proxies: str, m: int, iters: int, step: float = 0.04) -> str:
    """Curves of ``edges`` bent to ``proxies`` (id, p_x1..p_y2, pw), unrolled."""
    out = [f"goal AS (SELECT id, i, p_x1 + (p_x2 - p_x1) * i::DOUBLE / {m} AS qx, p_y1 + (p_y2 - p_y1) * i::DOUBLE / {m} AS qy, pw FROM {proxies}, (SELECT unnest(range({m + 1})) AS i))", f"b0 AS ({_subdivided(edges, m)})"]
    for k in range(iters):
        mx, my = f"{step} * pw * dx / d2", f"{step} * pw * dy / d2"
        over = f"({mx}) * ({mx}) + ({my}) * ({my}) > d2"
        out.append(f"""b{k + 1} AS (SELECT id, i, len, CASE WHEN i IN (0, {m}) THEN x ELSE x + {step} * 0.1 * {m} / len * ((lx - x) + (rx - x)) + CASE WHEN d2 < 1e-8 THEN 0 WHEN {over} THEN dx ELSE {mx} END END AS x,
  CASE WHEN i IN (0, {m}) THEN y ELSE y + {step} * 0.1 * {m} / len * ((ly - y) + (ry - y)) + CASE WHEN d2 < 1e-8 THEN 0 WHEN {over} THEN dy ELSE {my} END END AS y
  FROM (SELECT p.id, p.i, p.len, p.x, p.y, l.x AS lx, l.y AS ly, r.x AS rx, r.y AS ry, pw, qx - p.x AS dx, qy - p.y AS dy, (qx - p.x) * (qx - p.x) + (qy - p.y) * (qy - p.y) AS d2
        FROM b{k} p LEFT JOIN b{k} l ON l.id = p.id AND l.i = p.i - 1 LEFT JOIN b{k} r ON r.id = p.id AND r.i = p.i + 1 JOIN goal g ON g.id = p.id AND g.i = p.i))""")
    return ", ".join(out)


def _proxies(tree: str) -> str:
    return f"SELECT c.id, {', '.join(f'p.{s} / p.w AS p_{c}' for s, c in zip(SUMS, ENDS))}, p.w AS pw FROM {tree} c JOIN {tree} p ON p.id = c.up WHERE c.kind = 'leaf'"


def _curves(m: int, iters: int) -> str:
    """Both batches' curves: the first against the tree as built, the second against the tree with both."""
    return f"""all_e AS (SELECT * FROM e1 UNION ALL SELECT * FROM e2), prox AS (SELECT * FROM ({_proxies('n0')}) WHERE id IN (SELECT id FROM e1) UNION ALL SELECT * FROM ({_proxies('n1')}) WHERE id IN (SELECT id FROM e2)), {_bent('all_e', 'prox', m, iters)}
SELECT id, i::BIGINT AS i, round(x, 5) AS x, round(y, 5) AS y FROM b{iters}"""


TREES = {
    "tree_build": f"WITH RECURSIVE {FEW}, {build('few')}, {_nodes('n0')} {ROWS}",
    "tree_build_fold": f"WITH RECURSIVE {FEW}, {build('few')}, {_nodes('n0')} {ROWS}",
    "tree_insert": f"WITH RECURSIVE {TWO_BATCHES}, {build('e1')}, {insert_at_once('n0', 'e2')}, {_nodes('n1')} {ROWS}",
    "tree_insert_fold": f"WITH RECURSIVE {TWO_BATCHES}, {build('e1')}, {insert_one_by_one('n0', 'e2')}, {_nodes('n1')} {ROWS}",
    "tree_delete": f"WITH RECURSIVE {TWO_BATCHES}, {build('e1')}, {_nodes('n0')} {ROWS}",
    "tree_move": f"WITH RECURSIVE {TWO_BATCHES}, {build('e1')}, {MOVED}, {insert_at_once('none', 'm1')}, {_nodes('n1')} {ROWS}",
    "tree_shape": f"WITH RECURSIVE {TWO_BATCHES}, {build('e1')}, {insert_at_once('n0', 'e2')}, {_nodes('n1')} {SHAPE}",
    "tree_bundle": f"WITH RECURSIVE {TWO_BATCHES}, {build('e1')}, {insert_at_once('n0', 'e2')}, {_curves(4, 4)}",
    "tree_bundle_fold": f"WITH RECURSIVE {TWO_BATCHES}, {build('e1')}, {insert_one_by_one('n0', 'e2')}, {_curves(4, 4)}",
    "tree_parent_edges": f"WITH RECURSIVE {FEW}, {build('few')} SELECT id, pw::BIGINT AS pw, {', '.join(f'round(p_{c}, 5) AS p_{c}' for c in ENDS)} FROM ({_proxies('n0')})",
    "tree_compact": f"WITH {FEW} SELECT 5::INT AS level, true AS within, count(*) AS w, count(*) AS known FROM few",
}
