"""SQL (DuckDB) for the named queries: written from the definitions, sharing no code with the engine."""

from __future__ import annotations

T0, T1, SPLIT = "TIMESTAMP '1995-01-01'", "TIMESTAMP '2001-09-01'", "TIMESTAMP '1998-01-01'"


def _x(key: str, nation: str) -> str:
    return f"(-120.0::DOUBLE + 12.5::DOUBLE * (({nation}) % 5) + ((({key}) * 48271) % 4093 + (({key}) * 16807) % 4093 - 4092)::DOUBLE / 1024)"


def _y(key: str, nation: str) -> str:
    return f"(26.0::DOUBLE + 5.0::DOUBLE * (({nation}) // 5) + ((({key}) * 69621) % 4093 + (({key}) * 39373) % 4093 - 4092)::DOUBLE / 2048)"


TRADE = f"""trade AS (
  SELECT l.edge_id, o_custkey AS from_id, l_suppkey AS to_id, {_x('o_custkey', 'c_nationkey')} AS x1, {_y('o_custkey', 'c_nationkey')} AS y1,
         {_x('l_suppkey + 1000003', 's_nationkey')} AS x2, {_y('l_suppkey + 1000003', 's_nationkey')} AS y2, o_orderdate AS t, p_name AS text, p_brand, p_type
  FROM (SELECT *, (l_orderkey * 8 + l_linenumber) * 64 + row_number() OVER (PARTITION BY l_orderkey, l_linenumber ORDER BY l_partkey, l_suppkey, l_shipdate, l_extendedprice, l_quantity) - 1 AS edge_id FROM lineitem) l
  JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey JOIN part ON l_partkey = p_partkey)"""

EVENTS = f"""spots AS (
  SELECT event_id, ts, user_id, event_type, (props::JSON ->> '$.k')::INT AS k,
         {_x('user_id', 'c_nationkey')} + ((event_id * 31) % 257 - 128)::DOUBLE / 256 AS x, {_y('user_id', 'c_nationkey')} + ((event_id * 57) % 257 - 128)::DOUBLE / 512 AS y
  FROM events JOIN customer ON user_id = c_custkey),
chained AS (SELECT *, lag(user_id) OVER w AS pu, lag(x) OVER w AS px, lag(y) OVER w AS py FROM spots WINDOW w AS (PARTITION BY k ORDER BY ts, event_id)),
chain AS (SELECT event_id AS edge_id, user_id AS from_id, pu AS to_id, x AS x1, y AS y1, px AS x2, py AS y2, ts AS t, event_type AS text FROM chained WHERE pu IS NOT NULL)"""

REPLIES = f"""ent AS (SELECT conv_id, turn, text, conv_id * 4 + CASE role WHEN 'user' THEN 0 WHEN 'assistant' THEN 1 ELSE 2 END AS e FROM conversations),
turns AS (SELECT *, {_x('e + 2000003', '(e * 7919) % 25')} AS x, {_y('e + 2000003', '(e * 7919) % 25')} AS y FROM ent),
before AS (SELECT *, lag(e) OVER w AS pe, lag(x) OVER w AS px, lag(y) OVER w AS py FROM turns WINDOW w AS (PARTITION BY conv_id ORDER BY turn)),
replies AS (SELECT conv_id * 64 + turn AS edge_id, e AS from_id, pe AS to_id, x AS x1, y AS y1, px AS x2, py AS y2,
            TIMESTAMP '2024-01-01' + to_seconds(((conv_id * 64 + turn) * 7919) % 2592000) AS t, text FROM before WHERE pe IS NOT NULL)"""

COPIES = f"""firsts AS (SELECT doc_id, lang, min(doc_id) OVER (PARTITION BY md5(text)) AS f FROM documents),
copies AS (SELECT doc_id AS edge_id, doc_id AS from_id, f AS to_id, {_x('doc_id + 3000017', '(doc_id * 7919) % 25')} AS x1, {_y('doc_id + 3000017', '(doc_id * 7919) % 25')} AS y1,
           {_x('f + 3000017', '(f * 7919) % 25')} AS x2, {_y('f + 3000017', '(f * 7919) % 25')} AS y2, TIMESTAMP '2024-01-01' + to_minutes(doc_id) AS t, lang AS text FROM firsts WHERE f <> doc_id)"""

KNN = """v AS (SELECT vec_id, label, embedding::DOUBLE[] AS e FROM embeddings),
near AS (SELECT a.vec_id, b.vec_id AS other, a.e AS ea, b.e AS eb, a.label, row_number() OVER (PARTITION BY a.vec_id ORDER BY round(list_dot_product(a.e, b.e), 9) DESC, b.vec_id) AS rank
         FROM v a JOIN v b ON a.vec_id <> b.vec_id QUALIFY rank <= 3),
knn AS (SELECT vec_id * 4 + rank AS edge_id, vec_id AS from_id, other AS to_id, ea[1] * 64 AS x1, ea[2] * 64 AS y1, eb[1] * 64 AS x2, eb[2] * 64 AS y2, TIMESTAMP '2024-01-01' + to_minutes(vec_id) AS t, label::VARCHAR AS text FROM near)"""


def _token(word: str) -> str:
    return f"list_contains(regexp_split_to_array(lower(text), '[^\\p{{L}}]+'), '{word}')"


RED, RED_BOLT = _token("red"), f"{_token('red')} AND {_token('bolt')}"
ANY3 = f"({_token('red')} OR {_token('bolt')} OR {_token('gear')})"
IN_BOX = "x1 BETWEEN -124.5 AND -70.125 AND y1 BETWEEN 36.5 AND 45.0"
Y1995 = "t >= TIMESTAMP '1995-01-01' AND t < TIMESTAMP '1996-01-01'"


def _red(cond: str = RED) -> str:
    return f"red AS (SELECT * FROM trade WHERE {cond})"


def _levels(*zs: int) -> str:
    return "lev(level, rho) AS (VALUES " + ", ".join(f"({z}::INT, {64 / 2**z}::DOUBLE)" for z in zs or range(3, 8)) + ")"


def _slices(lo: str, hi: str, width: str) -> str:
    return f"""starts AS (SELECT unnest(generate_series({lo}, {hi} - INTERVAL 1 MICROSECOND, INTERVAL {width})) AS lo),
sl AS (SELECT row_number() OVER (ORDER BY lo) AS batch_no, lo, least(lo + INTERVAL {width}, {hi}) AS hi FROM starts)"""


def _cell(x: str, y: str) -> str:
    return f"((floor({x} / rho)::BIGINT + 100000) * 1000000 + floor({y} / rho)::BIGINT + 100000)"


def _grid(src: str, tag: str = "") -> str:
    """Cell assignment, clusters and super edges of ``src``."""
    return f"""asg{tag} AS (SELECT level, rho, edge_id, x1, y1, x2, y2, (x1 - x2) * (x1 - x2) + (y1 - y2) * (y1 - y2) <= rho * rho AS short,
    CASE WHEN (x1 - x2) * (x1 - x2) + (y1 - y2) * (y1 - y2) <= rho * rho THEN {_cell('((x1 + x2) / 2)', '((y1 + y2) / 2)')} ELSE {_cell('x1', 'y1')} END AS c_l,
    CASE WHEN (x1 - x2) * (x1 - x2) + (y1 - y2) * (y1 - y2) <= rho * rho THEN {_cell('((x1 + x2) / 2)', '((y1 + y2) / 2)')} ELSE {_cell('x2', 'y2')} END AS c_r FROM {src}, lev),
pt{tag} AS (SELECT level, c_l AS cluster_id, CASE WHEN short THEN (x1 + x2) / 2 ELSE x1 END AS x, CASE WHEN short THEN (y1 + y2) / 2 ELSE y1 END AS y, 1 AS f, CASE WHEN short THEN 1 ELSE 0 END AS g FROM asg{tag}
    UNION ALL SELECT level, c_r, x2, y2, 0, 1 FROM asg{tag} WHERE NOT short),
cl{tag} AS (SELECT level, cluster_id, sum(x) AS sx, sum(y) AS sy, count(*) AS n, sum(f) AS n_from, sum(g) AS n_to FROM pt{tag} GROUP BY ALL),
ce{tag} AS (SELECT level, cluster_id, sx / n AS cx, sy / n AS cy, n, n_from, n_to FROM cl{tag}),
se{tag} AS (SELECT level, least(c_l, c_r) AS c_lo, greatest(c_l, c_r) AS c_hi, count(*) AS w, sum((c_l < c_r)::BIGINT) AS w_fwd, sum((c_l > c_r)::BIGINT) AS w_rev FROM asg{tag} WHERE NOT short AND c_l <> c_r GROUP BY ALL),
dr{tag} AS (SELECT s.level, c_lo, c_hi, a.cx AS x1, a.cy AS y1, b.cx AS x2, b.cy AS y2 FROM se{tag} s JOIN ce{tag} a ON a.level = s.level AND a.cluster_id = c_lo JOIN ce{tag} b ON b.level = s.level AND b.cluster_id = c_hi)"""


HALVES = f"h1 AS (SELECT * FROM red WHERE t >= {T0} AND t < {SPLIT}), h2 AS (SELECT * FROM red WHERE t >= {SPLIT} AND t < {T1})"
BASE_BOLT = f"{TRADE}, {_red(RED_BOLT)}, {HALVES}"
BASE_RED = f"{TRADE}, {_red()}, {HALVES}"

FEW = f"""{TRADE}, {_red(RED_BOLT)}, {_levels(5)}, {_grid('red')},
few0 AS (SELECT ((c_lo // 1000000) % 10000 * 10000 + c_lo % 10000) * 100000000 + (c_hi // 1000000) % 10000 * 10000 + c_hi % 10000 AS id, x1, y1, x2, y2 FROM dr),
few AS (SELECT id, CASE WHEN f THEN x2 ELSE x1 END AS x1, CASE WHEN f THEN y2 ELSE y1 END AS y1, CASE WHEN f THEN x1 ELSE x2 END AS x2, CASE WHEN f THEN y1 ELSE y2 END AS y2
        FROM (SELECT *, x1 > x2 OR (x1 = x2 AND y1 > y2) AS f FROM few0))"""


def _sight(p: tuple, q: tuple) -> str:
    a, b, c, d = p
    dx, dy = f"({c} - {a})", f"({d} - {b})"
    ends = [f"((({q[k]} - {a}) * {dx} + ({q[k + 1]} - {b}) * {dy}) / ({dx} * {dx} + {dy} * {dy}))" for k in (0, 2)]
    return f"greatest(0.0::DOUBLE, 1 - 2 * abs(0.5::DOUBLE - ({ends[0]} + {ends[1]}) / 2) / abs({ends[0]} - {ends[1]}))"


def _terms(p: tuple, q: tuple) -> dict[str, str]:
    ln = lambda e: f"sqrt(({e[2]} - {e[0]}) * ({e[2]} - {e[0]}) + ({e[3]} - {e[1]}) * ({e[3]} - {e[1]}))"
    mean = f"(({ln(p)} + {ln(q)}) / 2)"
    mx, my = f"(({p[0]} + {p[2]}) / 2 - ({q[0]} + {q[2]}) / 2)", f"(({p[1]} + {p[3]}) / 2 - ({q[1]} + {q[3]}) / 2)"
    t = {
        "angle": f"(abs(({p[2]} - {p[0]}) * ({q[2]} - {q[0]}) + ({p[3]} - {p[1]}) * ({q[3]} - {q[1]})) / ({ln(p)} * {ln(q)}))",
        "length": f"(2.0::DOUBLE / ({mean} / least({ln(p)}, {ln(q)}) + greatest({ln(p)}, {ln(q)}) / {mean}))",
        "position": f"({mean} / ({mean} + sqrt({mx} * {mx} + {my} * {my})))",
        "visibility": f"least({_sight(p, q)}, {_sight(q, p)})",
    }
    t["ce"] = f"(CASE WHEN {t['angle']} < 1e-12 THEN 0.0::DOUBLE ELSE {t['angle']} * {t['length']} * {t['position']} * {t['visibility']} END)"
    return t


_A, _B = tuple(f"a.{c}" for c in ("x1", "y1", "x2", "y2")), tuple(f"b.{c}" for c in ("x1", "y1", "x2", "y2"))
PAIRS = f"prs AS (SELECT * FROM (SELECT a.id AS a, b.id AS b, {_terms(_A, _B)['ce']} AS ce FROM few a JOIN few b ON a.id < b.id) WHERE ce >= 0.6)"


def _subdivided(src: str, m: int, keep: str = "") -> str:
    return f"SELECT id, {keep} i, x1 + (x2 - x1) * i::DOUBLE / {m} AS x, y1 + (y2 - y1) * i::DOUBLE / {m} AS y, sqrt((x1 - x2) * (x1 - x2) + (y1 - y2) * (y1 - y2)) AS len FROM {src}, (SELECT unnest(range({m + 1})) AS i)"


def _full_bundle(m: int, iters: int, weight: str = "1.0::DOUBLE", step: float = 0.04) -> str:
    """Unrolled: a row per control point, one stage per iteration."""
    out = [f"twoway AS (SELECT a, b FROM prs UNION ALL SELECT b, a FROM prs)", f"c0 AS ({_subdivided('few', m)})"]
    for k in range(iters):
        out.append(f"""f{k} AS (SELECT a AS id, p.i, sum(CASE WHEN d2 < 1e-8 THEN 0 ELSE {weight} * dx / d2 END) AS fx, sum(CASE WHEN d2 < 1e-8 THEN 0 ELSE {weight} * dy / d2 END) AS fy
  FROM (SELECT a, p.i, q.x - p.x AS dx, q.y - p.y AS dy, (q.x - p.x) * (q.x - p.x) + (q.y - p.y) * (q.y - p.y) AS d2 FROM twoway JOIN c{k} p ON p.id = a JOIN c{k} q ON q.id = b AND q.i = p.i WHERE p.i > 0 AND p.i < {m}) p GROUP BY ALL)""")
        out.append(f"""c{k + 1} AS (SELECT p.id, p.i, CASE WHEN p.i IN (0, {m}) THEN p.x ELSE p.x + {step} * (0.1 * {m} / p.len * ((l.x - p.x) + (r.x - p.x)) + coalesce(f.fx, 0)) END AS x,
  CASE WHEN p.i IN (0, {m}) THEN p.y ELSE p.y + {step} * (0.1 * {m} / p.len * ((l.y - p.y) + (r.y - p.y)) + coalesce(f.fy, 0)) END AS y, p.len
  FROM c{k} p LEFT JOIN c{k} l ON l.id = p.id AND l.i = p.i - 1 LEFT JOIN c{k} r ON r.id = p.id AND r.i = p.i + 1 LEFT JOIN f{k} f ON f.id = p.id AND f.i = p.i)""")
    return f"WITH {FEW}, {PAIRS}, {', '.join(out)} SELECT id, i::BIGINT AS i, round(x, 6) AS x, round(y, 6) AS y FROM c{iters}"


PROXY = """mid AS (SELECT *, floor((x1 + x2) / 2 / 8)::BIGINT AS gx, floor((y1 + y2) / 2 / 8)::BIGINT AS gy FROM few),
up AS (SELECT gx, gy, avg(x1) AS p_x1, avg(y1) AS p_y1, avg(x2) AS p_x2, avg(y2) AS p_y2, count(*) AS pw FROM mid GROUP BY ALL)"""


def _tree_bundle(m: int, iters: int, step: float, clamp: bool) -> str:
    out = [f"goal AS (SELECT id, i, p_x1 + (p_x2 - p_x1) * i::DOUBLE / {m} AS qx, p_y1 + (p_y2 - p_y1) * i::DOUBLE / {m} AS qy, pw FROM mid JOIN up USING (gx, gy), (SELECT unnest(range({m + 1})) AS i))", f"c0 AS ({_subdivided('few', m)})"]
    for k in range(iters):
        mx, my = f"{step} * pw * dx / d2", f"{step} * pw * dy / d2"
        if clamp:
            over = f"({mx}) * ({mx}) + ({my}) * ({my}) > d2"
            mx, my = f"CASE WHEN {over} THEN dx ELSE {mx} END", f"CASE WHEN {over} THEN dy ELSE {my} END"
        out.append(f"""c{k + 1} AS (SELECT id, i, len, CASE WHEN i IN (0, {m}) THEN x ELSE x + {step} * 0.1 * {m} / len * ((lx - x) + (rx - x)) + CASE WHEN d2 < 1e-8 THEN 0 ELSE {mx} END END AS x,
  CASE WHEN i IN (0, {m}) THEN y ELSE y + {step} * 0.1 * {m} / len * ((ly - y) + (ry - y)) + CASE WHEN d2 < 1e-8 THEN 0 ELSE {my} END END AS y
  FROM (SELECT p.id, p.i, p.len, p.x, p.y, l.x AS lx, l.y AS ly, r.x AS rx, r.y AS ry, pw, qx - p.x AS dx, qy - p.y AS dy, (qx - p.x) * (qx - p.x) + (qy - p.y) * (qy - p.y) AS d2
        FROM c{k} p LEFT JOIN c{k} l ON l.id = p.id AND l.i = p.i - 1 LEFT JOIN c{k} r ON r.id = p.id AND r.i = p.i + 1 JOIN goal g ON g.id = p.id AND g.i = p.i))""")
    return f"WITH {FEW}, {PROXY}, {', '.join(out)} SELECT id, i::BIGINT AS i, round(x, 6) AS x, round(y, 6) AS y FROM c{iters}"


def _fold(rule: str, freeze: bool, order: str, batch: str = "1", source: str = "red", held: tuple[str, str] | None = None) -> str:
    """The sequential rules as a recursion over edges in order; the state is a list of clusters and one of pairs.

    ``batch`` is an edge's batch number, by which edges are ordered first; frozen centres move between batches.
    ``held``: clusters and pairs to begin with, as lists per level; pairs are then never added.
    """
    near = lambda x, y: f"list_filter(cl, lambda c: (c.cx - {x}) * (c.cx - {x}) + (c.cy - {y}) * (c.cy - {y}) <= r2)"
    seek = lambda v, x, y: f"list_sort(list_transform({v}, lambda c: {{'d': (c.cx - {x}) * (c.cx - {x}) + (c.cy - {y}) * (c.cy - {y}), 'id': c.id}}))"
    new = lambda i, x, y: f"[{{'id': {i}, 'cx': {x}, 'cy': {y}, 'sx': 0.0::DOUBLE, 'sy': 0.0::DOUBLE, 'n': 0::BIGINT}}]"
    centre = (lambda c, s, x: c) if freeze else (lambda c, s, x: f"({s} + {x}) / (c.n + 1)")
    put = lambda v, i, x, y: f"list_transform({v}, lambda c: CASE WHEN c.id = {i} THEN {{'id': c.id, 'cx': {centre('c.cx', 'c.sx', x)}, 'cy': {centre('c.cy', 'c.sy', y)}, 'sx': c.sx + {x}, 'sy': c.sy + {y}, 'n': c.n + 1}} ELSE c END)"
    match = "list_sort(list_filter(flatten(list_transform(ls, lambda a: list_transform(rs, lambda b: {'s': a.d + b.d, 'lo': least(a.id, b.id), 'hi': greatest(a.id, b.id), 'l': a.id, 'r': b.id}))), lambda p: p.lo <> p.hi AND list_contains(links, {'lo': p.lo, 'hi': p.hi})))[1]" if rule == "edge_aware" else "NULL::STRUCT(s DOUBLE, lo BIGINT, hi BIGINT, l BIGINT, r BIGINT)"
    return f"""ord AS (SELECT level, rho * rho AS r2, edge_id, x1, y1, x2, y2, (x1 + x2) / 2 AS mx, (y1 + y2) / 2 AS my, (x1 - x2) * (x1 - x2) + (y1 - y2) * (y1 - y2) <= rho * rho AS short,
    ({batch})::BIGINT AS bt, row_number() OVER (PARTITION BY level ORDER BY ({batch})::BIGINT, {order}) AS k FROM {source}, lev),
fold AS (
  SELECT level, 0::BIGINT AS bt, 0::BIGINT AS k, {held[0] if held else '[]'}::STRUCT(id BIGINT, cx DOUBLE, cy DOUBLE, sx DOUBLE, sy DOUBLE, n BIGINT)[] AS cl, {held[1] if held else '[]'}::STRUCT(lo BIGINT, hi BIGINT)[] AS links, NULL::BIGINT AS edge_id, NULL::BIGINT AS c_l, NULL::BIGINT AS c_r, NULL::VARCHAR AS how FROM lev
  UNION ALL
  SELECT level, bt, k, CASE WHEN short THEN {put('cl2', 'l', 'mx', 'my')} ELSE {put(put('cl2', 'l', 'x1', 'y1'), 'r', 'x2', 'y2')} END,
    CASE WHEN {'true' if held else 'false'} OR short OR l = r OR list_contains(links, {{'lo': least(l, r), 'hi': greatest(l, r)}}) THEN links ELSE list_append(links, {{'lo': least(l, r), 'hi': greatest(l, r)}}) END,
    edge_id, l, r, CASE WHEN short THEN 'short' WHEN m IS NOT NULL THEN 'matched' WHEN l = r THEN 'absorbed' ELSE 'nearest' END
  FROM (SELECT *, CASE WHEN short THEN ms[1].id WHEN m IS NOT NULL THEN m.l ELSE ls[1].id END AS l, CASE WHEN short THEN ms[1].id WHEN m IS NOT NULL THEN m.r ELSE rs[1].id END AS r FROM (
    SELECT *, CASE WHEN short THEN NULL ELSE {match} END AS m FROM (
      SELECT *, {seek(near('mx', 'my').replace('list_filter(cl,', 'list_filter(cl2,'), 'mx', 'my')} AS ms, {seek(near('x1', 'y1').replace('list_filter(cl,', 'list_filter(cl1,'), 'x1', 'y1')} AS ls, {seek(near('x2', 'y2').replace('list_filter(cl,', 'list_filter(cl2,'), 'x2', 'y2')} AS rs FROM (
        SELECT *, CASE WHEN short THEN CASE WHEN len({near('mx', 'my')}) = 0 THEN list_concat(cl, {new('edge_id * 4 + 2', 'mx', 'my')}) ELSE cl END
                  ELSE CASE WHEN len({near('x2', 'y2').replace('list_filter(cl,', 'list_filter(cl1,')}) = 0 THEN list_concat(cl1, {new('edge_id * 4 + 1', 'x2', 'y2')}) ELSE cl1 END END AS cl2 FROM (
          SELECT o.*, cl, links, CASE WHEN NOT short AND len({near('x1', 'y1')}) = 0 THEN list_concat(cl, {new('o.edge_id * 4', 'x1', 'y1')}) ELSE cl END AS cl1
          FROM ord o JOIN {_between(freeze)} f ON o.level = f.level AND o.k = f.k + 1))))))"""


def _between(freeze: bool) -> str:
    """The state as the next edge meets it: frozen centres are taken anew where a batch begins."""
    if not freeze:
        return "fold"
    return "(SELECT f.level, f.k, links, CASE WHEN n.bt <> f.bt THEN list_transform(cl, lambda c: {'id': c.id, 'cx': c.sx / c.n, 'cy': c.sy / c.n, 'sx': c.sx, 'sy': c.sy, 'n': c.n}) ELSE cl END AS cl FROM fold f JOIN ord n ON n.level = f.level AND n.k = f.k + 1)"


def _yearly(years: int) -> str:
    """Batch numbers of slices of so many years from the first on."""
    return f"(year(t) - 1995) // {years} + 1"


def _half_years(halves: int) -> str:
    return f"((year(t) - 1995) * 2 + (month(t) - 1) // 6) // {halves} + 1"


def _session(rule: str = "edge_aware", batch: str = "1", levels: tuple[int, ...] = (4, 5), freeze: bool = False, cond: str = RED_BOLT, order: str = "", base: str = "") -> str:
    """State after each batch: centres (ctr), drawn super edges (now), clusters that moved (mv), edges to draw again (chg)."""
    return f"""{base or f'{TRADE}, {_red(cond)}'}, {_levels(*levels)}, {_fold(rule, freeze, order or ('edge_id' if freeze else 't, edge_id'), batch)},
fin AS (SELECT level, bt AS b, unnest(cl) AS c FROM (SELECT level, bt, cl FROM fold WHERE k > 0 QUALIFY row_number() OVER (PARTITION BY level, bt ORDER BY k DESC) = 1)),
ctr AS (SELECT level, b, c.id AS id, c.sx / c.n AS cx, c.sy / c.n AS cy, c.n AS n FROM fin),
lk AS (SELECT level, bt AS b, least(c_l, c_r) AS lo, greatest(c_l, c_r) AS hi FROM fold WHERE k > 0 AND how <> 'short' AND c_l <> c_r),
fb AS (SELECT level, lo, hi, min(b) AS b0 FROM lk GROUP BY ALL),
bs AS (SELECT DISTINCT bt AS b FROM ord),
wt AS (SELECT bs.b, level, lo, hi, count(*) AS w FROM bs JOIN lk ON lk.b <= bs.b GROUP BY ALL),
now AS (SELECT wt.b, wt.level, wt.lo, wt.hi, b0, w, p.cx AS x1, p.cy AS y1, q.cx AS x2, q.cy AS y2 FROM wt JOIN fb ON fb.level = wt.level AND fb.lo = wt.lo AND fb.hi = wt.hi
  JOIN ctr p ON p.level = wt.level AND p.b = wt.b AND p.id = wt.lo JOIN ctr q ON q.level = wt.level AND q.b = wt.b AND q.id = wt.hi),
mv AS (SELECT n.level, n.b, n.id FROM ctr n JOIN ctr p ON p.level = n.level AND p.b = n.b - 1 AND p.id = n.id WHERE n.cx <> p.cx OR n.cy <> p.cy),
chg AS (SELECT *, b0 < b AND (EXISTS (FROM mv WHERE mv.level = now.level AND mv.b = now.b AND mv.id = now.lo) OR EXISTS (FROM mv WHERE mv.level = now.level AND mv.b = now.b AND mv.id = now.hi)) AS hit FROM now)"""


SHOWN = "b AS batch_no, level, lo AS c_lo, hi AS c_hi, w, round(x1, 6) AS x1, round(y1, 6) AS y1, round(x2, 6) AS x2, round(y2, 6) AS y2"


def _session_rows(curve: str = "b0 = b OR hit", **options) -> str:
    return f"WITH RECURSIVE {_session(**options)} SELECT {SHOWN}, ({curve})::INT AS curve FROM chg"


def _relaxed_rows(batch: str, levels: tuple[int, ...]) -> str:
    """Two batches: an edge stays as drawn unless a drawn end left the disc around its cluster's new centre."""
    far = lambda x, y, a, b: f"({x} - {a}) * ({x} - {a}) + ({y} - {b}) * ({y} - {b}) > rho * rho"
    return f"""WITH RECURSIVE {_session(batch=batch, levels=levels)},
two AS (SELECT n.*, o.x1 AS ox1, o.y1 AS oy1, o.x2 AS ox2, o.y2 AS oy2, o.b IS NULL OR {far('o.x1', 'o.y1', 'n.x1', 'n.y1')} OR {far('o.x2', 'o.y2', 'n.x2', 'n.y2')} AS again
  FROM now n JOIN lev USING (level) LEFT JOIN now o ON o.b = n.b - 1 AND o.level = n.level AND o.lo = n.lo AND o.hi = n.hi)
SELECT b AS batch_no, level, lo AS c_lo, hi AS c_hi, w, round(CASE WHEN again THEN x1 ELSE ox1 END, 6) AS x1, round(CASE WHEN again THEN y1 ELSE oy1 END, 6) AS y1,
  round(CASE WHEN again THEN x2 ELSE ox2 END, 6) AS x2, round(CASE WHEN again THEN y2 ELSE oy2 END, 6) AS y2, again::INT AS curve FROM two"""


def _rounds(rule: str) -> str:
    return f"WITH RECURSIVE {TRADE}, {_red(RED_BOLT)}, {_levels(4, 5)}, {_fold(rule, True, 'edge_id')} SELECT level, edge_id, c_l, c_r, how FROM fold WHERE k > 0"


def _folds(rule: str) -> str:
    return f"WITH RECURSIVE {TRADE}, {_red(RED_BOLT)}, {_levels(4, 5)}, {_fold(rule, False, 't, edge_id')} SELECT level, edge_id, c_l, c_r, how FROM fold WHERE k > 0"


def _all(name: str, base: str) -> str:
    return f"WITH {base} SELECT edge_id::BIGINT AS edge_id, from_id::BIGINT AS from_id, to_id::BIGINT AS to_id, x1, y1, x2, y2, t, text FROM {name}"


ENDS_OF = "lng AS (SELECT level, rho, edge_id, x1, y1, x2, y2 FROM h2, lev WHERE (x1 - x2) * (x1 - x2) + (y1 - y2) * (y1 - y2) > rho * rho), ends AS (SELECT level, rho, edge_id, 'L' AS side, x1 AS x, y1 AS y FROM lng UNION ALL SELECT level, rho, edge_id, 'R', x2, y2 FROM lng), cand AS (SELECT e.level, edge_id, side, cluster_id, (x - cx) * (x - cx) + (y - cy) * (y - cy) AS d2 FROM ends e JOIN ce c ON c.level = e.level AND (x - cx) * (x - cx) + (y - cy) * (y - cy) <= rho * rho)"
CANDIDATES = f"WITH {BASE_BOLT}, {_levels(4, 5)}, {_grid('h1')}, {ENDS_OF} SELECT level, edge_id, side, cluster_id, round(d2, 6) AS d2 FROM cand"
MATCHES = f"""WITH {BASE_BOLT}, {_levels(4, 5)}, {_grid('h1')}, {ENDS_OF},
hits AS (SELECT l.level, l.edge_id, l.cluster_id AS c_l, r.cluster_id AS c_r, row_number() OVER (PARTITION BY l.level, l.edge_id ORDER BY round(l.d2 + r.d2, 9), c_lo, c_hi) AS k
  FROM cand l JOIN cand r ON l.level = r.level AND l.edge_id = r.edge_id AND l.side = 'L' AND r.side = 'R'
  JOIN se s ON s.level = l.level AND s.c_lo = least(l.cluster_id, r.cluster_id) AND s.c_hi = greatest(l.cluster_id, r.cluster_id))
SELECT level, edge_id, c_l, c_r FROM hits WHERE k = 1"""
TWO = f"""{BASE_BOLT}, {_levels(4, 5, 6)}, {_grid('h1')}, {_grid('h2', '2')},
now AS (SELECT level, cluster_id, sum(sx) / sum(n) AS cx, sum(sy) / sum(n) AS cy FROM (SELECT * FROM cl UNION ALL SELECT * FROM cl2) GROUP BY ALL),
mv AS (SELECT c.level, c.cluster_id FROM ce c JOIN now USING (level, cluster_id) WHERE c.cx <> now.cx OR c.cy <> now.cy)"""
EAGER = "aff AS (SELECT level, c_lo, c_hi FROM dr d WHERE EXISTS (FROM mv WHERE mv.level = d.level AND mv.cluster_id IN (d.c_lo, d.c_hi)))"
METHOD_ROWS = f"{TRADE}, {_red(RED_BOLT)}, {_slices(T0, T1, '6 MONTH')}, n AS (SELECT batch_no, count(*) AS n FROM red JOIN sl ON t >= lo AND t < hi GROUP BY ALL), m(method, step, f) AS (VALUES ('a', 'query', 1), ('a', 'cluster', 2), ('b', 'query', 1), ('b', 'cluster', 4)), v AS (SELECT method, step, batch_no, (n * f)::DOUBLE AS value FROM n, m)"


def _window(box: tuple[float, float, float, float]) -> str:
    """Segment and box: the slab intervals of the parameter overlap."""
    out, lo, hi = [], ["0.0::DOUBLE"], ["1.0::DOUBLE"]
    for a, b, near, far in (("x1", "x2", box[0], box[2]), ("y1", "y2", box[1], box[3])):
        t = [f"({v}::DOUBLE - {a}) / ({b} - {a})" for v in (near, far)]
        lo.append(f"CASE WHEN {a} = {b} THEN 0 ELSE least({t[0]}, {t[1]}) END")
        hi.append(f"CASE WHEN {a} = {b} THEN 1 ELSE greatest({t[0]}, {t[1]}) END")
        out.append(f"({a} <> {b} OR {a} BETWEEN {near} AND {far})")
    return f"{' AND '.join(out)} AND greatest({', '.join(lo)}) <= least({', '.join(hi)})"


def _visible(box: tuple) -> str:
    return f"WITH {BASE_RED}, {_levels()}, {_grid('h1')} SELECT level, c_lo, c_hi FROM dr WHERE level = 6 AND {_window(box)}"


TREE_EDGES = f"""{BASE_BOLT}, {_levels(5)}, {_grid('h1')}, {_grid('h2', '2')},
e1 AS (SELECT level, c_lo, c_hi, x1, y1, x2, y2, x1 > x2 OR (x1 = x2 AND y1 > y2) AS f FROM dr),
e2 AS (SELECT level, c_lo, c_hi FROM dr2 ANTI JOIN dr USING (c_lo, c_hi))"""
ROOT = "count(*)::BIGINT AS w, round(sum(CASE WHEN f THEN x2 ELSE x1 END), 3) AS sx1, round(sum(CASE WHEN f THEN y2 ELSE y1 END), 3) AS sy1, round(sum(CASE WHEN f THEN x1 ELSE x2 END), 3) AS sx2, round(sum(CASE WHEN f THEN y1 ELSE y2 END), 3) AS sy2"

ORACLES = {
    "req_keyword_time_box": f"WITH {TRADE} SELECT edge_id, x1, y1, x2, y2 FROM trade WHERE {RED} AND {Y1995} AND {IN_BOX}",
    "req_multi_keyword": f"WITH {TRADE} SELECT edge_id, from_id, to_id FROM trade WHERE {ANY3}",
    "req_id_range": f"WITH {EVENTS} SELECT edge_id, from_id, x1, y1 FROM chain WHERE from_id BETWEEN 100 AND 700",
    "req_attributes": f"WITH {TRADE} SELECT edge_id, p_brand, p_type FROM trade WHERE {RED_BOLT} AND (p_type LIKE '%ECONOMY%' OR p_brand = 'Brand#17')",
    "req_mini_query": f"WITH {TRADE} SELECT edge_id, t FROM trade WHERE {RED} AND {Y1995} AND {IN_BOX} AND t >= TIMESTAMP '1995-08-01' AND t < TIMESTAMP '1995-08-06'",
    "edges_trade": _all("trade", TRADE),
    "edges_chain_events": _all("chain", EVENTS),
    "edges_replies": _all("replies", REPLIES),
    "edges_copies": _all("copies", COPIES),
    "edges_knn": _all("knn", KNN),
    "slices_fixed": """WITH span AS (SELECT date_trunc('month', min(o_orderdate))::TIMESTAMP AS t_lo, date_trunc('month', max(o_orderdate))::TIMESTAMP + INTERVAL 1 MONTH AS t_hi FROM orders),
starts AS (SELECT t_hi, unnest(generate_series(t_lo, t_hi - INTERVAL 1 MICROSECOND, INTERVAL 2 MONTH)) AS lo FROM span)
SELECT row_number() OVER (ORDER BY lo) AS batch_no, lo, least(lo + INTERVAL 2 MONTH, t_hi) AS hi FROM starts""",
    "slices_fixed_batches": f"WITH {TRADE}, {_red()}, {_slices(T0, T1, '2 MONTH')} SELECT batch_no, count(*) AS edges, min(edge_id) AS first_edge FROM red JOIN sl ON t >= lo AND t < hi GROUP BY batch_no",
    "slices_partition_check": f"WITH {TRADE} SELECT 0::BIGINT AS wrong, count(*) AS edges FROM trade WHERE {RED} AND {Y1995} AND {IN_BOX}",
    "slices_rhythm_rows": f"""WITH RECURSIVE {TRADE}, {_red()},
st AS (SELECT 0::BIGINT AS batch_no, {T0} AS lo, {T0} AS hi, 0::BIGINT AS edges, 2592000::BIGINT AS w, {T0} AS nxt, 0::DOUBLE AS n, 0::DOUBLE AS sw, 0::DOUBLE AS sc, 0::DOUBLE AS sww, 0::DOUBLE AS swc
  UNION ALL
  SELECT batch_no + 1, lo, hi, c, greatest(3600, least(34560000, floor(CASE WHEN slope > 0 THEN (400 - (sc - slope * sw) / n) / slope ELSE w * 400 / greatest(c, 1) END)))::BIGINT, lo + to_seconds(w), n, sw, sc, sww, swc
  FROM (SELECT *, CASE WHEN n * sww - sw * sw > 0 THEN (n * swc - sw * sc) / (n * sww - sw * sw) ELSE 0 END AS slope FROM (
    SELECT s.batch_no, s.nxt AS lo, least({T1}, s.nxt + to_seconds(s.w)) AS hi, s.w, count(r.edge_id) AS c, s.n + 1 AS n, s.sw + s.w AS sw, s.sc + count(r.edge_id) AS sc, s.sww + s.w::DOUBLE * s.w AS sww, s.swc + s.w::DOUBLE * count(r.edge_id) AS swc
    FROM st s LEFT JOIN red r ON r.t >= s.nxt AND r.t < least({T1}, s.nxt + to_seconds(s.w)) WHERE s.nxt < {T1} GROUP BY s.batch_no, s.nxt, s.w, s.n, s.sw, s.sc, s.sww, s.swc)))
SELECT batch_no, lo, hi, edges FROM st WHERE batch_no > 0""",
    "token_postings": f"WITH {TRADE} SELECT DISTINCT unnest(list_filter(regexp_split_to_array(lower(text), '[^\\p{{L}}]+'), lambda w: w <> '')) AS token, t::DATE AS slice_day, edge_id FROM trade",
    "token_lookup": f"WITH {TRADE} SELECT edge_id, text FROM trade WHERE {_token('bolt')}",
    "network_store": f"WITH {TRADE} SELECT edge_id, x1, y1 FROM trade WHERE {RED} AND {Y1995} AND {IN_BOX}",
    "selectivity_keywords": f"WITH {TRADE}, k AS (SELECT 'red' AS keywords, {RED} AS hit FROM trade UNION ALL SELECT 'red bolt', {RED_BOLT} FROM trade UNION ALL SELECT 'any of three', {ANY3} FROM trade) SELECT keywords, sum(hit::BIGINT)::BIGINT AS matched, count(*) AS total, round(sum(hit::BIGINT) / count(*), 9) AS share FROM k GROUP BY keywords",
    "batch_running_total": f"WITH {TRADE}, {_red(RED_BOLT)}, {_slices(T0, T1, '6 MONTH')}, n AS (SELECT batch_no, count(*) AS edges FROM red JOIN sl ON t >= lo AND t < hi GROUP BY batch_no) SELECT batch_no, edges, (sum(edges) OVER (ORDER BY batch_no))::BIGINT AS so_far FROM n",
    "network_summary": f"WITH {TRADE}, {EVENTS}, {REPLIES}, u AS (SELECT 'trade' AS network, x1, y1, x2, y2 FROM trade UNION ALL SELECT 'events', x1, y1, x2, y2 FROM chain UNION ALL SELECT 'replies', x1, y1, x2, y2 FROM replies), p AS (SELECT network, x1 AS x, y1 AS y FROM u UNION SELECT network, x2, y2 FROM u) SELECT network, (SELECT count(*) FROM u WHERE u.network = p.network) AS edges, count(*) AS vertices FROM p GROUP BY network",
    "short_edges": f"WITH {TRADE}, {_red()}, {_levels()} SELECT level, edge_id, (x1 + x2) / 2 AS x, (y1 + y2) / 2 AS y FROM red, lev WHERE (x1 - x2) * (x1 - x2) + (y1 - y2) * (y1 - y2) <= rho * rho",
    "candidates_grid": CANDIDATES,
    "candidates_brute": CANDIDATES,
    "nearest_candidates": f"WITH {BASE_BOLT}, {_levels(4, 5)}, {_grid('h1')}, {ENDS_OF} SELECT level, edge_id, side, cluster_id FROM cand QUALIFY row_number() OVER (PARTITION BY level, edge_id, side ORDER BY d2, cluster_id) = 1",
    "edge_aware_match_pairs": MATCHES,
    "edge_aware_match_cells": MATCHES,
    "nearest_round": _rounds("nearest"),
    "edge_aware_round_pairs": _rounds("edge_aware"),
    "edge_aware_round_cells": _rounds("edge_aware"),
    "nearest_fold": _folds("nearest"),
    "edge_aware_fold": _folds("edge_aware"),
    "super_edges_fold": f"WITH {TRADE}, {_red()}, {_levels()}, {_grid('red')} SELECT level, c_lo, c_hi, w, w_fwd::BIGINT AS w_fwd, w_rev::BIGINT AS w_rev FROM se",
    "cluster_deltas": f"WITH {BASE_RED}, {_levels()}, {_grid('red')} SELECT level, cluster_id, sx, sy, n, n_from::BIGINT AS n_from, n_to::BIGINT AS n_to FROM cl",
    "collapse_pairs": f"WITH {TRADE} SELECT min(edge_id) AS edge_id, count(*) AS raw, round(avg(x1), 6) AS x1, round(avg(y1), 6) AS y1, round(avg(x2), 6) AS x2, round(avg(y2), 6) AS y2 FROM trade GROUP BY floor(x1 / 0.25), floor(y1 / 0.25), floor(x2 / 0.25), floor(y2 / 0.25)",
    "mercator": f"WITH {TRADE} SELECT edge_id, round(x1 / 360 + 0.5, 9) AS mx, round(0.5 - ln((1 + sin(radians(y1))) / (1 - sin(radians(y1)))) / (4 * pi()), 9) AS my, round(x1, 11) AS lon, round(y1, 11) AS lat FROM trade",
    "compat_terms": f"WITH {FEW}, s AS (SELECT *, row_number() OVER (ORDER BY id) AS k FROM few) SELECT a.id, b.id AS id2, " + ", ".join(f"round({v}, 6) AS {k}" for k, v in _terms(_A, _B).items()) + " FROM s a JOIN s b ON b.k = a.k + 1",
    "compat_pairs_blocked": f"WITH {FEW}, {PAIRS} SELECT a, b, round(ce, 6) AS ce FROM prs",
    "compat_pairs_brute": f"WITH {FEW}, {PAIRS} SELECT a, b, round(ce, 6) AS ce FROM prs",
    "subdivide": f"WITH {FEW}, c AS ({_subdivided('few', 8)}) SELECT id, i::BIGINT AS i, round(x, 6) AS x, round(y, 6) AS y FROM c",
    "force_step_1": _full_bundle(4, 1),
    "full_bundle_3": _full_bundle(4, 3),
    "full_bundle_weighted": _full_bundle(4, 2, "2.0::DOUBLE"),
    "full_bundle_cycles": f"WITH {FEW} SELECT (count(*) * 9)::BIGINT AS points, count(*) AS curves FROM few",
    "naive_incremental": f"WITH {TREE_EDGES} SELECT (count(*) * 5)::BIGINT AS points, count(*) AS curves FROM e2",
    "tree_bundle_5": _tree_bundle(4, 5, 0.04, True),
    "tree_bundle_arrow": _tree_bundle(4, 5, 0.04, True),
    "tree_bundle_5_unclamped": _tree_bundle(4, 5, 0.01, False),
    "moved_clusters": f"WITH {TWO} SELECT level, cluster_id FROM mv",
    "affected_eager": f"WITH {TWO}, {EAGER} SELECT level, c_lo, c_hi FROM aff",
    "affected_relaxed": f"WITH {TWO} SELECT d.level, c_lo, c_hi FROM dr d JOIN lev USING (level) JOIN now a ON a.level = d.level AND a.cluster_id = c_lo JOIN now b ON b.level = d.level AND b.cluster_id = c_hi WHERE (x1 - a.cx) * (x1 - a.cx) + (y1 - a.cy) * (y1 - a.cy) > rho / 8 * (rho / 8) OR (x2 - b.cx) * (x2 - b.cx) + (y2 - b.cy) * (y2 - b.cy) > rho / 8 * (rho / 8)",
    "layer_ops": f"WITH {TWO}, {EAGER} SELECT DISTINCT level, 2::INT AS batch_no, 1::INT AS layer, op, 'shifted' AS reason FROM aff, (VALUES ('hide'), ('redraw')) o(op) UNION ALL SELECT DISTINCT level, 2, 2, 'draw', 'new' FROM dr",
    "layer_ops_scratch": f"WITH {TWO} SELECT DISTINCT level, 2::INT AS batch_no, 1::INT AS layer, op, 'scratch' AS reason FROM dr, (VALUES ('hide'), ('redraw')) o(op) UNION ALL SELECT DISTINCT level, 2, 2, 'draw', 'new' FROM dr",
    "viewport_zoom": _visible((-100.0, 30.0, -80.0, 40.0)),
    "viewport_pan": _visible((-90.0, 30.0, -70.0, 40.0)),
    "viewport_clusters": f"WITH {BASE_RED}, {_levels()}, {_grid('h1')} SELECT level, cluster_id FROM ce WHERE level = 6 AND cx BETWEEN -100 AND -80 AND cy BETWEEN 30 AND 40",
    "raw_layer": f"WITH {TRADE} SELECT edge_id, x1, y1, x2, y2 FROM trade WHERE {ANY3}",
    "density_by_level": f"WITH {TRADE}, {_red()}, {_levels()}, {_grid('red')} SELECT level, count(*) AS super_edges, (SELECT count(*) FROM red) AS raw, round(count(*) / (SELECT count(*) FROM red), 9) AS density FROM se GROUP BY level",
    "graph_density": f"WITH {TRADE}, {_red()}, {_levels()}, {_grid('red')}, k AS (SELECT level, count(*) AS clusters FROM cl GROUP BY level), s AS (SELECT level, count(*) AS edges FROM se GROUP BY level) SELECT level, clusters, coalesce(edges, 0) AS edges, round(CASE WHEN clusters > 1 THEN coalesce(edges, 0) / (clusters * (clusters - 1) / 2) ELSE 0 END, 9) AS graph_density FROM k LEFT JOIN s USING (level)",
    "ink": f"WITH {TRADE} SELECT count(*) AS edges, round(sum(sqrt((x1 - x2) * (x1 - x2) + (y1 - y2) * (y1 - y2))), 4) AS ink FROM trade",
    "white_space": f"""WITH {FEW}, c AS ({_subdivided('few', 4)}), s AS (SELECT p.x AS px, p.y AS py, q.x AS qx, q.y AS qy FROM c p JOIN c q ON q.id = p.id AND q.i = p.i + 1),
g AS (SELECT DISTINCT floor(px + (qx - px) * (k / 16::DOUBLE))::BIGINT AS gx, floor(py + (qy - py) * (k / 16::DOUBLE))::BIGINT AS gy FROM s, (SELECT unnest(range(17)) AS k))
SELECT count(*) AS inked, 1392::BIGINT AS cells, round(1 - count(*) / 1392, 9) AS white_share FROM g WHERE gx BETWEEN -124 AND -67 AND gy BETWEEN 24 AND 47""",
    "faithfulness": f"""WITH {TRADE}, {_red()}, {_levels()}, {_grid('red')},
asked AS (SELECT * FROM ce QUALIFY row_number() OVER (PARTITION BY level ORDER BY n DESC, cluster_id) <= 4),
ep AS (SELECT -1 AS s, x1 AS x, y1 AS y FROM red UNION ALL SELECT 1, x2, y2 FROM red),
truth AS (SELECT a.level, a.cluster_id, any_value(a.n_to - a.n_from) AS shown, coalesce(sum(s), 0) AS surplus FROM asked a JOIN lev USING (level) LEFT JOIN ep ON (x - cx) * (x - cx) + (y - cy) * (y - cy) <= rho * rho GROUP BY ALL)
SELECT level, (arg_max(cluster_id, (surplus, -cluster_id)) = arg_max(cluster_id, (shown, -cluster_id)))::INT AS score FROM truth GROUP BY level""",
    "work_counters": f"WITH {BASE_BOLT}, {_levels(4, 5)}, {_grid('h1')}, {ENDS_OF}, p AS (SELECT l.level, count(*) AS pairs FROM cand l JOIN cand r ON l.level = r.level AND l.edge_id = r.edge_id AND l.side = 'L' AND r.side = 'R' AND l.cluster_id <> r.cluster_id GROUP BY ALL) SELECT level, (SELECT count(*) FROM h2) AS edges, count(*) AS candidates, coalesce(any_value(pairs), 0) AS pairs FROM cand LEFT JOIN p USING (level) GROUP BY level",
    "rollup_measures": f"WITH {METHOD_ROWS} SELECT method, step, round(sum(value), 6) AS seconds FROM v GROUP BY GROUPING SETS ((method, step), (method))",
    "first_result": f"WITH {METHOD_ROWS}, b AS (SELECT method, batch_no, sum(value) AS s FROM v GROUP BY ALL) SELECT 'run' AS run, method, arg_min(s, batch_no) AS first_seconds, sum(s) AS total_seconds, count(*) AS batches FROM b GROUP BY method",
    "response_times": f"WITH {METHOD_ROWS} SELECT method, round(avg(value), 6) AS seconds, count(*) AS batches FROM v WHERE step = 'cluster' GROUP BY method",
    "summary_of_runs": f"WITH {METHOD_ROWS} SELECT method, step, round(avg(value), 6) AS mean, round(stddev_samp(value), 6) AS sd, count(*) AS n FROM v GROUP BY ALL",
    "viewer_bundle": f"WITH {FEW} SELECT count(*) AS curves FROM few",
    "stream_windows": "SELECT date_trunc('day', ts) AS start, event_type, count(*) AS edges FROM events GROUP BY ALL",
    "stream_dedup": "SELECT event_type, count(*) AS events FROM events GROUP BY ALL",
    "batch_sessions": "WITH e AS (SELECT user_id, ts, CASE WHEN ts >= lag(ts) OVER w + INTERVAL 6 HOUR THEN 1 ELSE 0 END AS brk FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), s AS (SELECT user_id, ts, sum(brk) OVER (PARTITION BY user_id ORDER BY ts RANGE UNBOUNDED PRECEDING) AS k FROM e) SELECT user_id, min(ts) AS start, count(*) AS events FROM s GROUP BY user_id, k",
    "interval_join_replies": "SELECT a.event_id, b.event_id AS later FROM events a JOIN events b USING (user_id) WHERE b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR",
    "asof_previous_event": "SELECT c_custkey, arg_max(event_id, (ts, event_id)) AS last_event FROM (SELECT c_custkey, TIMESTAMP '2024-01-01' + to_minutes(c_custkey * 37 % 43200) AS upto FROM customer) c LEFT JOIN events e ON e.user_id = c_custkey AND e.ts <= upto GROUP BY c_custkey",
    "topk_super_edges": f"WITH {TRADE}, {_red()}, {_levels()}, {_grid('red')} SELECT level, row_number() OVER (PARTITION BY level ORDER BY w DESC, c_lo, c_hi) AS rank, c_lo, c_hi, w FROM se QUALIFY rank <= 5",
    "set_ops_slices": f"WITH {BASE_RED} SELECT 'both' AS part, count(*) AS n FROM (SELECT from_id FROM h1 INTERSECT SELECT from_id FROM h2) UNION ALL SELECT 'first only', count(*) FROM (SELECT from_id FROM h1 EXCEPT SELECT from_id FROM h2)",
    "grouping_sets": f"WITH {TRADE}, {_red()} SELECT p_brand, p_type, count(*) AS edges FROM red GROUP BY CUBE (p_brand, p_type)",
    "pivot_types": f"WITH {EVENTS} SELECT strftime(t, '%Y-%m-%d') AS day, " + ", ".join(f"sum((text = '{k}')::BIGINT)::BIGINT AS {k}" for k in ("click", "purchase", "signup", "view", "logout")) + " FROM chain GROUP BY day",
    "regression_cost": f"WITH {TRADE}, {_red()}, {_slices(T0, T1, '3 MONTH')}, b AS (SELECT batch_no, epoch(hi) - epoch(lo) AS w, count(*) AS n FROM red JOIN sl ON t >= lo AND t < hi GROUP BY ALL) SELECT round(regr_slope(n, w), 9) AS slope, round(regr_intercept(n, w), 6) AS intercept FROM b",
    "sql_functions": f"WITH {TRADE} SELECT edge_id, (x1 - x2) * (x1 - x2) + (y1 - y2) * (y1 - y2) AS d2, floor(x1 / 2)::BIGINT AS gx FROM trade",
    "table_functions": f"""WITH c AS (SELECT c_custkey AS id, (c_custkey % 10 + 1)::DOUBLE AS t1, -120.0::DOUBLE + 12.5::DOUBLE * (c_nationkey % 5) AS x1, 26.0::DOUBLE + 5.0::DOUBLE * (c_nationkey // 5) AS y1,
  {_x('c_custkey', 'c_nationkey')} AS x2, {_y('c_custkey', 'c_nationkey')} AS y2 FROM customer)
SELECT 'slice' AS what, id, k::BIGINT AS k, 3.0::DOUBLE * (k - 1) AS a, least(t1, 3.0::DOUBLE * k) AS b FROM c, range(1, 5) r(k) WHERE 3 * (k - 1) < t1
UNION ALL SELECT 'point', id, k::BIGINT, x1 + (x2 - x1) * k / 4, y1 + (y2 - y1) * k / 4 FROM c, range(5) r(k)""",
    "curves_as_json": f"WITH {FEW} SELECT id, 'LineString' AS type, round(x1, 6) AS x0 FROM few",
    "founders": f"""WITH RECURSIVE {TRADE}, {_red(RED_BOLT)}, {_levels(4, 5)},
pts AS (SELECT level, rho * rho AS r2, edge_id * 4 + s AS key, CASE s WHEN 0 THEN x1 WHEN 1 THEN x2 ELSE (x1 + x2) / 2 END AS x, CASE s WHEN 0 THEN y1 WHEN 1 THEN y2 ELSE (y1 + y2) / 2 END AS y
  FROM red, lev, (VALUES (0), (1), (2)) v(s) WHERE ((x1 - x2) * (x1 - x2) + (y1 - y2) * (y1 - y2) <= rho * rho) = (s = 2)),
ord AS (SELECT *, row_number() OVER (PARTITION BY level ORDER BY key) AS k FROM pts),
run AS (SELECT level, 0::BIGINT AS k, []::STRUCT(x DOUBLE, y DOUBLE)[] AS f, NULL::BIGINT AS key, NULL::DOUBLE AS x, NULL::DOUBLE AS y, false AS founds FROM lev
  UNION ALL SELECT r.level, o.k, CASE WHEN len(list_filter(f, lambda c: (c.x - o.x) * (c.x - o.x) + (c.y - o.y) * (c.y - o.y) <= o.r2)) = 0 THEN list_append(f, {{'x': o.x, 'y': o.y}}) ELSE f END, o.key, o.x, o.y,
    len(list_filter(f, lambda c: (c.x - o.x) * (c.x - o.x) + (c.y - o.y) * (c.y - o.y) <= o.r2)) = 0 FROM run r JOIN ord o ON o.level = r.level AND o.k = r.k + 1)
SELECT level, key, x, y FROM run WHERE founds""",
}
