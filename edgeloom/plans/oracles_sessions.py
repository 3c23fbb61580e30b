"""SQL (DuckDB) for the queries over sessions, workloads and their measures: recursions over the sequential rules."""

from __future__ import annotations

from .oracles import (
    ANY3, BASE_BOLT, EVENTS, FEW, RED_BOLT, REPLIES, SHOWN, T0, T1, TRADE, _fold, _grid, _half_years, _levels, _red, _relaxed_rows, _session, _session_rows, _slices, _token, _window, _yearly,
)

LARGE = f"({_token('red')} OR {_token('bolt')} OR {_token('gear')})"
REQUESTS = {"red bolt brand 1x": f"{RED_BOLT} AND p_brand LIKE 'Brand#1%'", "red bolt economy": f"{RED_BOLT} AND p_type LIKE '%ECONOMY%'", "red bolt": RED_BOLT}
FIVE, PAIR = (5,), (4, 5)


def _union(parts: list[str]) -> str:
    return " UNION ALL ".join(f"SELECT * FROM ({p})" for p in parts)


def _rhythm(target: int, w0: int) -> str:
    """Slices by rows: the line through widths and counts meets the target, or the width is scaled."""
    return f"""st AS (SELECT 0::BIGINT AS batch_no, {T0} AS lo, 0::BIGINT AS edges, {w0}::BIGINT AS w, {T0} AS nxt, 0::DOUBLE AS n, 0::DOUBLE AS sw, 0::DOUBLE AS sc, 0::DOUBLE AS sww, 0::DOUBLE AS swc
  UNION ALL
  SELECT batch_no + 1, lo, c, greatest(3600, least(34560000, floor(CASE WHEN slope > 0 THEN ({target} - (sc - slope * sw) / n) / slope ELSE w * {target}::DOUBLE / greatest(c, 1) END)))::BIGINT, lo + to_seconds(w), n, sw, sc, sww, swc
  FROM (SELECT *, CASE WHEN n * sww - sw * sw > 0 THEN (n * swc - sw * sc) / (n * sww - sw * sw) ELSE 0 END AS slope FROM (
    SELECT s.batch_no, s.nxt AS lo, s.w, count(r.edge_id) AS c, s.n + 1 AS n, s.sw + s.w AS sw, s.sc + count(r.edge_id) AS sc, s.sww + s.w::DOUBLE * s.w AS sww, s.swc + s.w::DOUBLE * count(r.edge_id) AS swc
    FROM st s LEFT JOIN red r ON r.t >= s.nxt AND r.t < least({T1}, s.nxt + to_seconds(s.w)) WHERE s.nxt < {T1} GROUP BY s.batch_no, s.nxt, s.w, s.n, s.sw, s.sc, s.sww, s.swc)))"""


def _by_size(rule: str, target: int) -> str:
    return f"""WITH RECURSIVE {_session(rule, levels=(4,))}, {_rhythm(target, 180 * 86400)}
SELECT '{rule}' AS method, {target}::BIGINT AS target, (SELECT max(batch_no) FROM st) AS batches, (SELECT sum(edges) FROM st)::BIGINT AS rows, (SELECT count(*) FROM now) AS super_edges"""


def _by_width(bundler: str, width: str, halves: int) -> str:
    made = "true" if bundler == "full" else "b0 = b OR hit"
    return f"WITH RECURSIVE {_session(levels=FIVE, batch=_half_years(halves))} SELECT '{bundler}' AS bundler, '{width}' AS width, (SELECT count(*) FROM bs) AS batches, count(*) FILTER (WHERE {made}) AS curves FROM chg"


def _by_request(name: str, cond: str) -> str:
    return f"""WITH RECURSIVE {_session(levels=FIVE, batch=_half_years(4), cond=cond)}
SELECT '{name}' AS request, (SELECT count(*) FROM red) AS matched, round((SELECT count(*) FROM red) / (SELECT count(*) FROM trade), 9) AS share, (SELECT count(*) FROM bs) AS batches,
  (SELECT count(*) FROM chg WHERE b0 = b OR hit) AS curves, (SELECT count(*) FROM now WHERE b = (SELECT max(b) FROM bs)) AS super_edges"""


def _single(method: str, rule: str, made: str, mode: str, batch: str) -> str:
    return f"""WITH RECURSIVE {_session(rule, levels=FIVE, batch=batch)}, k AS (SELECT count(*) AS batches FROM bs)
SELECT '{method}' AS method, '{mode}' AS mode, batches, step, work FROM k, (SELECT 'query' AS step, count(*) AS work FROM red UNION ALL SELECT 'cluster', count(*) FROM now UNION ALL SELECT 'bundle', count(*) FROM chg WHERE {made})"""


def _grid_of(name: str, cond: str) -> str:
    length = "sqrt((x1 - x2) * (x1 - x2) + (y1 - y2) * (y1 - y2))"
    drawn = [f"WITH RECURSIVE {_session(rule, levels=(4, 5, 6, 7), cond=cond)} SELECT '{name}' AS request, '{variant}' AS variant, level, count(*) AS edges, round(round(sum({length}), 4), 3) AS ink FROM now GROUP BY level" for variant, rule in (("baseline", "nearest"), ("proposed", "edge_aware"))]
    raw = f"WITH {TRADE}, {_red(cond)}, {_levels(4, 5, 6, 7)} SELECT '{name}' AS request, 'original' AS variant, level, count(*) AS edges, round(round(sum({length}), 4), 3) AS ink FROM red, lev GROUP BY level"
    return _union([*drawn, raw])


MEASURES = f"""WITH RECURSIVE {_session(batch=_half_years(4))},
kinds AS (SELECT bt AS b, level, count(*) AS n, count(*) FILTER (WHERE how = 'short') AS short FROM fold WHERE k > 0 GROUP BY ALL),
v AS (SELECT b, level, 'query' AS step, 'rows' AS metric, n AS value FROM kinds UNION ALL SELECT b, level, 'cluster', 'short', short FROM kinds
  UNION ALL SELECT b, level, 'cluster', 'clusters', count(*) FROM ctr GROUP BY ALL UNION ALL SELECT b, level, 'cluster', 'super_edges', count(*) FROM now GROUP BY ALL
  UNION ALL SELECT b, level, 'bundle', 'curves', count(*) FILTER (WHERE b0 = b OR hit) FROM chg GROUP BY ALL UNION ALL SELECT b, level, 'emit', 'affected', count(*) FILTER (WHERE hit) FROM chg GROUP BY ALL
  UNION ALL SELECT k.b, k.level, 'emit', 'moved', count(mv.id) FROM kinds k LEFT JOIN mv ON mv.b = k.b AND mv.level = k.level GROUP BY ALL)
SELECT b AS batch_no, level, step, metric, value FROM v"""


TIMED = f"{TRADE}, {_red(RED_BOLT)}, {_slices(T0, T1, '2 YEAR')}, n AS (SELECT batch_no, count(*) AS rows FROM red JOIN sl ON t >= lo AND t < hi GROUP BY ALL), m(run, method) AS (VALUES ('proposed', 'edge_aware+tree'), ('baseline', 'nearest+full'))"


def _redraws(mode: str) -> str:
    old = "hit" if mode == "layers" else "b0 < b"
    return f"WITH RECURSIVE {_session(batch=_half_years(4))} SELECT b AS batch_no, level, (count(DISTINCT b0) FILTER (WHERE {old}))::BIGINT AS redrawn, 1::BIGINT AS drawn FROM chg GROUP BY ALL"


def _hierarchy() -> str:
    """Levels from fine to coarse: the pairs of one level, between its centres, are the edges of the next."""
    out, base = [], ""
    for z in range(7, 2, -1):
        ctes = _session("nearest", levels=(z,), freeze=True, base=base)
        out.append(f"WITH RECURSIVE {ctes} SELECT {z}::INT AS level, (SELECT count(*) FROM ctr) AS clusters, (SELECT count(*) FROM now) AS super_edges")
        base = f"red AS (SELECT edge_id, x1, y1, x2, y2 FROM (WITH RECURSIVE {ctes}, ids AS (SELECT least(c_l, c_r) AS lo, greatest(c_l, c_r) AS hi, min(edge_id) AS edge_id FROM fold WHERE k > 0 AND how <> 'short' AND c_l <> c_r GROUP BY ALL) SELECT ids.edge_id, x1, y1, x2, y2 FROM now JOIN ids ON ids.lo = now.lo AND ids.hi = now.hi))"
    return _union(out)


def _sub_batches(rounds: int) -> str:
    """Doubling shares in id order."""
    total, cuts, share = 2**rounds - 1, [], 0
    for k in range(rounds - 1):
        share += 2**k
        cuts.append(f"WHEN turn <= ceil({share}::DOUBLE / {total} * many) THEN {k + 1}")
    batch = f"CASE {' '.join(cuts)} ELSE {rounds} END" if cuts else "1"
    base = f"{TRADE}, red AS (SELECT *, row_number() OVER (ORDER BY edge_id) AS turn, count(*) OVER () AS many FROM trade WHERE {RED_BOLT})"
    return f"WITH RECURSIVE {_session(levels=FIVE, freeze=True, batch=batch, base=base)} SELECT level, count(DISTINCT (lo, hi)) AS super_edges, {rounds}::INT AS rounds FROM now GROUP BY level"


def _densities() -> str:
    nets = {"trade": f"{TRADE}, {_red(RED_BOLT)}", "events": f"{EVENTS}, red AS (SELECT * FROM chain WHERE {_token('click')})", "replies": f"{REPLIES}, red AS (SELECT * FROM replies)"}
    return _union([f"WITH RECURSIVE {_session(rule, levels=(3, 4, 5, 6, 7), base=base)} SELECT level, count(*) AS super_edges, '{net}' AS network, '{rule}' AS method FROM now GROUP BY level" for net, base in nets.items() for rule in ("nearest", "edge_aware")])


SNAPSHOT = f"""WITH RECURSIVE {BASE_BOLT}, {_levels(4, 5)}, {_grid('h1')},
{_fold('edge_aware', True, 'edge_id', source='h2', held=("(SELECT list({'id': cluster_id, 'cx': cx, 'cy': cy, 'sx': cx, 'sy': cy, 'n': 1}) FROM ce WHERE ce.level = lev.level)", "(SELECT list({'lo': c_lo, 'hi': c_hi}) FROM se WHERE se.level = lev.level)"))}
SELECT level, how, count(*) AS edges FROM fold WHERE k > 0 GROUP BY ALL"""

CROSSINGS = f"""WITH {FEW}, s AS (SELECT a.id, sign((a.x2 - a.x1) * (b.y1 - a.y1) - (a.y2 - a.y1) * (b.x1 - a.x1)) * sign((a.x2 - a.x1) * (b.y2 - a.y1) - (a.y2 - a.y1) * (b.x2 - a.x1)) AS p,
  sign((b.x2 - b.x1) * (a.y1 - b.y1) - (b.y2 - b.y1) * (a.x1 - b.x1)) * sign((b.x2 - b.x1) * (a.y2 - b.y1) - (b.y2 - b.y1) * (a.x2 - b.x1)) AS q FROM few a JOIN few b ON a.id < b.id)
SELECT 5::INT AS level, count(*) AS crossings FROM s WHERE p < 0 AND q < 0"""

FAITH = f"""WITH RECURSIVE {_session(levels=(3, 4, 5, 6, 7))},
parts AS (SELECT level, c_l AS id, 1 AS f, (how = 'short')::INT AS g FROM fold WHERE k > 0 UNION ALL SELECT level, c_r, 0, 1 FROM fold WHERE k > 0 AND how <> 'short'),
held AS (SELECT level, id, sum(g) - sum(f) AS shown FROM parts GROUP BY ALL),
asked AS (SELECT * FROM ctr JOIN held USING (level, id) QUALIFY row_number() OVER (PARTITION BY level ORDER BY n DESC, id) <= 4),
ep AS (SELECT -1 AS s, x1 AS x, y1 AS y FROM red UNION ALL SELECT 1, x2, y2 FROM red),
truth AS (SELECT a.level, a.id, any_value(shown) AS shown, coalesce(sum(s), 0) AS surplus FROM asked a JOIN lev USING (level) LEFT JOIN ep ON (x - cx) * (x - cx) + (y - cy) * (y - cy) <= rho * rho GROUP BY ALL)
SELECT level, (arg_max(id, (surplus, -id)) = arg_max(id, (shown, -id)))::INT AS score FROM truth GROUP BY level"""

SESSIONS = {
    "session_progressive": _session_rows(batch=_yearly(1)),
    "session_baseline": _session_rows("true", rule="nearest", batch=_yearly(4), levels=FIVE),
    "session_nearest_tree": _session_rows(rule="nearest", batch=_yearly(4), levels=FIVE),
    "session_edge_full": _session_rows("true", batch=_yearly(4), levels=FIVE),
    "session_relaxed": _relaxed_rows(_yearly(4), FIVE),
    "session_exact": _session_rows(batch=_yearly(4)),
    "session_frozen": _session_rows(batch=_yearly(2), freeze=True),
    "session_strict": _session_rows(batch=_yearly(4), levels=(4,)),
    "session_bulk": _session_rows(batch=_yearly(4), levels=FIVE, freeze=True),
    "session_bulk_baseline": _session_rows("true", rule="nearest", batch=_yearly(4), levels=FIVE, freeze=True),
    "session_single": _session_rows(freeze=True),
    "stream_session": f"WITH RECURSIVE {_session(levels=FIVE, batch='CASE WHEN day(t) <= 10 THEN 1 WHEN day(t) <= 20 THEN 2 ELSE 3 END', base=f'{REPLIES}, red AS (SELECT * FROM replies)')} SELECT {SHOWN}, (b0 = b OR hit)::INT AS curve FROM chg WHERE b = 3",
    "cluster_scratch": _union([f"WITH RECURSIVE {_session('nearest', freeze=True, cond=RED_BOLT + upto)} SELECT {k}::BIGINT AS batch_no, level, lo AS c_lo, hi AS c_hi, w FROM now" for k, upto in ((1, " AND t < TIMESTAMP '1999-01-01'"), (2, ""))]),
    "cluster_levels": f"WITH RECURSIVE {_session(levels=(3, 4, 5, 6, 7), freeze=True)}, a AS (SELECT level, count(*) AS clusters, sum(n)::BIGINT AS ends FROM ctr GROUP BY level) SELECT level, clusters, ends, count(*) AS super_edges, sum(w)::BIGINT AS raw FROM a JOIN now USING (level) GROUP BY ALL",
    "cluster_hierarchical": _hierarchy(),
    "cluster_sub_batches": _union([f"{_sub_batches(r)}" for r in (1, 3)]),
    "edge_aware_snapshot_round": SNAPSHOT,
    "density_methods": _densities(),
    "crossings": CROSSINGS,
    "clustering_by_batch_size": _union([_by_size(rule, target) for target in (250, 500) for rule in ("nearest", "edge_aware")]),
    "bundling_by_width": _union([_by_width(b, w, h) for w, h in (("6 months", 1), ("1 year", 2), ("2 years", 4)) for b in ("full", "tree")]),
    "response_by_selectivity": _union([_by_request(n, c) for n, c in REQUESTS.items()]),
    "single_against_progressive": _union([_single(m, r, made, mode, batch) for m, r, made in (("baseline", "nearest", "true"), ("proposed", "edge_aware", "b0 = b OR hit")) for mode, batch in (("single", "1"), ("progressive", _half_years(4)))]),
    "thirty_nine_batches": f"WITH {TRADE}, {_red(LARGE)}, {_slices(T0, T1, '63 DAY')}, n AS (SELECT batch_no, count(*) AS rows FROM red JOIN sl ON t >= lo AND t < hi GROUP BY ALL) SELECT batch_no, rows, (sum(rows) OVER (ORDER BY batch_no))::BIGINT AS so_far, (SELECT count(*) FROM trade WHERE {ANY3}) AS raw FROM n",
    "study_grid": _union([_grid_of(n, c) for n, c in REQUESTS.items()]),
    "session_measures": MEASURES,
    "session_response_times": f"WITH {TIMED} SELECT method, round(avg(rows), 6) AS rows, count(*) AS batches, true AS timed FROM n, m GROUP BY method",
    "session_total_times": f"WITH {TIMED}, s(step) AS (VALUES ('cluster'), ('bundle'), ('emit'), (NULL)) SELECT method, step, true AS timed FROM m, s",
    "session_first_results": f"WITH {TIMED} SELECT run, method, count(*) AS batches, true AS sooner FROM n, m GROUP BY ALL",
    "redraws_by_layer": _redraws("layers"),
    "redraws_from_scratch": _redraws("scratch"),
    "session_viewport": f"WITH RECURSIVE {_session(batch=_yearly(4))} SELECT level, lo AS c_lo, hi AS c_hi FROM now WHERE b = 2 AND level = 5 AND {_window((-124.5, 36.5, -70.125, 45.0))}",
    "session_density": f"WITH RECURSIVE {_session(levels=(3, 4, 5, 6, 7))}, k AS (SELECT level, count(*) AS clusters FROM ctr GROUP BY level), s AS (SELECT level, count(*) AS super_edges FROM now GROUP BY level) SELECT level, super_edges, (SELECT count(*) FROM red) AS raw, round(super_edges / (SELECT count(*) FROM red), 9) AS density, clusters, round(super_edges / (clusters * (clusters - 1) / 2), 9) AS graph_density FROM k JOIN s USING (level)",
    "session_faithfulness": FAITH,
}

