"""SQL for DuckDB that says what a query must give, written from the definitions and not from the engine's plans.

Every oracle is a chain of common table expressions that starts at the given tables. Clusters come from reachability,
edges from all point pairs, crowds from a walk along edges, gatherings from all windows of a crowd.
"""

from __future__ import annotations

import re

from trajcrowd.operators.gridindex import side
from trajcrowd.operators.timegrid import TickGrid
from trajcrowd.plans.fixtures import SIX_HOURS, V
from trajcrowd.schema import GatheringParams


def event_samples(grid: TickGrid = SIX_HOURS) -> dict[str, str]:
    return {"samples": f"""SELECT user_id AS object_id, epoch_us(ts) - {grid.origin_us} AS t, value AS x, CAST(json_extract_string(props, '$.k') AS DOUBLE) AS y FROM events"""}


def positions(grid: TickGrid = SIX_HOURS, scale: int = 1000) -> dict[str, str]:
    s = grid.step_us
    return {
        "seg": "SELECT object_id, t AS t0, x, y, lead(t) OVER w AS t1, lead(x) OVER w AS x1, lead(y) OVER w AS y1 FROM samples WINDOW w AS (PARTITION BY object_id ORDER BY t)",
        "ticked": f"SELECT *, (t0 + {s - 1}) // {s} AS first, CASE WHEN t1 IS NOT NULL THEN (t1 + {s - 1}) // {s} - 1 WHEN t0 % {s} = 0 THEN t0 // {s} ELSE -1 END AS last FROM seg",
        "at_tick": f"SELECT object_id, unnest(range(greatest(first, 0), least(last, {grid.n - 1}) + 1)) AS tick, t0, t1, x, y, x1, y1 FROM ticked WHERE greatest(first, 0) <= least(last, {grid.n - 1})",
        "pos": f"""SELECT tick, object_id,
            CAST(floor((CASE WHEN tick * {s} = t0 THEN x ELSE x + (x1 - x) * CAST(tick * {s} - t0 AS DOUBLE) / CAST(t1 - t0 AS DOUBLE) END) * {scale} + 0.5) AS BIGINT) AS x,
            CAST(floor((CASE WHEN tick * {s} = t0 THEN y ELSE y + (y1 - y) * CAST(tick * {s} - t0 AS DOUBLE) / CAST(t1 - t0 AS DOUBLE) END) * {scale} + 0.5) AS BIGINT) AS y,
            CAST(tick * {s} <> t0 AS BIGINT) AS virtual FROM at_tick""",
    }


def venue_positions(object_id: str, venue: str) -> dict[str, str]:
    return {
        "visits": f"""SELECT (year(l_shipdate) - 1995) * 12 + month(l_shipdate) - 1 AS tick, {object_id} AS object_id, l_orderkey, l_linenumber, l_suppkey, l_partkey,
            CAST(1000 * ({venue} % 5) + floor(2 * l_quantity + 0.5) AS BIGINT) AS x, CAST(1000 * ({venue} // 5) + floor(1000 * l_discount + 0.5) AS BIGINT) AS y
            FROM lineitem JOIN orders ON o_orderkey = l_orderkey JOIN supplier ON s_suppkey = l_suppkey JOIN nation ON n_nationkey = s_nationkey""",
        "pos": """SELECT tick, object_id, x, y, CAST(0 AS BIGINT) AS virtual FROM (SELECT *, row_number() OVER (PARTITION BY tick, object_id ORDER BY l_orderkey, l_linenumber, l_suppkey, l_partkey, x, y) AS rn FROM visits) WHERE rn = 1""",
    }


def clusters(p: GatheringParams, border: str = "lowest") -> dict[str, str]:
    out = {
        "near": f"SELECT a.tick, a.object_id AS a, b.object_id AS b, (a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y) AS d FROM pos a JOIN pos b ON a.tick = b.tick WHERE abs(a.x - b.x) <= {p.eps} AND abs(a.y - b.y) <= {p.eps} AND (a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y) <= {p.eps * p.eps}",
        "core": f"SELECT tick, a AS object_id FROM near GROUP BY tick, a HAVING count(*) >= {p.min_pts}",
        "core_pairs": "SELECT n.tick, n.a, n.b FROM near n JOIN core c ON c.tick = n.tick AND c.object_id = n.a JOIN core e ON e.tick = n.tick AND e.object_id = n.b",
        "reach": "SELECT tick, object_id AS a, object_id AS b FROM core UNION SELECT r.tick, r.a, e.b FROM reach r JOIN core_pairs e ON e.tick = r.tick AND e.a = r.b",
        "label": "SELECT tick, a AS object_id, min(b) AS cluster_id FROM reach GROUP BY tick, a",
        "reached": "SELECT n.tick, n.a AS object_id, n.d, l.cluster_id FROM near n JOIN label l ON l.tick = n.tick AND l.object_id = n.b WHERE NOT EXISTS (SELECT 1 FROM core c WHERE c.tick = n.tick AND c.object_id = n.a)",
    }
    edge = {
        "lowest": "SELECT tick, object_id, min(cluster_id) AS cluster_id FROM reached GROUP BY tick, object_id",
        "nearest": "SELECT tick, object_id, cluster_id FROM (SELECT *, row_number() OVER (PARTITION BY tick, object_id ORDER BY d, cluster_id) AS rn FROM reached) WHERE rn = 1",
        "all": "SELECT DISTINCT tick, object_id, cluster_id FROM reached",
        "none": "SELECT tick, object_id, cluster_id FROM reached WHERE false",
    }[border]
    out["border"] = edge
    out["members"] = "SELECT l.tick, l.cluster_id, l.object_id, p.x, p.y FROM (SELECT tick, object_id, cluster_id FROM label UNION ALL SELECT tick, object_id, cluster_id FROM border) l JOIN pos p ON p.tick = l.tick AND p.object_id = l.object_id"
    out["clusters"] = "SELECT tick, cluster_id, count(*) AS size, min(x) AS x0, min(y) AS y0, max(x) AS x1, max(y) AS y1 FROM members GROUP BY tick, cluster_id"
    return out


def edges(p: GatheringParams) -> dict[str, str]:
    return {
        "strong": f"SELECT * FROM clusters WHERE size >= {p.m_c}",
        "points": "SELECT m.tick, m.cluster_id, m.x, m.y FROM members m JOIN strong s ON s.tick = m.tick AND s.cluster_id = m.cluster_id",
        "point_pairs": "SELECT a.tick, a.cluster_id AS src, b.cluster_id AS dst, a.x AS px, a.y AS py, b.x AS qx, b.y AS qy, (a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y) AS d FROM points a JOIN points b ON b.tick = a.tick + 1",
        "ahead": "SELECT tick, src, dst, max(d) AS h FROM (SELECT tick, src, dst, px, py, min(d) AS d FROM point_pairs GROUP BY tick, src, dst, px, py) GROUP BY tick, src, dst",
        "back": "SELECT tick, src, dst, max(d) AS h FROM (SELECT tick, src, dst, qx, qy, min(d) AS d FROM point_pairs GROUP BY tick, src, dst, qx, qy) GROUP BY tick, src, dst",
        "hausdorff": "SELECT a.tick, a.src, a.dst, greatest(a.h, b.h) AS h2 FROM ahead a JOIN back b ON a.tick = b.tick AND a.src = b.src AND a.dst = b.dst",
        "edges": f"SELECT tick, src, dst FROM hausdorff WHERE h2 <= {p.delta * p.delta}",
    }


PAIR = "FROM strong a JOIN strong b ON b.tick = a.tick + 1"


def rect_gap(ax0, ay0, ax1, ay1, bx0="b.x0", by0="b.y0", bx1="b.x1", by1="b.y1"):
    dx, dy = f"greatest(0, {bx0} - {ax1}, {ax0} - {bx1})", f"greatest(0, {by0} - {ay1}, {ay0} - {by1})"
    return f"({dx} * {dx} + {dy} * {dy})"


SIDES = [rect_gap("a.x0", "a.y0", "a.x1", "a.y0"), rect_gap("a.x0", "a.y1", "a.x1", "a.y1"), rect_gap("a.x0", "a.y0", "a.x0", "a.y1"), rect_gap("a.x1", "a.y0", "a.x1", "a.y1")]
_NEAR_CELL = "abs(c.cx - a.cx) <= 2 AND abs(c.cy - a.cy) <= 2 AND abs(c.cx - a.cx) + abs(c.cy - a.cy) < 4"


def cells(p: GatheringParams) -> dict[str, str]:
    s = side(p.delta)
    return {
        "cells": f"SELECT tick, cluster_id, CAST(floor(x / {s}.0) AS BIGINT) AS cx, CAST(floor(y / {s}.0) AS BIGINT) AS cy, count(*) AS n FROM points GROUP BY 1, 2, 3, 4",
        "cell_text": "SELECT tick, cluster_id, string_agg(concat(cx, '/', cy), ',' ORDER BY cx, cy) AS cells FROM cells GROUP BY 1, 2",
        "uncovered": f"SELECT DISTINCT a.tick, a.cluster_id AS src, b.cluster_id AS dst FROM cells a JOIN strong b ON b.tick = a.tick + 1 WHERE NOT EXISTS (SELECT 1 FROM cells c WHERE c.tick = b.tick AND c.cluster_id = b.cluster_id AND {_NEAR_CELL})",
        "left_over": f"SELECT a.tick, a.cluster_id AS src, b.cluster_id AS dst {PAIR} WHERE NOT EXISTS (SELECT 1 FROM uncovered u WHERE u.tick = a.tick AND u.src = a.cluster_id AND u.dst = b.cluster_id)",
        "open_pairs": "SELECT l.* FROM left_over l JOIN cell_text s ON s.tick = l.tick AND s.cluster_id = l.src JOIN cell_text d ON d.tick = l.tick + 1 AND d.cluster_id = l.dst WHERE s.cells <> d.cells",
        "lookups": """SELECT a.tick, a.cx, a.cy, a.n, o.tick + 1 AS u, o.dst AS other FROM open_pairs o JOIN cells a ON a.tick = o.tick AND a.cluster_id = o.src WHERE NOT EXISTS (SELECT 1 FROM cells c WHERE c.tick = o.tick + 1 AND c.cluster_id = o.dst AND c.cx = a.cx AND c.cy = a.cy)
            UNION ALL SELECT a.tick, a.cx, a.cy, a.n, o.tick, o.src FROM open_pairs o JOIN cells a ON a.tick = o.tick + 1 AND a.cluster_id = o.dst WHERE NOT EXISTS (SELECT 1 FROM cells c WHERE c.tick = o.tick AND c.cluster_id = o.src AND c.cx = a.cx AND c.cy = a.cy)""",
        "checked": f"SELECT a.n * c.n AS m FROM lookups a JOIN cells c ON c.tick = a.u AND c.cluster_id = a.other AND {_NEAR_CELL}",
    }


def search_cost(p: GatheringParams, extra: str = "", methods=("pairwise", "mbr_gap", "mbr_side", "cell_cover")) -> str:
    """What every way of search compares, from the definitions of the bounds and of the cells."""
    limit = p.delta * p.delta
    tests = {"pairwise": "true", "mbr_gap": f"{rect_gap('a.x0', 'a.y0', 'a.x1', 'a.y1')} <= {limit}", "mbr_side": f"greatest({', '.join(SIDES)}) <= {limit}"}
    head = lambda m: f"SELECT '{m}' AS method, (SELECT count(*) {PAIR}) AS pairs"
    tail = f", (SELECT count(*) FROM edges) AS edges{extra} WHERE EXISTS (SELECT 1 FROM strong)"
    rows = []
    for m in methods:
        if m == "cell_cover":
            rows.append(f"{head(m)}, (SELECT count(*) FROM left_over) AS candidates, (SELECT count(*) FROM open_pairs) AS exact, (SELECT CAST(coalesce(sum(m), 0) AS BIGINT) FROM checked) AS points{tail}")
        else:
            n = f"(SELECT count(*) {PAIR} WHERE {tests[m]})"
            rows.append(f"{head(m)}, {n} AS candidates, {n} AS exact, (SELECT CAST(coalesce(sum(a.size * b.size), 0) AS BIGINT) {PAIR} WHERE {tests[m]}) AS points{tail}")
    return " UNION ALL ".join(rows)


def stacked(queries: list[str]) -> str:
    """All rows of several statements, each with its own expressions."""
    return " UNION ALL ".join(f"SELECT * FROM ({q})" for q in queries)


def crowds(p: GatheringParams) -> dict[str, str]:
    return {
        "walk": """SELECT s.tick AS start_tick, s.tick, s.cluster_id, 1 AS length, concat(s.tick, ':', s.cluster_id) AS path FROM strong s
            WHERE NOT EXISTS (SELECT 1 FROM edges e WHERE e.tick = s.tick - 1 AND e.dst = s.cluster_id)
            UNION ALL SELECT w.start_tick, w.tick + 1, e.dst, w.length + 1, concat(w.path, '>', w.tick + 1, ':', e.dst) FROM walk w JOIN edges e ON e.tick = w.tick AND e.src = w.cluster_id""",
        "crowds": f"""SELECT substr(sha256(path), 1, 16) AS crowd_id, start_tick, tick AS end_tick, length, path FROM walk w
            WHERE length >= {p.k_c} AND NOT EXISTS (SELECT 1 FROM edges e WHERE e.tick = w.tick AND e.src = w.cluster_id)""",
        "steps": """SELECT crowd_id, pos, CAST(split_part(s, ':', 1) AS BIGINT) AS tick, CAST(split_part(s, ':', 2) AS BIGINT) AS cluster_id
            FROM (SELECT crowd_id, unnest(range(0, length)) AS pos, unnest(string_split(path, '>')) AS s FROM crowds)""",
        "occ": "SELECT s.crowd_id, s.pos, m.object_id FROM steps s JOIN members m ON m.tick = s.tick AND m.cluster_id = s.cluster_id",
    }


def gatherings(p: GatheringParams) -> dict[str, str]:
    """All windows of each crowd are tested; those that pass and lie in no longer passing window of the crowd stay."""
    return {
        "windows": f"SELECT c.crowd_id, lo.pos AS lo, hi.pos AS hi FROM crowds c JOIN steps lo ON lo.crowd_id = c.crowd_id JOIN steps hi ON hi.crowd_id = c.crowd_id WHERE hi.pos - lo.pos + 1 >= {p.k_c}",
        "par": f"SELECT w.crowd_id, w.lo, w.hi, o.object_id FROM windows w JOIN occ o ON o.crowd_id = w.crowd_id AND o.pos BETWEEN w.lo AND w.hi GROUP BY w.crowd_id, w.lo, w.hi, o.object_id HAVING count(*) >= {p.k_p}",
        "met": "SELECT p.crowd_id, p.lo, p.hi, o.pos, count(*) AS n FROM par p JOIN occ o ON o.crowd_id = p.crowd_id AND o.object_id = p.object_id AND o.pos BETWEEN p.lo AND p.hi GROUP BY p.crowd_id, p.lo, p.hi, o.pos",
        "pass": f"SELECT crowd_id, lo, hi FROM met WHERE n >= {p.m_p} GROUP BY crowd_id, lo, hi HAVING count(*) = hi - lo + 1",
        "widest": "SELECT * FROM pass g WHERE NOT EXISTS (SELECT 1 FROM pass h WHERE h.crowd_id = g.crowd_id AND h.lo <= g.lo AND h.hi >= g.hi AND h.hi - h.lo > g.hi - g.lo)",
        "gatherings": """SELECT g.crowd_id, c.start_tick + g.lo AS start_tick, c.start_tick + g.hi AS end_tick, g.hi - g.lo + 1 AS length,
            array_to_string(list_slice(string_split(c.path, '>'), g.lo + 1, g.hi + 1), '>') AS path,
            (SELECT string_agg(CAST(p.object_id AS VARCHAR), ',' ORDER BY p.object_id) FROM par p WHERE p.crowd_id = g.crowd_id AND p.lo = g.lo AND p.hi = g.hi) AS participators
            FROM widest g JOIN crowds c ON c.crowd_id = g.crowd_id""",
        "once": "SELECT path, min(crowd_id) AS crowd_id, min(start_tick) AS start_tick, min(end_tick) AS end_tick, min(length) AS length, min(participators) AS participators FROM gatherings GROUP BY path",
        "closed": "SELECT * FROM once g WHERE NOT EXISTS (SELECT 1 FROM once h WHERE h.length > g.length AND contains('>' || h.path || '>', '>' || g.path || '>'))",
    }


def as_of(p: GatheringParams, last: int) -> str:
    """Number of closed crowds where the data end at tick ``last``."""
    return f"SELECT count(*) FROM walk w WHERE w.tick <= {last} AND length >= {p.k_c} AND (w.tick = {last} OR NOT EXISTS (SELECT 1 FROM edges e WHERE e.tick = w.tick AND e.src = w.cluster_id))"


def sampled(chain: dict[str, str], share: int) -> dict[str, str]:
    """The chain on the positions of a share of the objects."""
    return chain | {"every_pos": chain["pos"], "pos": f"SELECT * FROM every_pos WHERE object_id % 100 < {share}"}


def drawn(chain: dict[str, str], n: int, seed: int) -> dict[str, str]:
    """The chain with at most ``n`` crowds, the least by a hash."""
    return chain | {"every_crowd": chain["crowds"], "crowds": f"SELECT * FROM every_crowd ORDER BY sha256(concat(crowd_id, '/{seed}')) LIMIT {n}"}


def division(p: GatheringParams) -> dict[str, str]:
    """The stretches that test and divide looks at: ``asked`` with the objects that are looked at in each."""
    return {
        "objects": "SELECT crowd_id, count(*) AS presences, count(DISTINCT object_id) AS objects FROM occ GROUP BY 1",
        "enough": f"SELECT crowd_id, lo, hi, pos FROM met WHERE n >= {p.m_p}",
        "bad": """SELECT w.crowd_id, w.lo, w.hi, s.pos FROM windows w JOIN steps s ON s.crowd_id = w.crowd_id AND s.pos BETWEEN w.lo AND w.hi
            WHERE NOT EXISTS (SELECT 1 FROM enough e WHERE e.crowd_id = w.crowd_id AND e.lo = w.lo AND e.hi = w.hi AND e.pos = s.pos)""",
        "fences": "SELECT crowd_id, lo, hi, pos FROM bad UNION ALL SELECT crowd_id, lo, hi, lo - 1 FROM (SELECT DISTINCT crowd_id, lo, hi FROM bad) UNION ALL SELECT crowd_id, lo, hi, hi + 1 FROM (SELECT DISTINCT crowd_id, lo, hi FROM bad)",
        "gaps": "SELECT crowd_id, lo, hi, pos + 1 AS a, lead(pos) OVER (PARTITION BY crowd_id, lo, hi ORDER BY pos) - 1 AS b FROM fences",
        "taking": "SELECT crowd_id, lo, hi, count(*) AS n FROM par GROUP BY 1, 2, 3",
        "parts": f"SELECT g.crowd_id, g.lo, g.hi, g.a, g.b, coalesce(t.n, 0) AS n FROM gaps g LEFT JOIN taking t ON t.crowd_id = g.crowd_id AND t.lo = g.lo AND t.hi = g.hi WHERE g.b - g.a + 1 >= {p.k_c}",
        "asked": """SELECT c.crowd_id, CAST(0 AS BIGINT) AS lo, CAST(c.length - 1 AS BIGINT) AS hi, o.objects AS n, CAST(-1 AS BIGINT) AS top FROM crowds c JOIN objects o ON o.crowd_id = c.crowd_id
            UNION ALL SELECT q.crowd_id, t.a, t.b, t.n, CASE WHEN q.top < 0 THEN t.a ELSE q.top END FROM asked q JOIN parts t ON t.crowd_id = q.crowd_id AND t.lo = q.lo AND t.hi = q.hi""",
    }


_WORDS = "(hi // 64 - lo // 64 + 1)"


def detect_cost(extra: str = "") -> str:
    """Work of the three ways of detection over a chain with ``division``."""
    head = "(SELECT count(*) FROM crowds) AS crowds"
    tail = f"(SELECT count(*) FROM widest) AS found{extra}"
    tried = "FROM windows w JOIN objects o ON o.crowd_id = w.crowd_id WHERE NOT EXISTS (SELECT 1 FROM pass g WHERE g.crowd_id = w.crowd_id AND g.lo <= w.lo AND g.hi >= w.hi AND g.hi - g.lo > w.hi - w.lo)"
    return f"""SELECT 'exhaustive' AS method, {head}, (SELECT count(*) {tried}) AS tests, (SELECT CAST(sum(o.presences) AS BIGINT) {tried}) AS words, {tail}
        UNION ALL SELECT 'split', {head}, (SELECT count(*) FROM asked), (SELECT CAST(sum(o.presences) AS BIGINT) FROM asked q JOIN objects o ON o.crowd_id = q.crowd_id), {tail}
        UNION ALL SELECT 'split_bits', {head}, (SELECT count(*) FROM asked), (SELECT CAST(sum(n * {_WORDS}) AS BIGINT) FROM asked), {tail}"""


def update_cost(p: GatheringParams, tenths: int) -> tuple[dict[str, str], str]:
    """(expressions, statement) for an update of crowds that grew from ``tenths`` of their length."""
    more = division(p) | {
        "aged": f"SELECT crowd_id, length, CAST(floor(length * {tenths} / 10.0) AS BIGINT) AS old FROM crowds",
        "cuts": f"SELECT a.crowd_id, max(b.pos) AS cut FROM aged a JOIN bad b ON b.crowd_id = a.crowd_id AND b.lo = 0 AND b.hi = a.length - 1 AND b.pos <= a.old WHERE a.old >= {p.k_c} GROUP BY 1",
        "anew": "SELECT q.*, q.top < 0 AS whole FROM asked q LEFT JOIN cuts c ON c.crowd_id = q.crowd_id WHERE q.top < 0 OR c.cut IS NULL OR q.top > c.cut",
        "kept": "SELECT g.* FROM pass g JOIN cuts c ON c.crowd_id = g.crowd_id JOIN aged a ON a.crowd_id = g.crowd_id WHERE g.hi < c.cut AND NOT EXISTS (SELECT 1 FROM pass h WHERE h.crowd_id = g.crowd_id AND h.hi < a.old AND h.lo <= g.lo AND h.hi >= g.hi AND h.hi - h.lo > g.hi - g.lo)",
        "refound": "SELECT q.crowd_id FROM anew q JOIN pass g ON g.crowd_id = q.crowd_id AND g.lo = q.lo AND g.hi = q.hi",
    }
    total = lambda t: f"(SELECT CAST(sum(n * {_WORDS}) AS BIGINT) FROM {t})"
    return more, f"""SELECT CAST({tenths} AS BIGINT) AS tenths, (SELECT count(*) FROM anew) AS update_tests, {total('anew')} AS update_words, (SELECT count(*) FROM kept) + (SELECT count(*) FROM refound) AS update_found,
        (SELECT count(*) FROM asked) AS scratch_tests, {total('asked')} AS scratch_words, (SELECT count(*) FROM widest) AS scratch_found"""


_NAMED = "SELECT '{kind}' AS kind, substr(sha256(concat(o, '|', t)), 1, 16) AS pattern_id, o AS objects, t AS ticks, n_obj, n_ticks FROM {rows}"
_TEXT = "array_to_string({}, ',')"


def company(kind: str, min_o: int, k: int, sets: str = "sets") -> dict[str, str]:
    """Convoys (or flocks) over ``sets`` (tick, objs): the objects of all chains of sets at consecutive ticks."""
    both = "list_sort(list_intersect(m.objs, s.objs))"
    return {
        "march": f"SELECT tick, tick, objs FROM {sets} WHERE len(objs) >= {min_o} UNION SELECT m.a, s.tick, {both} FROM march m JOIN {sets} s ON s.tick = m.b + 1 WHERE len({both}) >= {min_o}",
        "marched": f"SELECT g.a, g.b, g.objs FROM march g WHERE g.b - g.a + 1 >= {k} AND NOT EXISTS (SELECT 1 FROM march h WHERE h.a <= g.a AND h.b >= g.b AND (h.a < g.a OR h.b > g.b OR len(h.objs) > len(g.objs)) AND len(list_intersect(g.objs, h.objs)) = len(g.objs))",
        "company": _NAMED.format(kind=kind, rows=f"(SELECT {_TEXT.format('objs')} AS o, {_TEXT.format('range(a, b + 1)')} AS t, len(objs) AS n_obj, CAST(b - a + 1 AS BIGINT) AS n_ticks FROM marched)"),
    }


def swarm(min_o: int, min_t: int) -> dict[str, str]:
    """Swarms: every set of objects that is an intersection of clusters, with all the ticks at which a cluster holds it."""
    both = "list_sort(list_intersect(m.objs, s.objs))"
    return {
        "mixed": f"SELECT objs FROM sets WHERE len(objs) >= {min_o} UNION SELECT {both} FROM mixed m JOIN sets s ON true WHERE len({both}) >= {min_o}",
        "swarmed": f"SELECT m.objs, list(s.tick ORDER BY s.tick) AS held FROM mixed m JOIN sets s ON len(list_intersect(m.objs, s.objs)) = len(m.objs) GROUP BY 1 HAVING count(*) >= {min_t}",
        "swarms": _NAMED.format(kind="swarm", rows=f"(SELECT {_TEXT.format('objs')} AS o, {_TEXT.format('held')} AS t, len(objs) AS n_obj, len(held) AS n_ticks FROM swarmed)"),
    }


SETS = {"sets": "SELECT tick, cluster_id, list(object_id ORDER BY object_id) AS objs FROM members GROUP BY 1, 2"}


def discs(radius: int, min_o: int) -> dict[str, str]:
    """Maximal groups within a disc: discs around an object and through two of them."""
    r2 = radius * radius * (1 + 1e-9)
    return {
        "close": f"SELECT a.tick, a.object_id AS a, a.x AS ax, a.y AS ay, b.object_id AS b, b.x AS ox, b.y AS oy, CAST(b.x - a.x AS DOUBLE) AS dx, CAST(b.y - a.y AS DOUBLE) AS dy FROM pos a JOIN pos b ON b.tick = a.tick WHERE (a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y) <= {4 * r2!r}",
        "centers": f"""SELECT tick, a, CAST(ax AS DOUBLE) AS cx, CAST(ay AS DOUBLE) AS cy FROM close WHERE a = b UNION ALL SELECT tick, a, (ax + ox) / 2 - s * h * dy / d, (ay + oy) / 2 + s * h * dx / d FROM
            (SELECT *, sqrt(greatest(0.0, {float(radius * radius)!r} - d * d / 4)) AS h FROM (SELECT *, sqrt(dx * dx + dy * dy) AS d FROM close WHERE a < b) WHERE d > 0), (SELECT unnest([-1.0, 1.0]) AS s)""",
        "disc": f"SELECT DISTINCT tick, objs FROM (SELECT c.tick, c.a, c.cx, c.cy, list(p.object_id ORDER BY p.object_id) AS objs FROM (SELECT DISTINCT * FROM centers) c JOIN pos p ON p.tick = c.tick AND (p.x - c.cx) * (p.x - c.cx) + (p.y - c.cy) * (p.y - c.cy) <= {r2!r} GROUP BY 1, 2, 3, 4) WHERE len(objs) >= {min_o}",
        "top_disc": "SELECT * FROM disc g WHERE NOT EXISTS (SELECT 1 FROM disc h WHERE h.tick = g.tick AND len(h.objs) > len(g.objs) AND len(list_intersect(g.objs, h.objs)) = len(g.objs))",
    }


def simplification(tolerance: float) -> dict[str, str]:
    """Kept samples by repeated cuts at the farthest one."""
    return {
        "once": "SELECT object_id, t, min(struct_pack(x := x, y := y)).x AS x, min(struct_pack(x := x, y := y)).y AS y FROM samples GROUP BY 1, 2",
        "numbered": "SELECT *, row_number() OVER (PARTITION BY object_id ORDER BY t) - 1 AS i FROM once",
        "lines": f"""SELECT object_id, CAST(0 AS BIGINT), max(i) FROM numbered GROUP BY 1 UNION ALL SELECT object_id, CASE WHEN side = 0 THEN a ELSE k END, CASE WHEN side = 0 THEN k ELSE b END FROM
            (SELECT l.object_id, l.a, l.b, min(struct_pack(o := -off, i := i)).i AS k, max(off) AS off FROM (SELECT l.*, sqrt((px - t * dx) * (px - t * dx) + (py - t * dy) * (py - t * dy)) AS off FROM
                (SELECT l.*, p.i, u.x - f.x AS dx, u.y - f.y AS dy, p.x - f.x AS px, p.y - f.y AS py, CASE WHEN (u.x - f.x) * (u.x - f.x) + (u.y - f.y) * (u.y - f.y) > 0 THEN least(1.0, greatest(0.0, ((p.x - f.x) * (u.x - f.x) + (p.y - f.y) * (u.y - f.y)) / ((u.x - f.x) * (u.x - f.x) + (u.y - f.y) * (u.y - f.y)))) ELSE 0.0 END AS t
                    FROM lines l JOIN numbered f ON f.object_id = l.object_id AND f.i = l.a JOIN numbered u ON u.object_id = l.object_id AND u.i = l.b JOIN numbered p ON p.object_id = l.object_id AND p.i > l.a AND p.i < l.b) l) l
             GROUP BY 1, 2, 3), (SELECT unnest([0, 1]) AS side) WHERE off > {tolerance!r}""",
        "vertices": "SELECT object_id, a AS i FROM lines UNION SELECT object_id, b FROM lines",
    }


def query(ctes: dict[str, str], final: str) -> str:
    """Only what the final statement needs, each expression after those it uses."""
    uses = {n: [m for m in ctes if m != n and re.search(rf"\b{m}\b", text)] for n, text in ctes.items()}
    order: list[str] = []

    def visit(name: str) -> None:
        if name not in order:
            for other in uses[name]:
                visit(other)
            order.append(name)

    for n in ctes:
        if re.search(rf"\b{n}\b", final):
            visit(n)
    recursive = {"reach": "(tick, a, b)", "walk": "(start_tick, tick, cluster_id, length, path)", "together": "", "asked": "(crowd_id, lo, hi, n, top)", "march": "(a, b, objs)", "mixed": "(objs)", "lines": "(object_id, a, b)"}
    parts = [f"{n}{recursive.get(n, '')} AS {'MATERIALIZED ' if n not in recursive else ''}({ctes[n]})" for n in order]
    return ("WITH RECURSIVE " + ",\n".join(parts) + "\n" if parts else "") + final


def plane_chain(p: GatheringParams | None = None, border: str = "lowest", grid: TickGrid = SIX_HOURS) -> dict[str, str]:
    p = p or V["V1"]
    return event_samples(grid) | positions(grid) | clusters(p, border) | edges(p) | crowds(p) | gatherings(p)


def venue_chain(p: GatheringParams, object_id: str, venue: str) -> dict[str, str]:
    return venue_positions(object_id, venue) | clusters(p) | edges(p) | crowds(p) | gatherings(p)
