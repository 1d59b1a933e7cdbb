"""Fragments of DuckDB SQL for the oracles, written from the definitions, apart from the Spark code."""

from __future__ import annotations

M32 = 4294967296


def events(n: int) -> str:
    return f"(SELECT least({n} - 1, CAST(floor(value * {n} / 256) AS BIGINT)) AS gx, CAST(json_extract_string(props, '$.k') AS BIGINT) * {n} // 100 AS gy, user_id AS mover_id, ts, event_id FROM events)"


def lineitem(n: int) -> str:
    return f"(SELECT date_diff('day', DATE '1995-01-01', CAST(l_shipdate AS DATE)) * {n} // 2500 AS gx, CAST(floor((l_extendedprice - 900) * {n} / 104100) AS BIGINT) AS gy, l_suppkey AS mover_id, l_shipdate AS ts FROM lineitem)"


def orders(n: int) -> str:
    return f"(SELECT o_orderkey AS request_id, o_custkey AS user_id, date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) * {n} // 2500 AS gx, CAST(floor(o_totalprice * {n} / 500000) AS BIGINT) AS gy FROM orders)"


def vectors(n: int) -> str:
    at = lambda k: f"greatest(0, least({n} - 1, CAST(floor((CAST(embedding[{k}] AS DOUBLE) + 0.5) * {n}) AS BIGINT)))"
    return f"(SELECT vec_id, label, {at(1)} AS gx, {at(2)} AS gy FROM embeddings)"


def grid(n: int) -> str:
    return f"(SELECT r % {n} AS gx, r // {n} AS gy FROM range({n * n}) t(r))"


def uniform(n: int) -> str:
    return f"(SELECT gx, gy, CAST(1 AS BIGINT) AS mass FROM {grid(n)})"


def density(positions: str, by: str = "") -> str:
    return f"(SELECT {by}gx, gy, count(DISTINCT mover_id) AS mass FROM {positions} GROUP BY {by}gx, gy)"


def visits(positions: str) -> str:
    return f"(SELECT gx, gy, count(*) AS n FROM {positions} GROUP BY gx, gy)"


def points(n: int, salt: str = "0") -> str:
    at = lambda add, odd: f"((s_suppkey + {add} + 100003 * {salt}) * {odd} % {M32}) * {n} // {M32}"
    return f"(SELECT s_suppkey AS point_id, {at(1, 2654435761)} AS cx, {at(7, 2246822519)} AS cy, 1 + CAST(floor((s_acctbal + 1000) / 1100) AS BIGINT) AS weight FROM supplier)"


def attraction(n: int, radius: int, salt: str = "0", shape: str = "disc") -> str:
    inside = f"WHERE a.d * a.d + b.d * b.d <= {radius * radius}" if shape == "disc" else ""
    offsets = f"(SELECT a.d AS dx, b.d AS dy FROM range({-radius}, {radius + 1}) a(d), range({-radius}, {radius + 1}) b(d) {inside})"
    return f"(SELECT cx + dx AS gx, cy + dy AS gy, CAST(sum(weight) AS BIGINT) AS mass FROM {points(n, salt)} p, {offsets} o WHERE cx + dx BETWEEN 0 AND {n - 1} AND cy + dy BETWEEN 0 AND {n - 1} GROUP BY 1, 2)"


def features(n: int, pitch: int, count: int, size: str = "4", salt: int = 0, one_type: str | None = None) -> str:
    per = n // pitch
    kind = f"'{one_type}'" if one_type else "p_type"
    return (
        f"(SELECT feature_id, ftype, x0, y0, x0 + size - 1 AS x1, y0 + size - 1 AS y1 FROM (SELECT p_partkey AS feature_id, {kind} AS ftype, size, "
        f"(slot % {per}) * {pitch} + (p_partkey * 31) % ({pitch} - size + 1) AS x0, (slot // {per}) * {pitch} + (p_partkey * 17) % ({pitch} - size + 1) AS y0 "
        f"FROM (SELECT *, CAST({size} AS BIGINT) AS size, (p_partkey * 7919) % {per * per} AS slot FROM part WHERE p_partkey >= {salt * count} AND p_partkey < {(salt + 1) * count})))"
    )


def raster(features: str) -> str:
    return f"(SELECT feature_id, ftype, gx, gy FROM (SELECT feature_id, ftype, y0, y1, unnest(range(x0, x1 + 1)) AS gx FROM {features}), LATERAL (SELECT unnest(range(y0, y1 + 1)) AS gy))"


def cells(mass: str, raster: str) -> str:
    return f"(SELECT coalesce(d.gx, f.gx) AS gx, coalesce(d.gy, f.gy) AS gy, coalesce(d.mass, 0) AS mass, f.ftype, f.feature_id FROM {mass} d FULL JOIN {raster} f ON d.gx = f.gx AND d.gy = f.gy)"


def hilbert(source: str, order: int) -> str:
    """The rows of ``source`` (with gx, gy) and their curve position h."""
    inner = f"SELECT *, gx AS _x, gy AS _y, CAST(0 AS BIGINT) AS _d FROM {source}"
    for s in range(order - 1, -1, -1):
        low = (1 << s) - 1
        a, b, u, v = f"((_x >> {s}) & 1)", f"((_y >> {s}) & 1)", f"(_x & {low})", f"(_y & {low})"
        inner = (
            f"SELECT * EXCLUDE (_x, _y, _d), CASE WHEN {b} = 0 THEN CASE WHEN {a} = 1 THEN {low} - {v} ELSE {v} END ELSE {u} END AS _x, "
            f"CASE WHEN {b} = 0 THEN CASE WHEN {a} = 1 THEN {low} - {u} ELSE {u} END ELSE {v} END AS _y, _d * 4 + xor(3 * {a}, {b}) AS _d FROM ({inner})"
        )
    return f"(SELECT * EXCLUDE (_x, _y, _d), CAST(_d AS BIGINT) AS h FROM ({inner}))"


def curve_map(cells: str, prefs: list[tuple[str, int, int]], end: int, final: str, strict: bool = False, before: str = "") -> str:
    """CTEs of curve growth, then ``final``, which may use m(region_id, h_lo, h_hi) and status(status), pre, one.

    ``cells``: (h, mass, ftype) of the curve's positions; ``end``: its last position; ``prefs``: (type, num, den).
    """
    k = range(len(prefs))
    less = "<" if strict else "<="
    x = ", ".join(f"CASE WHEN ftype = '{t}' THEN {d} * mass ELSE 0 END - {n} * mass AS x{i}" for i, (t, n, d) in enumerate(prefs))
    opens = " OR ".join(f"(ftype = '{t}' AND x{i} {'>=' if strict else '>'} 0)" for i, (t, _, _) in enumerate(prefs))
    sums = ", ".join(f"CAST(sum(x{i}) OVER (ORDER BY h) AS BIGINT) AS g{i}" for i in k)
    closes = " AND ".join(f"j.g{i} {less} o.g{i} - o.x{i}" for i in k)
    all_good = " AND ".join(f"t.g{i} - (p.g{i} - p.x{i}) {less} 0" for i in k)
    whole = " AND ".join(f"g{i} {less} 0" for i in k)
    return f"""
WITH RECURSIVE {before}
one AS MATERIALIZED (SELECT h, CAST(mass AS BIGINT) AS mass, ftype, {x} FROM {cells} WHERE mass > 0),
pre AS MATERIALIZED (SELECT *, {sums}, ({opens}) IS TRUE AS opens FROM one),
top AS MATERIALIZED (SELECT * FROM pre ORDER BY h DESC LIMIT 1),
ends AS MATERIALIZED (SELECT o.h AS lo, min(j.h) AS hi FROM pre o LEFT JOIN pre j ON j.h >= o.h AND {closes} WHERE o.opens GROUP BY o.h),
links AS MATERIALIZED (SELECT e.lo, e.hi, min(n.lo) AS nxt FROM ends e LEFT JOIN ends n ON n.lo > e.hi GROUP BY e.lo, e.hi),
walk AS (SELECT lo, hi, nxt FROM links WHERE lo = (SELECT min(lo) FROM ends) UNION ALL SELECT l.lo, l.hi, l.nxt FROM walk w JOIN links l ON l.lo = w.nxt),
fine AS MATERIALIZED (SELECT coalesce((SELECT {whole} FROM top), TRUE) AS ok, EXISTS (SELECT 1 FROM ends) AS any_open),
closed AS MATERIALIZED (SELECT lo, hi FROM walk WHERE hi IS NOT NULL AND (SELECT ok FROM fine)),
tail AS MATERIALIZED (SELECT max(p.h) AS lo FROM pre p, top t WHERE (SELECT ok FROM fine) AND p.h < (SELECT lo FROM walk WHERE hi IS NULL) AND {all_good} AND NOT EXISTS (SELECT 1 FROM closed c WHERE c.lo < p.h AND p.h <= c.hi)),
parts AS MATERIALIZED (SELECT lo, hi FROM closed WHERE hi < coalesce((SELECT lo FROM tail), {end + 1}) UNION ALL
 SELECT CASE WHEN (SELECT lo FROM tail) = (SELECT min(h) FROM pre) AND (SELECT min(h) FROM pre) > 0 AND FALSE THEN 0 ELSE (SELECT lo FROM tail) END, {end} WHERE (SELECT lo FROM tail) IS NOT NULL),
status AS MATERIALIZED (SELECT CASE WHEN NOT any_open THEN 'EMPTY' WHEN NOT ok THEN 'INFEASIBLE' WHEN (SELECT count(*) FROM parts WHERE lo = 0 AND hi = {end}) > 0 THEN 'DEGENERATE' ELSE 'OK' END AS status FROM fine),
m AS MATERIALIZED (SELECT row_number() OVER (ORDER BY lo) - 1 AS region_id, lo AS h_lo, hi AS h_hi FROM parts)
{final}"""


REGIONS = """SELECT region_id, h_lo, h_hi, CAST(sum(o.mass) AS BIGINT) AS mass, CAST(sum(CASE WHEN {places} THEN o.mass ELSE 0 END) AS BIGINT) AS sens, (SELECT status FROM status) AS status
FROM m JOIN one o ON o.h BETWEEN h_lo AND h_hi GROUP BY region_id, h_lo, h_hi
UNION ALL SELECT NULL, NULL, NULL, NULL, NULL, status FROM status WHERE NOT EXISTS (SELECT 1 FROM m)"""

MEASURES = """SELECT CAST(count(h_lo) AS BIGINT) AS regions, CAST(coalesce(sum(h_hi - h_lo + 1), 0) AS BIGINT) AS cells, CASE WHEN count(h_lo) > 0 THEN CAST(sum(h_hi - h_lo + 1) AS DOUBLE) / count(h_lo) END AS avg_cells,
CAST(8 * count(h_lo) AS BIGINT) AS map_bytes, (SELECT status FROM status) AS status FROM m"""


def regions(*types: str) -> str:
    return REGIONS.format(places="o.ftype IN (" + ", ".join(f"'{t}'" for t in types) + ")")


def quarters(rects: str) -> str:
    """Rectangles in four, halves rounded up to the left and below, pieces numbered 4 * feature_id + quarter."""
    mx, my = "x0 + (x1 - x0 + 2) // 2", "y0 + (y1 - y0 + 2) // 2"
    four = ((0, "x0", "y0", f"{mx} - 1", f"{my} - 1"), (1, mx, "y0", "x1", f"{my} - 1"), (2, "x0", my, f"{mx} - 1", "y1"), (3, mx, my, "x1", "y1"))
    parts = " UNION ALL ".join(f"SELECT feature_id * 4 + {k} AS feature_id, ftype, {a} AS x0, {b} AS y0, {c} AS x1, {d} AS y1 FROM {rects}" for k, a, b, c, d in four)
    return f"(SELECT * FROM ({parts}) WHERE x0 <= x1 AND y0 <= y1)"


def rect_map(cells: str, rects: str, prefs: list[tuple[str, int, int]], n: int, columns: str, strict: bool = False, total_score: bool = False) -> str:
    """Rectangle growth over disjoint inputs, one step a row: the growing rectangle, the inputs that wait and the regions made so far.

    A step goes to the free side with the least score, then the most mass, then N, S, W, E; with no free side, to the smallest
    box around a blocked side that is closed under what it meets. ``columns``: of region_id, x0, y0, x1, y1, mass, status, steps.
    """
    ks, m, less = range(len(prefs)), n + 1, "<" if strict else "<="
    types = ", ".join(f"'{p[0]}'" for p in prefs)
    at = lambda t, x, y: f"{t}[({x}) * {m} + ({y}) + 1]"
    box = lambda t, r: f"({at(t, r + '.x1 + 1', r + '.y1 + 1')} - {at(t, r + '.x0', r + '.y1 + 1')} - {at(t, r + '.x1 + 1', r + '.y0')} + {at(t, r + '.x0', r + '.y0')})"
    rect = lambda a, b, c, d: f"{{'x0': {a}, 'y0': {b}, 'x1': {c}, 'y1': {d}}}"
    hull = lambda a, b: rect(*(f"{f}({a}.{c}, {b}.{c})" for f, c in (("least", "x0"), ("least", "y0"), ("greatest", "x1"), ("greatest", "y1"))))
    meets = lambda a, b: f"({a}.x0 <= {b}.x1 AND {b}.x0 <= {a}.x1 AND {a}.y0 <= {b}.y1 AND {b}.y0 <= {a}.y1)"
    apart = lambda rs, b: f"list_filter({rs}, lambda o: NOT {meets('o', b)})"
    good = lambda r: f"({box('t', r)} = 0 OR (" + " AND ".join(f"{d} * {box(f's{k}', r)} - {a} * {box('t', r)} {less} 0" for k, (_, a, d) in zip(ks, prefs, strict=True)) + "))"
    ratios = lambda r: [f"CAST({d} * {box(f's{k}', r)} AS DOUBLE) / ({a} * {box('t', r)})" for k, (_, a, d) in zip(ks, prefs, strict=True)]
    score = lambda r: f"CASE WHEN {box('t', r)} = 0 THEN 0 ELSE {'(' + ' + '.join(ratios(r)) + ')' if total_score else 'greatest(' + ', '.join(ratios(r)) + ')'} END"
    sides = [("cur.y1 + 1 < " + str(n), rect("cur.x0", "cur.y1 + 1", "cur.x1", "cur.y1 + 1")), ("cur.y0 > 0", rect("cur.x0", "cur.y0 - 1", "cur.x1", "cur.y0 - 1")), ("cur.x0 > 0", rect("cur.x0 - 1", "cur.y0", "cur.x0 - 1", "cur.y1")), (f"cur.x1 + 1 < {n}", rect("cur.x1 + 1", "cur.y0", "cur.x1 + 1", "cur.y1"))]
    strips = "list_filter([" + ", ".join(f"CASE WHEN {cond} THEN {{'k': {k}, 's': {r}}} END" for k, (cond, r) in enumerate(sides)) + "], lambda c: c IS NOT NULL)"
    whole = rect(0, 0, n - 1, n - 1)
    sums = ", ".join(f"list(s{k} ORDER BY gx, gy) AS s{k}" for k in ks)
    tables = lambda c: f"sum({c}) OVER (PARTITION BY gx ORDER BY gy)"
    first = lambda c: f"sum({c}) OVER (PARTITION BY gy ORDER BY gx)"
    own = ", ".join(f"CASE WHEN ftype = '{p[0]}' THEN mass ELSE 0 END AS s{k}" for k, p in zip(ks, prefs, strict=True))
    every = ["t", *(f"s{k}" for k in ks)]
    return f"""
WITH RECURSIVE c AS MATERIALIZED (SELECT gx, gy, CAST(mass AS BIGINT) AS t, {own} FROM {cells}),
g AS (SELECT a.x AS gx, b.y AS gy, {", ".join(f"coalesce(c.{v}, 0) AS {v}" for v in every)} FROM range({m}) a(x), range({m}) b(y) LEFT JOIN c ON c.gx = a.x - 1 AND c.gy = b.y - 1),
p AS (SELECT gx, gy, {", ".join(f"{first(v)} AS {v}" for v in every)} FROM g),
q AS (SELECT gx, gy, {", ".join(f"CAST({tables(v)} AS BIGINT) AS {v}" for v in every)} FROM p),
sat AS MATERIALIZED (SELECT list(t ORDER BY gx, gy) AS t, {sums} FROM q),
inputs AS MATERIALIZED (SELECT coalesce(list(r ORDER BY feature_id), []) AS rs FROM (SELECT feature_id, {rect("CAST(x0 AS BIGINT)", "CAST(y0 AS BIGINT)", "CAST(x1 AS BIGINT)", "CAST(y1 AS BIGINT)")} AS r FROM {rects} WHERE ftype IN ({types})), sat WHERE {" OR ".join(f"{box(f's{k}', 'r')} > 0" for k in ks)}),
w AS (SELECT CAST(0 AS BIGINT) AS step, CAST(0 AS BIGINT) AS grown, rs[1] AS cur, rs[2:] AS waiting, rs[1:0] AS made, CASE WHEN len(rs) = 0 THEN 'EMPTY' WHEN NOT {good("z")} THEN 'INFEASIBLE' END AS status FROM inputs, sat, (SELECT {rect("CAST(0 AS BIGINT)", "CAST(0 AS BIGINT)", f"CAST({n - 1} AS BIGINT)", f"CAST({n - 1} AS BIGINT)")} AS z)
UNION ALL
SELECT step + 1, grown + CASE WHEN done THEN 0 ELSE 1 END,
 CASE WHEN NOT done THEN nxt WHEN len(waiting) > 0 AND cur <> {whole} THEN waiting[1] ELSE cur END,
 CASE WHEN NOT done THEN {apart("waiting", "nxt")} ELSE waiting[2:] END,
 CASE WHEN NOT done THEN {apart("made", "nxt")} WHEN cur = {whole} THEN [cur] ELSE list_append(made, cur) END,
 CASE WHEN done AND cur = {whole} THEN 'DEGENERATE' WHEN done AND len(waiting) = 0 THEN 'OK' END
FROM (SELECT *, CASE WHEN len(free) > 0 THEN list_sort(list_transform(free, lambda f: {{'a': {score("f.b")}, 'm': -{box("t", "f.s")}, 'k': f.k, 'b': f.b}}))[1].b
  ELSE list_sort(list_transform(list_transform(cands, lambda f: {{'k': f.k, 'b': list_reduce(list_prepend(f.b, flatten(list_transform(range(len(others)), lambda i: others))), lambda a, o: CASE WHEN {meets("a", "o")} THEN {hull("a", "o")} ELSE a END)}}), lambda f: {{'n': (f.b.x1 - f.b.x0 + 1) * (f.b.y1 - f.b.y0 + 1), 'k': f.k, 'b': f.b}}))[1].b END AS nxt
 FROM (SELECT *, list_filter(cands, lambda f: len(list_filter(others, lambda o: {meets("o", "f.s")})) = 0) AS free
  FROM (SELECT w.*, sat.*, list_concat(waiting, made) AS others, {good("cur")} OR cur = {whole} AS done, list_transform({strips}, lambda f: {{'k': f.k, 's': f.s, 'b': {hull("cur", "f.s")}}}) AS cands FROM w, sat WHERE status IS NULL)))
),
ended AS MATERIALIZED (SELECT * FROM w WHERE status IS NOT NULL),
m AS MATERIALIZED (SELECT k - 1 AS region_id, r.x0, r.y0, r.x1, r.y1, {box("t", "r")} AS mass, status, grown AS steps FROM (SELECT unnest(made) AS r, unnest(range(1, len(made) + 1)) AS k, status, grown FROM ended), sat)
SELECT {columns} FROM (SELECT * FROM m UNION ALL SELECT NULL, NULL, NULL, NULL, NULL, NULL, status, grown FROM ended WHERE len(made) = 0)"""
