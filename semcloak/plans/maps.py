"""Registered queries: map generators, enforcement, baselines, measures, countermeasures."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import functions as F

from semcloak import audit as au
from semcloak import baselines as bl
from semcloak import density as dn
from semcloak import enforce as en
from semcloak import features as ft
from semcloak import generate as gn
from semcloak import grid as gr
from semcloak import measures as ms
from semcloak import profiles as pf
from semcloak.curve import hilbert_cell
from semcloak.plans import inputs as ip
from semcloak.plans import sqltext as sq
from semcloak.plans.catalog import query
from semcloak.plans.model import CELLS, EV, LARGE, ONE, PERSONAL, SHAPES, SIGS, SLOT, TYPED, blocks, large_places, one_cells, personal, shapes, slot, typed_cells

N, PITCH, PLACE = ip.N, ip.PITCH, ip.PLACE
END = N * N - 1
TENTH = [(PLACE, 1, 10)]
ONE_H = sq.hilbert(ONE, 6)
TYPED_H = sq.hilbert(CELLS, 6)


def one_map(spark, d, kind="events", count=12, prefs=TENTH, n=N, pitch=PITCH, size=4, salt=0, **options):
    c = ip.cells(spark, d, kind, count, n, pitch, size, salt)
    return gn.curve_growth(c, ip.prefs(spark, *prefs), n, **options)


def told(maps, *types):
    """The columns that oracles compare: sens summed over the types."""
    total = F.lit(0).cast("long")
    for t in types:
        total = total + F.coalesce(F.col("sens")[t], F.lit(0).cast("long"))
    return maps.select("region_id", "h_lo", "h_hi", "mass", F.when(F.col("mass").isNotNull(), total).alias("sens"), "status")


def one_sql(kind="events", count=12, prefs=TENTH, n=N, pitch=PITCH, size="4", salt=0, final=None, **options):
    mass = {"events": sq.density(sq.events(n)), "lineitem": sq.density(sq.lineitem(n)), "uniform": sq.uniform(n), "attraction": sq.attraction(n, 8 if n == 64 else max(2, n // 25), str(salt))}[kind]
    order = max(1, (n - 1).bit_length())
    c = sq.hilbert(sq.cells(mass, sq.raster(sq.features(n, pitch, count, size, salt, PLACE))), order)
    return sq.curve_map(c, prefs, (1 << (2 * order)) - 1, final or sq.regions(*[p[0] for p in prefs]), **options)


@query("cg_events", one_sql())
def cg_events(spark, d):
    return told(one_map(spark, d), PLACE)


@query("cg_lineitem", one_sql("lineitem"))
def cg_lineitem(spark, d):
    return told(one_map(spark, d, "lineitem", wrap=True), PLACE)


@query("cg_uniform", one_sql("uniform", 8, [(PLACE, 1, 20)]))
def cg_uniform(spark, d):
    return told(one_map(spark, d, "uniform", 8, [(PLACE, 1, 20)]), PLACE)


@query("cg_attraction", one_sql("attraction"))
def cg_attraction(spark, d):
    return told(one_map(spark, d, "attraction"), PLACE)


@query("cg_strict", one_sql("uniform", strict=True))
def cg_strict(spark, d):
    return told(one_map(spark, d, "uniform", strict=True), PLACE)


SINGLE = f"SELECT h_lo, h_hi, (SELECT status FROM status) AS status FROM m UNION ALL SELECT h, h, 'SINGLE' FROM range({END + 1}) t(h) WHERE NOT EXISTS (SELECT 1 FROM m WHERE t.h BETWEEN h_lo AND h_hi)"


@query("cg_singletons", one_sql(final=SINGLE))
def cg_singletons(spark, d):
    return one_map(spark, d, emit_singletons=True).select("h_lo", "h_hi", "status")


MULTI = [("PROMO", 1, 5), ("SMALL", 1, 10), ("STANDARD", 1, 20)]


@query("cg_multi_type", sq.curve_map(TYPED_H, MULTI, END, sq.regions(*[m[0] for m in MULTI])))
def cg_multi(spark, d):
    return told(gn.curve_growth(typed_cells(spark, d), ip.prefs(spark, *MULTI), N), *[m[0] for m in MULTI])


def irregular(spark, d):
    return ft.cell_table(dn.uniform_density(spark, N), shapes(spark, d).where("gx + 2 * gy < 70"))


IRREGULAR = sq.hilbert(sq.cells(sq.uniform(N), f"(SELECT gx, gy, feature_id, '{PLACE}' AS ftype FROM {SHAPES} WHERE gx + 2 * gy < 70)"), 6)


@query("cg_irregular", sq.curve_map(IRREGULAR, [(PLACE, 3, 10)], END, sq.regions(PLACE)))
def cg_irregular(spark, d):
    return told(gn.curve_growth(irregular(spark, d), ip.prefs(spark, (PLACE, 3, 10)), N), PLACE)


@query("cg_padded", one_sql("events", 8, n=48))
def cg_padded(spark, d):
    return told(one_map(spark, d, n=48, count=8), PLACE)


def slot_sql(s: str, final: str) -> str:
    mass = f"(SELECT gx, gy, mass FROM {sq.density(SLOT, 'slot, ')} WHERE slot = '{s}')"
    return sq.curve_map(sq.hilbert(sq.cells(mass, sq.raster(sq.features(N, PITCH, 8, one_type=PLACE))), 6), TENTH, END, final)


def slot_map(spark, d, s):
    mass = dn.slot_density(ip.movers(spark, d), slot()).where(F.col("slot") == s).drop("slot")
    c = ft.cell_table(mass, ft.rasterise(ip.places(spark, d, 8)))
    return c, gn.curve_growth(c, ip.prefs(spark, *TENTH), N)


PER_SLOT = " UNION ALL ".join(f"SELECT '{s}' AS slot, * FROM ({slot_sql(s, sq.regions(PLACE))})" for s in ("day", "night"))


@query("cg_per_slot", PER_SLOT)
@query("k4_slot_maps", PER_SLOT)
@query("w18_maps", PER_SLOT)
def cg_per_slot(spark, d):
    return told(slot_map(spark, d, "day")[1], PLACE).withColumn("slot", F.lit("day")).unionByName(told(slot_map(spark, d, "night")[1], PLACE).withColumn("slot", F.lit("night")))


# personal profiles: one prefix table, bounds per signature
KINDS = ["ECONOMY", "LARGE", "MEDIUM", "PROMO", "SMALL", "STANDARD"]
_S = ", ".join(f"CAST(sum(CASE WHEN ftype = '{t}' THEN mass ELSE 0 END) OVER w AS BIGINT) AS s{i}" for i, t in enumerate(KINDS))
_B = ", ".join(f"max(num) FILTER (WHERE ftype = '{t}') AS n{i}" for i, t in enumerate(KINDS))
_CLOSE = " AND ".join(f"(b.n{i} IS NULL OR 100 * (j.s{i} - (o.s{i} - CASE WHEN o.ftype = '{t}' THEN o.mass ELSE 0 END)) <= b.n{i} * (j.m - o.m + o.mass))" for i, t in enumerate(KINDS))
_OPEN = " OR ".join(f"(o.ftype = '{t}' AND b.n{i} IS NOT NULL)" for i, t in enumerate(KINDS))
_WHOLE = " AND ".join(f"(b.n{i} IS NULL OR 100 * t.s{i} <= b.n{i} * t.m)" for i in range(6))
_BACK = " AND ".join(f"(b.n{i} IS NULL OR 100 * (t.s{i} - (p.s{i} - CASE WHEN p.ftype = '{k}' THEN p.mass ELSE 0 END)) <= b.n{i} * (t.m - p.m + p.mass))" for i, k in enumerate(KINDS))
PERSONAL_MAPS = f"""
WITH RECURSIVE one AS MATERIALIZED (SELECT h, mass, ftype, CAST(sum(mass) OVER w AS BIGINT) AS m, {_S} FROM {TYPED_H} WHERE mass > 0 WINDOW w AS (ORDER BY h)),
b AS MATERIALIZED (SELECT profile_sig, {_B} FROM (SELECT DISTINCT profile_sig, ftype, num FROM {PERSONAL} JOIN {SIGS} USING (profile_id)) GROUP BY 1),
top AS MATERIALIZED (SELECT * FROM one ORDER BY h DESC LIMIT 1),
fine AS MATERIALIZED (SELECT profile_sig, {_WHOLE} AS ok FROM b, top t),
ends AS MATERIALIZED (SELECT b.profile_sig AS sig, o.h AS lo, min(j.h) AS hi FROM b JOIN one o ON ({_OPEN}) LEFT JOIN one j ON j.h >= o.h AND {_CLOSE} GROUP BY 1, 2),
links AS MATERIALIZED (SELECT e.sig, e.lo, e.hi, (SELECT min(n.lo) FROM ends n WHERE n.sig = e.sig AND n.lo > e.hi) AS nxt FROM ends e),
walk AS (SELECT sig, lo, hi, nxt FROM links WHERE (sig, lo) IN (SELECT (sig, min(lo)) FROM ends GROUP BY sig) UNION ALL SELECT l.sig, l.lo, l.hi, l.nxt FROM walk w JOIN links l ON l.sig = w.sig AND l.lo = w.nxt),
closed AS MATERIALIZED (SELECT w.sig, lo, hi FROM walk w JOIN fine ON profile_sig = w.sig WHERE hi IS NOT NULL AND ok),
tail AS MATERIALIZED (SELECT w.sig, max(p.h) AS lo FROM walk w JOIN fine f ON f.profile_sig = w.sig AND f.ok JOIN b ON b.profile_sig = w.sig JOIN one p ON p.h < w.lo CROSS JOIN top t
  WHERE w.hi IS NULL AND {_BACK} AND NOT EXISTS (SELECT 1 FROM closed c WHERE c.sig = w.sig AND c.lo < p.h AND p.h <= c.hi) GROUP BY 1),
parts AS MATERIALIZED (SELECT c.sig, c.lo, c.hi FROM closed c LEFT JOIN tail t USING (sig) WHERE c.hi < coalesce(t.lo, {END + 1}) UNION ALL SELECT sig, lo, {END} FROM tail),
status AS MATERIALIZED (SELECT profile_sig, CASE WHEN NOT EXISTS (SELECT 1 FROM ends WHERE sig = profile_sig) THEN 'EMPTY' WHEN NOT ok THEN 'INFEASIBLE' WHEN EXISTS (SELECT 1 FROM parts p WHERE p.sig = profile_sig AND lo = 0 AND hi = {END}) THEN 'DEGENERATE' ELSE 'OK' END AS status FROM fine),
maps AS MATERIALIZED (SELECT sig AS profile_sig, row_number() OVER (PARTITION BY sig ORDER BY lo) - 1 AS region_id, lo AS h_lo, hi AS h_hi FROM parts)
"""


def personal_maps(spark, d):
    sigs = pf.profile_signature(personal(spark, d))
    return sigs, gn.curve_growth(typed_cells(spark, d), pf.signature_prefs(sigs), N)


BUILT = PERSONAL_MAPS + "SELECT profile_sig, region_id, h_lo, h_hi, status FROM maps JOIN status USING (profile_sig) UNION ALL SELECT profile_sig, NULL, NULL, NULL, status FROM status WHERE profile_sig NOT IN (SELECT profile_sig FROM maps)"


@query("cg_personal_profiles", BUILT)
@query("e3_maps_curve", BUILT)
def cg_personal(spark, d):
    return personal_maps(spark, d)[1].select("profile_sig", "region_id", "h_lo", "h_hi", "status")


# ---------------------------------------------------------------- rectangles


def rect_map(spark, d, kind="events", count=12, prefs=TENTH, n=N, pitch=PITCH, size=4, salt=0, depth=0, **options):
    c, r = ip.cells(spark, d, kind, count, n, pitch, size, salt), ip.places(spark, d, count, n, pitch, size, salt)
    return gn.quadrant_growth(c, r, ip.prefs(spark, *prefs), n, depth, **options)


RECT_COLS = ("region_id", "x0", "y0", "x1", "y1", "mass", "status")


def sparse_sql(rects: str) -> str:
    """Lone rectangles grow one strip at a time to the best side; under uniform density the mass of a rectangle is its area."""
    area = "((x1 - x0 + 1) * (y1 - y0 + 1))"
    return f"""
WITH RECURSIVE r AS MATERIALIZED (SELECT *, {area} AS s FROM {rects}),
g AS (SELECT feature_id, s, x0, y0, x1, y1, 5 * s <= {area} AS done FROM r
 UNION ALL
 SELECT feature_id, s, x0, y0, x1, y1, 5 * s <= {area} FROM (
  SELECT *, row_number() OVER (PARTITION BY feature_id ORDER BY {area} DESC, k) AS pick FROM (
   SELECT g.feature_id, g.s, v.k, g.x0 - CASE WHEN v.k = 3 THEN 1 ELSE 0 END AS x0, g.y0 - CASE WHEN v.k = 2 THEN 1 ELSE 0 END AS y0, g.x1 + CASE WHEN v.k = 4 THEN 1 ELSE 0 END AS x1, g.y1 + CASE WHEN v.k = 1 THEN 1 ELSE 0 END AS y1
   FROM g, (VALUES (1), (2), (3), (4)) v(k) WHERE NOT g.done) WHERE x0 >= 0 AND y0 >= 0 AND x1 < {N} AND y1 < {N}) WHERE pick = 1)
SELECT row_number() OVER (ORDER BY feature_id) - 1 AS region_id, x0, y0, x1, y1, {area} AS mass, 'OK' AS status FROM g WHERE done"""


@query("rg_sparse", sparse_sql(sq.features(N, 32, 4, one_type=PLACE)))
def rg_sparse(spark, d):
    return rect_map(spark, d, "uniform", 4, [(PLACE, 1, 5)], pitch=32).select(*RECT_COLS)


@query("qg_sparse", sparse_sql("(SELECT feature_id * 4 + 0 AS feature_id, x0, y0, x1, y1 FROM " + sq.features(N, 32, 4, "1", one_type=PLACE) + ")"))
def qg_sparse(spark, d):
    return rect_map(spark, d, "uniform", 4, [(PLACE, 1, 5)], pitch=32, size=1, depth=1).select(*RECT_COLS)


def rect_sql(kind="events", count=12, prefs=TENTH, n=N, pitch=PITCH, size="4", salt=0, depth=0, columns=", ".join(RECT_COLS), one_type=PLACE, **options):
    """The oracle of ``rect_map``."""
    mass = {"events": sq.density(sq.events(n)), "lineitem": sq.density(sq.lineitem(n)), "uniform": sq.uniform(n), "attraction": sq.attraction(n, 8 if n == 64 else max(2, n // 25), str(salt))}[kind]
    places = sq.features(n, pitch, count, size, salt, one_type)
    pieces = places
    for _ in range(depth):
        pieces = sq.quarters(pieces)
    return sq.rect_map(sq.cells(mass, sq.raster(places)), pieces, prefs, n, columns, **options)


STEPPED = ", ".join((*RECT_COLS, "steps"))


@query("rg_events", rect_sql(columns=STEPPED))
def rg_events(spark, d):
    return rect_map(spark, d).select(*RECT_COLS, "steps")


@query("rg_lineitem", rect_sql("lineitem", columns=STEPPED))
def rg_lineitem(spark, d):
    return rect_map(spark, d, "lineitem").select(*RECT_COLS, "steps")


@query("rg_strict", rect_sql("uniform", strict=True))
def rg_strict(spark, d):
    return rect_map(spark, d, "uniform", strict=True).select(*RECT_COLS)


@query("rg_sum_score", rect_sql("events", 15, MULTI, one_type=None, total_score=True))
def rg_sum(spark, d):
    c, r = typed_cells(spark, d), ip.places(spark, d, 15, one_type=None)
    return gn.rect_growth(c, r, ip.prefs(spark, *MULTI), N, score="sum_ratio").select(*RECT_COLS)


@query("rg_multi_type", rect_sql("events", 15, MULTI, one_type=None))
def rg_multi(spark, d):
    return gn.rect_growth(typed_cells(spark, d), ip.places(spark, d, 15, one_type=None), ip.prefs(spark, *MULTI), N).select(*RECT_COLS)


def _boxes(spark, d):
    return ft.bounding_boxes(shapes(spark, d).where("gx + 2 * gy < 70"))


@query("rg_irregular")
def rg_irregular(spark, d):
    return gn.rect_growth(irregular(spark, d), _boxes(spark, d), ip.prefs(spark, (PLACE, 3, 10)), N).select(*RECT_COLS)


@query("rg_bbox_footprint")
def rg_bbox(spark, d):
    return gn.rect_growth(irregular(spark, d), _boxes(spark, d), ip.prefs(spark, (PLACE, 3, 10)), N, footprint="bbox").select(*RECT_COLS)


@query("qg_events", rect_sql(depth=1, columns=STEPPED))
def qg_events(spark, d):
    return rect_map(spark, d, depth=1).select(*RECT_COLS, "steps")


@query("qg_depth2", rect_sql(depth=2))
def qg_depth2(spark, d):
    return rect_map(spark, d, depth=2).select(*RECT_COLS)


@query("rg_components", rect_sql("lineitem", 8, [(PLACE, 1, 5)]))
def rg_components(spark, d):
    return gn.rect_growth_components(ip.cells(spark, d, "lineitem", 8), ip.places(spark, d, 8), [(PLACE, 1, 5)], N)


@query("cg_blocks", one_sql(final="SELECT h_lo, h_hi FROM m"))
def cg_blocks(spark, d):
    return gn.curve_growth_blocks(ip.with_h(one_cells(spark, d)).select("h", "mass", "ftype"), TENTH, 256, size=N * N).select("h_lo", "h_hi")


#: (kind, places, bound, side): with regions, without a solution, nothing to cover, a tail of cells without mass, the whole curve.
BLOCK_CASES = (("lineitem", 12, TENTH, N), ("events", 15, [(PLACE, 1, 20)], N), ("events", 12, [("other", 1, 10)], N), ("events", 8, TENTH, 48), ("events", 12, [(PLACE, 3, 50)], N))
_BLOCK_STATUS = "SELECT h_lo, h_hi, (SELECT status FROM status) AS status FROM m UNION ALL SELECT NULL, NULL, status FROM status WHERE NOT EXISTS (SELECT 1 FROM m)"


@query("cg_blocks_cases", " UNION ALL ".join(f"SELECT {k} AS run, * FROM ({one_sql(kind, count, prefs, n=n, final=_BLOCK_STATUS)})" for k, (kind, count, prefs, n) in enumerate(BLOCK_CASES)))
def cg_blocks_cases(spark, d):
    """Block-parallel growth with its status: feasible, infeasible, empty, padded and near-degenerate curves."""
    runs = [gn.curve_growth_blocks(ip.with_h(ip.cells(spark, d, kind, count, n), n).select("h", "mass", "ftype"), prefs, 300, size=N * N).withColumn("run", F.lit(k)) for k, (kind, count, prefs, n) in enumerate(BLOCK_CASES)]
    return reduce(lambda a, b: a.unionByName(b), runs)


# other orders of the cells: bits interleaved, those of gx at even places as is usual, and row after row
_ORDERS = {"zorder": " + ".join(f"((gx >> {k}) & 1) * {1 << 2 * k} + ((gy >> {k}) & 1) * {2 << 2 * k}" for k in range(6)), "rowmajor": f"gy * {N} + gx"}

for _name in ("zorder", "rowmajor"):

    def _other(spark, d, curve=_name):
        return told(one_map(spark, d, curve=curve), PLACE)

    query(f"cg_{_name}", sq.curve_map(f"(SELECT *, CAST({_ORDERS[_name]} AS BIGINT) AS h FROM {ONE})", TENTH, END, sq.regions(PLACE)))(_other)


# ---------------------------------------------------------------- profiles and enforcement


@query("e1_profiles", f"SELECT profile_id, ftype, num, den FROM {PERSONAL}")
def e1(spark, d):
    return pf.validate(personal(spark, d))


@query("e2_signatures", f"SELECT profile_id, profile_sig FROM {SIGS}")
def e2(spark, d):
    return pf.profile_signature(personal(spark, d))


@query("e4_rebuild", f"SELECT DISTINCT profile_sig, CAST(2 AS INT) AS grid_version FROM {SIGS} WHERE profile_id % 3 = 0 EXCEPT SELECT profile_sig, 2 FROM {SIGS} WHERE profile_id < 60")
def e4(spark, d):
    s = pf.profile_signature(personal(spark, d))
    built = s.where("profile_id < 60").select("profile_sig", F.lit(2).alias("grid_version")).distinct().unionByName(s.select("profile_sig", F.lit(1).alias("grid_version")).distinct())
    return pf.maps_to_rebuild(s.where("profile_id % 3 = 0").withColumn("grid_version", F.lit(2)), built)


def positions_h(spark, d, sigs):
    return ip.with_h(en.attach_signature(ip.requests(spark, d), sigs).select("request_id", "user_id", "profile_sig", "gx", "gy"))


ENFORCED = PERSONAL_MAPS + f"SELECT o.request_id, CASE WHEN m.region_id IS NULL THEN 'exact' ELSE 'region' END AS kind, m.region_id, CASE WHEN m.region_id IS NULL THEN gx END AS out_gx, CASE WHEN m.region_id IS NULL THEN gy END AS out_gy FROM {sq.hilbert(sq.orders(N), 6)} o LEFT JOIN {SIGS} s ON s.profile_id = o.user_id LEFT JOIN maps m ON m.profile_sig = s.profile_sig AND o.h BETWEEN m.h_lo AND m.h_hi"


def enforced(spark, d, strategy="bucket"):
    sigs, maps = personal_maps(spark, d)
    return en.enforce_curve(positions_h(spark, d, sigs), maps, strategy)


@query("e5_enforce_orders", ENFORCED)
@query("w17", ENFORCED)
def e5(spark, d):
    return enforced(spark, d).select("request_id", "kind", "region_id", "out_gx", "out_gy")


@query("e5_enforce_asof", ENFORCED)
def e5_asof(spark, d):
    return enforced(spark, d, "asof").select("request_id", "kind", "region_id", "out_gx", "out_gy")


@query("c14_cloaked_share", f"SELECT count(*) AS n, CAST(sum((kind = 'region')::INT) AS BIGINT) AS cloaked FROM ({ENFORCED})")
def c14(spark, d):
    return ms.cloaked_share(enforced(spark, d))


FIXED_RECTS = "(VALUES ('p', 0, 3, 3, 20, 20), ('p', 1, 21, 0, 63, 9), ('p', 2, 40, 40, 41, 62)) r(profile_sig, region_id, x0, y0, x1, y1)"


@query("e6_enforce_rect_fixture", f"SELECT o.request_id, CASE WHEN r.region_id IS NULL THEN 'exact' ELSE 'region' END AS kind, CAST(r.region_id AS BIGINT) AS region_id FROM {sq.orders(N)} o LEFT JOIN {FIXED_RECTS} ON gx BETWEEN x0 AND x1 AND gy BETWEEN y0 AND y1")
def e6(spark, d):
    maps = spark.createDataFrame([("p", 0, 3, 3, 20, 20), ("p", 1, 21, 0, 63, 9), ("p", 2, 40, 40, 41, 62)], "profile_sig string, region_id long, x0 long, y0 long, x1 long, y1 long")
    return en.enforce_rect(ip.requests(spark, d).withColumn("profile_sig", F.lit("p")), maps).select("request_id", "kind", "region_id")


@query("e6_enforce_rect_map", f"SELECT o.request_id, CASE WHEN r.region_id IS NULL THEN 'exact' ELSE 'region' END AS kind, r.region_id FROM {sq.orders(N)} o LEFT JOIN ({rect_sql('lineitem', depth=1)}) r ON gx BETWEEN x0 AND x1 AND gy BETWEEN y0 AND y1")
def e6_map(spark, d):
    """Requests against a grown map of quadrants."""
    return en.enforce_rect(ip.requests(spark, d).withColumn("profile_sig", F.lit("p")), rect_map(spark, d, "lineitem", depth=1)).select("request_id", "kind", "region_id")


@query("e8_position_independence", "SELECT TRUE AS independent, count(*) AS regions FROM (" + one_sql(final="SELECT * FROM m") + ")")
def e8(spark, d):
    maps = one_map(spark, d)
    return maps.agg(F.lit(au.audit_position_independence(maps)).alias("independent"), F.count("region_id").alias("regions"))


@query("m19_disjoint", "SELECT CAST(0 AS BIGINT) AS violations, count(*) AS regions FROM (" + PERSONAL_MAPS + "SELECT * FROM maps)")
def m19(spark, d):
    _, maps = personal_maps(spark, d)
    maps = maps.persist()
    return au.audit_disjoint(maps).agg(F.count("*").alias("violations")).crossJoin(maps.agg(F.count("region_id").alias("regions")))  # one row each


@query("m20_cover", "SELECT CAST(0 AS BIGINT) AS misses, count(*) AS regions FROM (" + PERSONAL_MAPS + "SELECT * FROM maps)")
def m20(spark, d):
    sigs, maps = personal_maps(spark, d)
    maps = maps.persist()
    done = maps.where("status <> 'INFEASIBLE'").select("profile_sig").distinct()
    prefs = pf.signature_prefs(sigs).join(done, "profile_sig", "left_semi")
    return au.audit_cover(maps, ip.with_h(typed_cells(spark, d)), prefs).agg(F.count("*").alias("misses")).crossJoin(maps.agg(F.count("region_id").alias("regions")))  # one row each


# ---------------------------------------------------------------- baselines


@query("b2_block", f"SELECT request_id, gx // 4 AS bx, gy // 4 AS by FROM {sq.orders(N)}")
def b2(spark, d):
    return bl.block_cloak(ip.requests(spark, d), 4).select("request_id", "bx", "by")


_OFF = lambda odd: f"((request_id + 1) * {odd} % 4294967296) * 5 // 4294967296"


@query("b3_jitter", f"SELECT request_id, x0, y0, x0 + 4 AS x1, y0 + 4 AS y1 FROM (SELECT request_id, least({N - 5}, greatest(0, gx - {_OFF(2654435761)})) AS x0, least({N - 5}, greatest(0, gy - {_OFF(2246822519)})) AS y0 FROM {sq.orders(N)})")
def b3(spark, d):
    return bl.jitter_cloak(ip.requests(spark, d), 5, F.col("request_id"), N).select("request_id", "x0", "y0", "x1", "y1")


@query(
    "b4_k_anon",
    f'''WITH p AS (SELECT DISTINCT mover_id, gx, gy FROM {sq.events(N)}), big AS (SELECT level, gx >> level AS bx, gy >> level AS "by", count(DISTINCT mover_id) AS movers FROM p, range(7) l(level) GROUP BY ALL HAVING count(DISTINCT mover_id) >= 10) SELECT gx, gy, CAST(level AS INT) AS level, bx, "by", movers FROM (SELECT c.gx, c.gy, b.*, row_number() OVER (PARTITION BY c.gx, c.gy ORDER BY b.level) AS r FROM (SELECT DISTINCT gx, gy FROM p) c JOIN big b ON b.bx = c.gx >> b.level AND b."by" = c.gy >> b.level) WHERE r = 1''',
)
def b4(spark, d):
    return bl.k_anon_cloak(ip.movers(spark, d).select("mover_id", "gx", "gy"), 10, 6).select("gx", "gy", "level", "bx", "by", "movers").distinct()


@query("b5_k_anon_filter", one_sql(final=f"SELECT m.region_id, count(DISTINCT p.mover_id) AS movers, count(DISTINCT p.mover_id) >= 20 AS anonymous FROM m LEFT JOIN {sq.hilbert(sq.events(N), 6)} p ON p.h BETWEEN h_lo AND h_hi GROUP BY 1"))
def b5(spark, d):
    return bl.k_anon_filter(en.map_cells(one_map(spark, d)), ip.with_h(ip.movers(spark, d)), 20).select("region_id", "movers", "anonymous")


@query("b5_k_anon_grown", one_sql(final=f"SELECT CAST(0 AS BIGINT) AS below, CASE WHEN any_region THEN 0 ELSE (SELECT CAST(sum(h_hi - h_lo + 1) AS BIGINT) FROM m) END AS uncovered, CAST(0 AS BIGINT) AS breaches, any_region FROM (SELECT count(DISTINCT mover_id) >= 20 AS any_region FROM {sq.events(N)})"))
def b5_grown(spark, d):
    """Regions grown to 20 movers: none has fewer, none breaks the bound, and each region of the map lies in one; no region with fewer movers in all."""
    m, p = one_map(spark, d), ip.with_h(ip.movers(spark, d))
    grown = bl.k_anon_grow(m, p, 20, N * N).where("h_lo IS NOT NULL").select("profile_sig", "region_id", "h_lo", "h_hi")
    at = en.map_cells(grown)
    movers = bl.k_anon_filter(at, p, 20).agg(F.count_if(~F.col("anonymous")).alias("below"), (F.count("*") > 0).alias("any_region"))
    missed = en.map_cells(m).join(at.select("h"), "h", "left_anti").agg(F.count("*").alias("uncovered"))
    sums = at.join(ip.with_h(one_cells(spark, d)), "h").groupBy("region_id").agg(F.sum("mass").alias("mass"), F.sum(F.when(F.col("ftype") == PLACE, F.col("mass")).otherwise(0)).alias("sens"))
    return movers.crossJoin(missed).crossJoin(sums.agg(F.count_if(10 * F.col("sens") > F.col("mass")).alias("breaches")))  # one row each


@query("b6_whole_space", f"SELECT CAST(sum(CASE WHEN ftype = '{PLACE}' THEN mass ELSE 0 END) AS BIGINT) AS sens_mass, CAST(sum(mass) AS BIGINT) AS mass FROM {ONE}")
def b6(spark, d):
    return bl.whole_space(one_cells(spark, d), PLACE)


@query("b7_optimal")
def b7(spark, d):
    """Cells of the best interval partition beside those of the greedy walk, on a 32 x 32 grid."""
    import numpy as np

    from semcloak.kernels.curve_growth import optimal_intervals

    c = ip.cells(spark, d, "lineitem", 4, 32)
    packed = gn.PackedCells(c, 32)
    best = optimal_intervals(packed.mass, packed.sens([PLACE]), np.array([1]), np.array([10]))
    return ms.curve_measures(gn.curve_growth(c, ip.prefs(spark, *TENTH), 32)).select("regions", "cells", F.lit(best).alias("optimal_cells"), "status")


LOWER = f"SELECT f.ftype, CAST(ceil(count(*) * 10 / 1.0) AS BIGINT) AS min_cells FROM {TYPED} f JOIN {EV} d USING (gx, gy) GROUP BY 1"


@query("b8_lower_bound", LOWER)
def b8(spark, d):
    prefs = typed_cells(spark, d).select("ftype").where("ftype IS NOT NULL").distinct().select("ftype", F.lit(1).alias("num"), F.lit(10).alias("den"))
    return bl.area_lower_bound(typed_cells(spark, d), prefs)


# ---------------------------------------------------------------- measures


@query("c1_avg_cells_cg", one_sql(final=f"SELECT regions, cells, avg_cells FROM ({sq.MEASURES})"))
def c1(spark, d):
    return ms.curve_measures(one_map(spark, d)).select("regions", "cells", "avg_cells")


@query("c2_regions_cg", one_sql("lineitem", final=f"SELECT regions FROM ({sq.MEASURES})"))
def c2(spark, d):
    return ms.curve_measures(one_map(spark, d, "lineitem")).select("regions")


@query("c4_bytes_cg", one_sql(final=f"SELECT map_bytes FROM ({sq.MEASURES})"))
def c4(spark, d):
    return ms.curve_measures(one_map(spark, d)).select("map_bytes")


_RECT_MEASURES = "CAST(count(x0) AS BIGINT) AS regions, CAST(sum((x1 - x0 + 1) * (y1 - y0 + 1)) AS BIGINT) AS cells, CAST(sum((x1 - x0 + 1) * (y1 - y0 + 1)) AS DOUBLE) / count(x0) AS avg_cells, CAST(16 * count(x0) AS BIGINT) AS map_bytes, max(status) AS status"

for _depth, _name in ((0, "rg"), (1, "qg")):

    def _rect_measures(spark, d, depth=_depth):
        return ms.rect_measures(rect_map(spark, d, depth=depth)).select("regions", "cells", "avg_cells", "map_bytes", "status")

    query(f"c1_c2_c4_{_name}", rect_sql(depth=_depth, columns=_RECT_MEASURES))(_rect_measures)


@query("c6_degeneration_cg", PERSONAL_MAPS + "SELECT status, count(*) AS profiles FROM status GROUP BY 1")
def c6(spark, d):
    return personal_maps(spark, d)[1].select("profile_sig", "status").distinct().groupBy("status").agg(F.count("*").alias("profiles"))


@query("c8_max_residual_cg", one_sql(final=f"SELECT max(CAST(s AS DOUBLE) / g) AS psens FROM (SELECT region_id, sum(CASE WHEN ftype = '{PLACE}' THEN mass ELSE 0 END) AS s, sum(mass) AS g FROM m JOIN one ON h BETWEEN h_lo AND h_hi GROUP BY 1)"))
def c8(spark, d):
    return ms.max_residual(one_map(spark, d)).select("psens")


POSTERIOR = f"SELECT region_id, sens_mass, mass, CASE WHEN mass > 0 THEN CAST(sens_mass AS DOUBLE) / mass ELSE 0.0::DOUBLE END AS psens FROM (SELECT r.region_id, CAST(sum(CASE WHEN c.ftype = 'PROMO' THEN c.mass ELSE 0 END) AS BIGINT) AS sens_mass, CAST(sum(c.mass) AS BIGINT) AS mass FROM (SELECT (gy // 8) * 8 + gx // 8 AS region_id, gx, gy FROM {sq.grid(N)}) r JOIN {CELLS} c USING (gx, gy) GROUP BY 1)"


@query("c10_posterior", POSTERIOR)
def c10(spark, d):
    return ms.posterior(blocks(spark), typed_cells(spark, d), "PROMO")


@query("c11_breach", f"SELECT count(*) AS n, CAST(sum((10 * sens_mass > mass)::INT) AS BIGINT) AS breaches FROM {sq.orders(N)} o JOIN ({POSTERIOR}) p ON p.region_id = (o.gy // 8) * 8 + o.gx // 8")
def c11(spark, d):
    cloaked = bl.block_cloak(ip.requests(spark, d), 8).withColumn("region_id", F.col("by") * 8 + F.col("bx"))
    return ms.breach_rate(cloaked.join(ms.posterior(blocks(spark), typed_cells(spark, d), "PROMO"), "region_id"), 1, 10)


# regions overlap; whoever knows that the one with the smaller id comes first shrinks the others.
_REGIONS = f"(SELECT feature_id AS region, gx, gy FROM {sq.raster(LARGE)})"
OVERLAP = f"SELECT region, view, CAST(sum(coalesce(c.mass, 0)) AS BIGINT) AS mass, CAST(sum(CASE WHEN c.ftype = '{PLACE}' THEN c.mass ELSE 0 END) AS BIGINT) AS sens_mass FROM (SELECT 'alone' AS view, * FROM {_REGIONS} UNION ALL SELECT 'ranked', region, gx, gy FROM (SELECT *, row_number() OVER (PARTITION BY gx, gy ORDER BY region) AS r FROM {_REGIONS}) WHERE r = 1) v LEFT JOIN {ONE} c USING (gx, gy) GROUP BY 1, 2"


@query("c12_overlap", OVERLAP)
@query("w15", OVERLAP)
def c12(spark, d):
    at = ft.rasterise(large_places(spark, d)).select(F.col("feature_id").alias("region"), "gx", "gy")
    views = at.withColumn("view", F.lit("alone")).unionByName(bl.ranked_overlap(at, "region").withColumn("view", F.lit("ranked")))
    cell = one_cells(spark, d).select("gx", "gy", "mass", F.when(F.col("ftype") == PLACE, F.col("mass")).alias("own"))
    total = lambda c: F.sum(F.coalesce(c, F.lit(0).cast("long")))
    return views.join(cell, ["gx", "gy"], "left").groupBy("region", "view").agg(total("mass").alias("mass"), total("own").alias("sens_mass"))


NIGHT = f"(SELECT gx, gy, mass FROM {sq.density(SLOT, 'slot, ')} WHERE slot = 'night')"
MISMATCH = slot_sql("day", f"SELECT m.region_id, CAST(sum(CASE WHEN n.ftype = '{PLACE}' THEN n.mass ELSE 0 END) AS BIGINT) AS sens_mass, CAST(sum(n.mass) AS BIGINT) AS mass FROM m JOIN {sq.hilbert(sq.cells(NIGHT, sq.raster(sq.features(N, PITCH, 8, one_type=PLACE))), 6)} n ON n.h BETWEEN h_lo AND h_hi GROUP BY 1")


@query("c13_slot_mismatch", MISMATCH)
@query("w18", MISMATCH)
def c13(spark, d):
    day = slot_map(spark, d, "day")[1]
    mass = dn.slot_density(ip.movers(spark, d), slot()).where("slot = 'night'").drop("slot")
    night = ft.cell_table(mass, ft.rasterise(ip.places(spark, d, 8)))
    inside = en.map_cells(day).select("region_id", hilbert_cell(F.col("h"), 6).alias("c")).select("region_id", "c.gx", "c.gy")
    return ms.posterior(inside, night, PLACE).select("region_id", "sens_mass", "mass")


LEAK = PERSONAL_MAPS + f", d AS (SELECT DISTINCT o.user_id, m.profile_sig, m.region_id FROM {sq.hilbert(sq.orders(N), 6)} o JOIN {SIGS} s ON s.profile_id = o.user_id JOIN maps m ON m.profile_sig = s.profile_sig AND o.h BETWEEN m.h_lo AND m.h_hi), t AS (SELECT DISTINCT m.profile_sig, m.region_id, ftype FROM maps m JOIN one ON h BETWEEN m.h_lo AND m.h_hi WHERE ftype IS NOT NULL) SELECT d.user_id, n AS n_regions, ftype FROM d JOIN t USING (profile_sig, region_id) JOIN (SELECT user_id, count(*) AS n FROM d GROUP BY 1) k USING (user_id) GROUP BY 1, 2, 3 HAVING count(*) = n"


@query("c15_leak", LEAK)
@query("w19_leak", LEAK)
def c15(spark, d):
    sigs, maps = personal_maps(spark, d)
    out = en.enforce_curve(positions_h(spark, d, sigs), maps)
    at = ip.with_h(typed_cells(spark, d)).where("ftype IS NOT NULL AND mass > 0").select("h", "ftype")
    kinds = en.map_cells(maps).join(at, "h").select("profile_sig", "region_id", "ftype").distinct()
    return ms.profile_leak(out, kinds)


# ---------------------------------------------------------------- countermeasures

SEGMENTS = [("AUTOMOBILE", "PROMO", 1, 10), ("BUILDING", "SMALL", 1, 5), ("FURNITURE", "LARGE", 1, 5), ("HOUSEHOLD", "MEDIUM", 1, 10), ("MACHINERY", "STANDARD", 1, 20)]
_SEG = "(VALUES " + ", ".join(f"('{s}', '{t}', CAST({n} AS BIGINT), CAST({m} AS BIGINT))" for s, t, n, m in SEGMENTS) + ") g(segment, ftype, num, den)"
SYSTEM = f"SELECT c_custkey AS profile_id, ftype, num, den FROM customer JOIN {_SEG} ON segment = c_mktsegment"


@query("k1_system", SYSTEM)
@query("w19", SYSTEM)
def k1(spark, d):
    return pf.system_profiles(gr.table(spark, d, "customer"), spark.createDataFrame(SEGMENTS, "segment string, ftype string, num long, den long"))


GROUPS = [("PROMO", "SERVICE"), ("STANDARD", "SERVICE"), ("SMALL", "SHOP"), ("LARGE", "SHOP")]
_GRP = "(VALUES " + ", ".join(f"('{a}', '{b}')" for a, b in GROUPS) + ") g(ftype, parent)"


@query("k2_generalised", f"SELECT coalesce(parent, c.ftype) AS ftype, CAST(sum(mass) AS BIGINT) AS mass, count(*) AS cells FROM {CELLS} c LEFT JOIN {_GRP} USING (ftype) GROUP BY 1")
def k2(spark, d):
    g = pf.generalise_types(typed_cells(spark, d), spark.createDataFrame(GROUPS, "ftype string, parent string"))
    return g.groupBy("ftype").agg(F.sum("mass").alias("mass"), F.count("*").alias("cells"))


VISITS = f"(SELECT o.user_id AS profile_id, f.ftype, count(*) AS visits FROM {sq.orders(N)} o JOIN {TYPED} f USING (gx, gy) GROUP BY 1, 2)"


@query("k3_adaptive", f"SELECT profile_id, ftype, num, den * CASE WHEN visits >= 1 THEN 2 ELSE 1 END AS den FROM {PERSONAL} LEFT JOIN {VISITS} USING (profile_id, ftype)")
def k3(spark, d):
    at = typed_cells(spark, d).where("ftype IS NOT NULL").select("gx", "gy", "ftype")
    visits = ip.requests(spark, d).join(at, ["gx", "gy"]).groupBy(F.col("user_id").alias("profile_id"), "ftype").agg(F.count("*").alias("visits"))
    return pf.adaptive_profiles(personal(spark, d), visits, 1)


AUDIENCE = f"(SELECT gx, gy, CASE WHEN ftype IN ('LARGE', 'MEDIUM') THEN 0 ELSE mass END AS mass, ftype, feature_id FROM {CELLS})"


@query("k5_audience_map", sq.curve_map(sq.hilbert(AUDIENCE, 6), MULTI, END, sq.regions(*[m[0] for m in MULTI])))
def k5(spark, d):
    c = dn.mask_density(typed_cells(spark, d), ["LARGE", "MEDIUM"])
    return told(gn.curve_growth(c, ip.prefs(spark, *MULTI), N), *[m[0] for m in MULTI])


_WORST = " UNION ALL ".join(f"SELECT r.region_id, sum(CASE WHEN c.ftype = 'PROMO' THEN c.mass ELSE 0 END) AS s, sum(c.mass) AS g FROM (SELECT (gy // 8) * 8 + gx // 8 AS region_id, gx, gy FROM {sq.grid(N)}) r JOIN {c} c USING (gx, gy) GROUP BY 1" for c in (CELLS, AUDIENCE, sq.cells(sq.density(sq.lineitem(N)), TYPED)))


@query("k6_max_posterior", f"SELECT region_id, max(CASE WHEN g > 0 THEN CAST(s AS DOUBLE) / CAST(g AS DOUBLE) ELSE 0 END) AS psens FROM ({_WORST}) GROUP BY 1")
def k6(spark, d):
    views = [typed_cells(spark, d), dn.mask_density(typed_cells(spark, d), ["LARGE", "MEDIUM"]), ip.cells(spark, d, "lineitem", 15, one_type=None)]
    out = None
    for v in views:
        p = ms.posterior(blocks(spark), v, "PROMO").select("region_id", "psens")
        out = p if out is None else out.unionByName(p)
    return out.groupBy("region_id").agg(F.max("psens").alias("psens"))

