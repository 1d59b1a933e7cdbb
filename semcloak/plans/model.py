"""Registered queries: model, densities, places, curve, prefix sums."""

from __future__ import annotations

from pyspark.sql import functions as F

from semcloak import density as dn
from semcloak import features as ft
from semcloak import grid as gr
from semcloak import partition as pt
from semcloak import profiles as pf
from semcloak import sensitivity as se
from semcloak.curve import curve_adjacency, hilbert_cell, hilbert_index
from semcloak.plans import inputs as ip
from semcloak.plans import sqltext as sq
from semcloak.plans.catalog import query

N, PITCH, PLACE = ip.N, ip.PITCH, ip.PLACE
TYPES = ["ECONOMY", "LARGE", "MEDIUM", "PROMO", "SMALL", "STANDARD"]

EV = sq.density(sq.events(N))
LI = sq.density(sq.lineitem(N))
RECTS = sq.features(N, PITCH, 15)
TYPED = sq.raster(RECTS)
CELLS = sq.cells(EV, TYPED)
ONE = sq.cells(EV, sq.raster(sq.features(N, PITCH, 12, one_type=PLACE)))
#: Regions of the model queries: aligned blocks of 8 x 8 cells.
BLOCKS = f"(SELECT (gy // 8) * 8 + gx // 8 AS region_id, gx, gy FROM {sq.grid(N)})"


def typed_cells(spark, d):
    return ip.cells(spark, d, "events", 15, one_type=None)


def one_cells(spark, d):
    return ip.cells(spark, d, "events", 12)


def blocks(spark):
    return gr.all_cells(spark, N).select((F.floor(F.col("gy") / 8) * 8 + F.floor(F.col("gx") / 8)).alias("region_id"), "gx", "gy")


def two_prefs(spark):
    return ip.prefs(spark, ("PROMO", 2, 5), ("SMALL", 1, 10))


@query("m1_mass", f"SELECT r.region_id, CAST(sum(coalesce(d.mass, 0)) AS BIGINT) AS mass, CAST(sum(coalesce(d.mass, 0)) AS DOUBLE) / (SELECT sum(mass) FROM {EV}) AS prob FROM {BLOCKS} r LEFT JOIN {EV} d USING (gx, gy) GROUP BY 1")
def m1(spark, d):
    return dn.normalise(se.region_mass(ip.density(spark, d, "events"), blocks(spark)))


@query("m2_reachable", f"SELECT g.gx, g.gy, coalesce(d.mass, 0) > 0 AS reachable FROM {sq.grid(N)} g LEFT JOIN {EV} d USING (gx, gy)")
def m2(spark, d):
    g = gr.all_cells(spark, N).join(ip.density(spark, d, "events"), ["gx", "gy"], "left")
    return g.select("gx", "gy", se.is_reachable(F.coalesce("mass", F.lit(0))).alias("reachable"))


@query("m3_coverage_cells", f"SELECT ftype, gx, gy FROM {TYPED} WHERE ftype IN ('PROMO', 'SMALL')")
def m3(spark, d):
    return ft.rasterise(ip.places(spark, d, 15, one_type=None)).where(F.col("ftype").isin("PROMO", "SMALL")).select("ftype", "gx", "gy")


@query("m4_sensitive_regions", f"SELECT DISTINCT region_id FROM {BLOCKS} JOIN {TYPED} USING (gx, gy) WHERE ftype IN ('PROMO', 'SMALL')")
def m4(spark, d):
    return se.is_sensitive(blocks(spark), typed_cells(spark, d), two_prefs(spark))


M5 = f"SELECT r.region_id, t.ftype, CAST(sum(CASE WHEN c.ftype = t.ftype THEN c.mass ELSE 0 END) AS BIGINT) AS sens_mass, CAST(sum(coalesce(c.mass, 0)) AS BIGINT) AS mass FROM {BLOCKS} r LEFT JOIN {CELLS} c USING (gx, gy) CROSS JOIN (SELECT DISTINCT ftype FROM {TYPED}) t GROUP BY 1, 2"


@query("m5_sensitivity", f"SELECT *, CASE WHEN mass > 0 THEN CAST(sens_mass AS DOUBLE) / mass ELSE 0.0::DOUBLE END AS psens FROM ({M5})")
def m5(spark, d):
    return se.sensitivity(blocks(spark), typed_cells(spark, d))


@query("m6_full_cover", f"SELECT f.feature_id, CAST(sum(coalesce(d.mass, 0)) AS BIGINT) AS mass, CASE WHEN sum(coalesce(d.mass, 0)) > 0 THEN 1.0::DOUBLE ELSE 0.0::DOUBLE END AS psens FROM {TYPED} f LEFT JOIN {EV} d USING (gx, gy) GROUP BY 1")
def m6(spark, d):
    own = ft.rasterise(ip.places(spark, d, 15, one_type=None))
    s = se.sensitivity(own.select(F.col("feature_id").alias("region_id"), "gx", "gy"), typed_cells(spark, d))
    kind = own.select(F.col("feature_id").alias("region_id"), "ftype").distinct()
    return s.join(kind, ["region_id", "ftype"]).select(F.col("region_id").alias("feature_id"), "mass", "psens")


@query("m8_cell_sensitivity", f"SELECT gx, gy, ftype, CASE WHEN mass > 0 THEN 1.0::DOUBLE ELSE 0.0::DOUBLE END AS psens FROM {CELLS} WHERE ftype IS NOT NULL")
def m8(spark, d):
    c = typed_cells(spark, d).where("ftype IS NOT NULL")
    return c.select("gx", "gy", "ftype", se.psens(F.col("mass"), F.col("mass")).alias("psens"))


@query("m9_satisfies", f"SELECT region_id, ftype, 10 * sens_mass - mass <= 0 AS ok, (10 * sens_mass - mass < 0) OR mass = 0 AS ok_strict FROM ({M5})")
def m9(spark, d):
    s = se.sensitivity(blocks(spark), typed_cells(spark, d))
    ok = lambda strict: se.satisfies(F.col("sens_mass"), F.col("mass"), F.lit(1), F.lit(10), strict)
    return s.select("region_id", "ftype", ok(False).alias("ok"), ok(True).alias("ok_strict"))


PERSONAL = "(SELECT c_custkey AS profile_id, t.ftype, CAST([5, 10, 20][((c_custkey // 63 + t.k) % 3 + 1)::INT] AS BIGINT) AS num, CAST(100 AS BIGINT) AS den FROM customer, (VALUES ('ECONOMY', 0), ('LARGE', 1), ('MEDIUM', 2), ('PROMO', 3), ('SMALL', 4), ('STANDARD', 5)) t(ftype, k) WHERE (((c_custkey % 63 + 1) >> t.k) & 1) = 1)"
SIGS = f"(SELECT profile_id, string_agg(ftype || ':' || num || ':' || den, '|' ORDER BY ftype) AS profile_sig FROM {PERSONAL} GROUP BY 1)"


def personal(spark, d):
    return pf.personal_profiles(gr.table(spark, d, "customer"), TYPES)


@query("m10_profile_map", f"SELECT profile_id, count(*) AS n, string_agg(ftype || '=' || CAST(CAST(num AS DECIMAL(9,6)) / den AS DECIMAL(9,6)), ',' ORDER BY ftype) AS prefs FROM {PERSONAL} GROUP BY 1")
def m10(spark, d):
    m = pf.to_map(personal(spark, d))
    told = F.array_join(F.transform(F.array_sort(F.map_entries("prefs")), lambda e: F.concat(e["key"], F.lit("="), e["value"].cast("string"))), ",")
    return m.select("profile_id", F.size("prefs").cast("long").alias("n"), told.alias("prefs"))


M11 = f"WITH s AS ({M5}) SELECT region_id, bool_or(touch) AS sensitive, bool_and(ok) AS satisfied, bool_or(touch) AND bool_and(ok) AS is_cloak FROM (SELECT s.region_id, EXISTS (SELECT 1 FROM {BLOCKS} b JOIN {TYPED} f USING (gx, gy) WHERE b.region_id = s.region_id AND f.ftype IN ('PROMO', 'SMALL')) AS touch, CASE ftype WHEN 'PROMO' THEN 5 * sens_mass - 2 * mass <= 0 ELSE 10 * sens_mass - mass <= 0 END AS ok FROM s WHERE ftype IN ('PROMO', 'SMALL')) GROUP BY 1"


@query("m11_cloak_predicate", M11)
@query("w14", M11)
def m11(spark, d):
    return se.cloak_check(blocks(spark), typed_cells(spark, d), two_prefs(spark))


@query(
    "m12_privacy_preserving",
    f"WITH good AS (SELECT region_id FROM ({M11}) WHERE is_cloak) SELECT request_id, kind, CASE WHEN kind = 'exact' THEN NOT inside ELSE region_id IN (SELECT region_id FROM good) END AS preserving FROM (SELECT request_id, CASE WHEN request_id % 2 = 0 THEN 'exact' ELSE 'region' END AS kind, (gy // 8) * 8 + gx // 8 AS region_id, EXISTS (SELECT 1 FROM {TYPED} f WHERE f.gx = o.gx AND f.gy = o.gy AND f.ftype IN ('PROMO', 'SMALL')) AS inside FROM {sq.orders(N)} o)",
)
def m12(spark, d):
    r = ip.requests(spark, d).withColumn("kind", F.when(F.col("request_id") % 2 == 0, "exact").otherwise("region")).withColumn("region_id", F.floor(F.col("gy") / 8) * 8 + F.floor(F.col("gx") / 8))
    good = m11(spark, d).where("is_cloak").select("region_id")
    return se.privacy_preserving(r.select("request_id", "kind", "gx", "gy", "region_id"), typed_cells(spark, d), two_prefs(spark), good).select("request_id", "kind", "preserving")


@query("m13_rasterise", f"SELECT feature_id, ftype, gx, gy FROM {TYPED}")
def m13(spark, d):
    return ft.rasterise(ip.places(spark, d, 15, one_type=None))


#: Overlapping places: the same slots with sides up to twice the pitch.
LARGE = f"(SELECT feature_id, ftype, x0, y0, least(x1 + 6, {N - 1}) AS x1, least(y1 + 6, {N - 1}) AS y1 FROM {sq.features(N, PITCH, 30)})"


def large_places(spark, d):
    p = ip.places(spark, d, 30, one_type=None)
    return p.select("feature_id", "ftype", "x0", "y0", F.least(F.col("x1") + 6, F.lit(N - 1)).cast("long").alias("x1"), F.least(F.col("y1") + 6, F.lit(N - 1)).cast("long").alias("y1"))


@query("m14_holes", f"SELECT gx, gy, feature_id, ftype FROM (SELECT *, row_number() OVER (PARTITION BY gx, gy ORDER BY feature_id DESC) AS r FROM {sq.raster(LARGE)}) WHERE r = 1")
def m14(spark, d):
    return ft.resolve_overlaps(ft.rasterise(large_places(spark, d)), F.desc("feature_id")).select("gx", "gy", "feature_id", "ftype")


@query("m13_overlaps", f"SELECT gx, gy, count(*) AS claims FROM {sq.raster(LARGE)} GROUP BY 1, 2 HAVING count(*) > 1")
def m13_overlaps(spark, d):
    return ft.overlapping_cells(ft.rasterise(large_places(spark, d)))


@query("q6_conflict_drop", f"WITH r AS (SELECT * FROM {sq.raster(LARGE)}) SELECT feature_id, x0, y0, x1, y1 FROM {LARGE} WHERE feature_id NOT IN (SELECT a.feature_id FROM r a JOIN r b ON a.gx = b.gx AND a.gy = b.gy AND b.feature_id < a.feature_id)")
def q6(spark, d):
    return ft.drop_conflicts(large_places(spark, d)).select("feature_id", "x0", "y0", "x1", "y1")


#: The blocks' cells that suppliers were seen in.
VISITED = f"(SELECT gx, gy, (gy // 8) * 8 + gx // 8 AS element FROM {sq.visits(sq.lineitem(N))})"


def visited(spark, d):
    return ip.visits(ip.suppliers(spark, d)).select("gx", "gy", (F.floor(F.col("gy") / 8) * 8 + F.floor(F.col("gx") / 8)).alias("element"))


@query("m15_adjacent", f"SELECT DISTINCT least(p.element, q.element) AS a, greatest(p.element, q.element) AS b FROM {VISITED} p JOIN {VISITED} q ON abs(p.gx - q.gx) + abs(p.gy - q.gy) = 1 AND p.element <> q.element")
def m15(spark, d):
    return pt.adjacent_pairs(visited(spark, d))


@query("m16_merge", f"SELECT element, count(*) AS n, TRUE AS derived FROM (SELECT CASE WHEN element = 10 THEN 9 ELSE element END AS element FROM {VISITED}) GROUP BY 1")
def m16(spark, d):
    fine = visited(spark, d)
    coarse = pt.merge_elements(fine, F.lit(9).cast("long"), F.lit(10))
    return coarse.groupBy("element").agg(F.count("*").alias("n")).crossJoin(F.broadcast(pt.is_derived(coarse, fine)))  # one row is sent


@query(
    "m17_max_sensitivity",
    f"SELECT side, max(CASE WHEN m > 0 THEN CAST(s AS DOUBLE) / m END) AS psens FROM (SELECT side, gy // side AS b, gx // side AS a, sum(mass) AS m, sum(CASE WHEN ftype = '{PLACE}' THEN mass ELSE 0 END) AS s FROM {ONE}, (VALUES (1), (2), (4), (8), (16), (32), (64)) v(side) GROUP BY 1, 2, 3) GROUP BY 1",
)
def m17(spark, d):
    c = one_cells(spark, d)
    out = None
    for side in (1, 2, 4, 8, 16, 32, 64):
        p = gr.all_cells(spark, N).withColumn("element", F.floor(F.col("gy") / side) * N + F.floor(F.col("gx") / side))
        row = pt.max_sensitivity(p, c, PLACE).select(F.lit(side).alias("side"), "psens")
        out = row if out is None else out.unionByName(row)
    return out


FEASIBLE = f"WITH s AS (SELECT ftype, sum(mass) AS s FROM {CELLS} GROUP BY 1), t AS (SELECT sum(s) AS t FROM s) SELECT profile_sig, bool_and(den * coalesce(s, 0) - num * t <= 0) AS feasible FROM (SELECT DISTINCT profile_sig, ftype, num, den FROM {PERSONAL} JOIN {SIGS} USING (profile_id)) LEFT JOIN s USING (ftype), t GROUP BY 1"


@query("m18_feasible", FEASIBLE)
@query("w20", FEASIBLE)
def m18(spark, d):
    return pt.feasible(typed_cells(spark, d), pf.signature_prefs(pf.profile_signature(personal(spark, d))))


# ---------------------------------------------------------------- densities


@query("p1_uniform", f"SELECT gx, gy, mass FROM {sq.uniform(N)}")
def p1(spark, d):
    return dn.uniform_density(spark, N)


@query("p2_attraction", f"SELECT gx, gy, mass FROM {sq.attraction(N, 8)}")
def p2(spark, d):
    return ip.density(spark, d, "attraction")


@query("p3_square_influence", f"SELECT gx, gy, mass FROM {sq.attraction(N, 8, shape='square')}")
def p3(spark, d):
    return dn.attraction_density(dn.attraction_points(gr.table(spark, d, "supplier"), N), N, 8, "square")


TEN = " UNION ALL ".join(f"SELECT CAST({s} AS INT) AS salt, gx, gy, mass FROM {sq.attraction(N, 8, str(s))}" for s in range(10))


def ten_draws(spark, d, n=N, radius=8):
    points = None
    for salt in range(10):
        p = dn.attraction_points(gr.table(spark, d, "supplier"), n, salt).withColumn("salt", F.lit(salt))
        points = p if points is None else points.unionByName(p)
    return dn.attraction_density(points, n, radius, by=("salt",))


@query("p4_ten_draws", f"SELECT salt, count(*) AS reachable, CAST(sum(mass) AS BIGINT) AS total, max(mass) AS top FROM ({TEN}) GROUP BY 1")
def p4(spark, d):
    return ten_draws(spark, d).groupBy("salt").agg(F.count("*").alias("reachable"), F.sum("mass").alias("total"), F.max("mass").alias("top"))


@query("p5_observed_events", f"SELECT gx, gy, mass FROM {EV}")
def p5(spark, d):
    return ip.density(spark, d, "events")


@query("p5_observed_lineitem", f"SELECT gx, gy, mass FROM {LI}")
def p5l(spark, d):
    return ip.density(spark, d, "lineitem")


@query("p6_approx")
def p6(spark, d):
    return dn.observed_density(ip.suppliers(spark, d), approx=True)


@query(
    "p7_interpolated",
    f"WITH p AS (SELECT *, lead(gx) OVER w AS nx, lead(gy) OVER w AS ny FROM {sq.events(N)} WINDOW w AS (PARTITION BY mover_id ORDER BY ts, gx, gy)), s AS (SELECT *, greatest(1, coalesce(greatest(abs(nx - gx), abs(ny - gy)), 1)) AS steps FROM p), e AS (SELECT *, unnest(range(steps)) AS k FROM s) SELECT gx, gy, count(DISTINCT mover_id) AS mass FROM (SELECT mover_id, CAST(floor((2.0 * gx * steps + 2 * k * (coalesce(nx, gx) - gx) + steps) / (2 * steps)) AS BIGINT) AS gx, CAST(floor((2.0 * gy * steps + 2 * k * (coalesce(ny, gy) - gy) + steps) / (2 * steps)) AS BIGINT) AS gy FROM e) GROUP BY 1, 2",
)
def p7(spark, d):
    return dn.observed_density(dn.interpolate(ip.movers(spark, d)))


HIST = lambda src, bins, by="": f"SELECT {by}CAST(least({bins}, floor(mass * {bins} / CAST(top AS DOUBLE)) + 1) AS BIGINT) AS bin, count(*) AS n_cells FROM (SELECT *, max(mass) OVER ({'PARTITION BY ' + by.rstrip(', ') if by else ''}) AS top FROM ({src})) GROUP BY ALL"


@query("p8_histogram", HIST(f"SELECT * FROM {EV}", 10))
def p8(spark, d):
    return dn.density_histogram(ip.density(spark, d, "events"), 10)


@query("w6", HIST(TEN, 20, "salt, "))
def w6(spark, d):
    return dn.density_histogram(ten_draws(spark, d), 20, by=("salt",))


GREY = lambda src: f"SELECT gx, gy, CAST(floor(mass * 7 / CAST(top AS DOUBLE)) AS BIGINT) AS grey FROM (SELECT *, max(mass) OVER () AS top FROM {src})"


@query("p9_grey", GREY(EV))
def p9(spark, d):
    return dn.density_grey(ip.density(spark, d, "events"), 8)


W7 = " UNION ALL ".join(f"SELECT '{n}' AS source, * FROM ({HIST(f'SELECT * FROM {s}', 16)})" for n, s in (("events", EV), ("lineitem", LI)))


@query("w7", W7)
def w7(spark, d):
    return dn.density_histogram(ip.density(spark, d, "events"), 16).withColumn("source", F.lit("events")).unionByName(dn.density_histogram(ip.density(spark, d, "lineitem"), 16).withColumn("source", F.lit("lineitem")))


SLOT = f"(SELECT *, CASE WHEN hour(ts) < 12 THEN 'day' ELSE 'night' END AS slot FROM {sq.events(N)})"


def slot():
    return F.when(F.hour("ts") < 12, "day").otherwise("night")


@query("p10_slots", f"SELECT slot, gx, gy, mass FROM {sq.density(SLOT, 'slot, ')}")
def p10(spark, d):
    return dn.slot_density(ip.movers(spark, d), slot())


@query("p11_audience", f"SELECT gx, gy, CASE WHEN ftype IN ('LARGE', 'MEDIUM') THEN 0 ELSE mass END AS mass, ftype FROM {CELLS}")
def p11(spark, d):
    return dn.mask_density(typed_cells(spark, d), ["LARGE", "MEDIUM"]).select("gx", "gy", "mass", "ftype")


@query("p12_smoothed", f"SELECT g.gx, g.gy, coalesce(d.mass, 0) + 2 AS mass FROM {sq.grid(N)} g LEFT JOIN {EV} d USING (gx, gy)")
def p12(spark, d):
    return dn.smooth_density(ip.density(spark, d, "events"), N, 2)


# ---------------------------------------------------------------- places

RECT = ("feature_id", "ftype", "x0", "y0", "x1", "y1")


@query("q1_random")
def q1(spark, d):
    """Random places in cells that suppliers were seen in."""
    return ft.random_features_among(ip.suppliers(spark, d), N, 15, 4, seed=7)


@query("q2_fixed_side", f"SELECT {', '.join(RECT)} FROM {sq.features(N, PITCH, 15, '3')}")
def q2(spark, d):
    return ip.places(spark, d, 15, size=3, one_type=None).select(*RECT)


BINOMIAL = "(1 + " + " + ".join(f"CASE WHEN ((p_partkey + 1 + 100003 * {k}) * 2654435761 % 4294967296) * 100 < 50 * 4294967296 THEN 1 ELSE 0 END" for k in range(7)) + ")"


@query("q3_binomial_side", f"SELECT {', '.join(RECT)} FROM {sq.features(N, PITCH, 40, BINOMIAL)}")
def q3(spark, d):
    return ip.places(spark, d, 40, size=ft.binomial_side(F.col("p_partkey"), 7), one_type=None).select(*RECT)


@query("q4_part_slots", f"SELECT {', '.join(RECT)} FROM {sq.features(N, PITCH, 15, salt=2)}")
def q4(spark, d):
    return ip.places(spark, d, 15, salt=2, one_type=None).select(*RECT)


@query("q5_size_class", f"SELECT {', '.join(RECT)} FROM {sq.features(128, 16, 40, '(p_size - 1) // 5 + 1')}")
def q5(spark, d):
    return ip.places(spark, d, 40, 128, 16, ft.size_class(F.col("p_size")), one_type=None).select(*RECT)


@query("q7_coverage", f"SELECT count(*) AS sensitive_cells, CAST({N * N} AS BIGINT) AS cells FROM (SELECT DISTINCT gx, gy FROM {TYPED})")
def q7(spark, d):
    return ft.coverage(ft.rasterise(ip.places(spark, d, 15, one_type=None)), N)


VEC = f"(SELECT DISTINCT gx, gy, CAST(label AS BIGINT) AS feature_id FROM {sq.vectors(N)} WHERE label IN (0, 1))"
SHAPES = f"(SELECT gx, gy, min(feature_id) AS feature_id FROM {VEC} GROUP BY 1, 2)"


def shapes(spark, d, n=N):
    v = gr.vector_positions(gr.table(spark, d, "embeddings"), n).where("label IN (0, 1)")
    return v.groupBy("gx", "gy").agg(F.min("label").cast("long").alias("feature_id")).withColumn("ftype", F.lit(PLACE))


@query("rg_boxes", f"SELECT feature_id, '{PLACE}' AS ftype, min(gx) AS x0, min(gy) AS y0, max(gx) AS x1, max(gy) AS y1 FROM {SHAPES} GROUP BY 1")
def rg_boxes(spark, d):
    return ft.bounding_boxes(shapes(spark, d))


def quarters(src: str) -> str:
    return (
        f"(SELECT feature_id * 4 + k AS feature_id, ftype, CASE WHEN k % 2 = 0 THEN x0 ELSE mx END AS x0, CASE WHEN k < 2 THEN y0 ELSE my END AS y0, CASE WHEN k % 2 = 0 THEN mx - 1 ELSE x1 END AS x1, CASE WHEN k < 2 THEN my - 1 ELSE y1 END AS y1 "
        f"FROM (SELECT *, x0 + (x1 - x0 + 2) // 2 AS mx, y0 + (y1 - y0 + 2) // 2 AS my FROM {src}), range(4) q(k) WHERE (k % 2 = 0 OR mx <= x1) AND (k < 2 OR my <= y1))"
    )


@query("qg_quarters", f"SELECT {', '.join(RECT)} FROM {quarters(sq.features(128, 16, 40, '(p_size - 1) // 5 + 1'))}")
def qg_quarters(spark, d):
    return ft.split_quadrants(ip.places(spark, d, 40, 128, 16, ft.size_class(F.col("p_size")), one_type=None)).select(*RECT)


# ---------------------------------------------------------------- curve and prefix sums


@query("h1_hilbert", f"SELECT gx, gy, n, h FROM {sq.hilbert(sq.visits(sq.lineitem(N)), 6)}")
def h1(spark, d):
    return ip.with_h(ip.visits(ip.suppliers(spark, d)))


@query("h2_hilbert_inverse", f"SELECT h, gx, gy, n FROM {sq.hilbert(sq.visits(sq.orders(N)), 6)}")
def h2(spark, d):
    """Positions of requests along the curve, and the cells they are led back to."""
    along = ip.with_h(ip.visits(ip.requests(spark, d))).select("h", "n")
    return along.select("h", "n", hilbert_cell(F.col("h"), 6).alias("c")).select("h", "c.gx", "c.gy", "n")


VISITED_H = sq.hilbert(sq.visits(sq.lineitem(N)), 6)


@query("h3_adjacency", f"SELECT count(*) AS steps, CAST(sum(CASE WHEN abs(a.gx - b.gx) + abs(a.gy - b.gy) <> 1 THEN 1 ELSE 0 END) AS BIGINT) AS not_adjacent FROM {VISITED_H} a JOIN {VISITED_H} b ON b.h = a.h + 1")
def h3(spark, d):
    return curve_adjacency(spark, N, cells=ip.visits(ip.suppliers(spark, d)))


SAT = f"(SELECT gx, gy, CAST(sum(c) OVER (PARTITION BY gy ORDER BY gx) AS BIGINT) AS total FROM (SELECT gx, gy, sum(coalesce(d.mass, 0)) OVER (PARTITION BY gx ORDER BY gy) AS c FROM {sq.grid(N)} g LEFT JOIN {EV} d USING (gx, gy)))"


def sat(spark, d):
    return se.summed_area(dn.smooth_density(ip.density(spark, d, "events"), N, 0), N)


@query("s1_summed_area", f"SELECT gx, gy, total FROM {SAT}")
def s1(spark, d):
    return sat(spark, d)


@query("s2_rect_mass", f"SELECT f.feature_id, CAST(sum(coalesce(d.mass, 0)) AS BIGINT) AS mass FROM {TYPED} f LEFT JOIN {EV} d USING (gx, gy) GROUP BY 1")
def s2(spark, d):
    return se.rect_mass(ip.places(spark, d, 15, one_type=None), sat(spark, d))


@query("s3_curve_prefix", f"SELECT h, CAST(sum(CASE WHEN ftype = '{PLACE}' THEN 10 * mass ELSE 0 END - mass) OVER (ORDER BY h) AS BIGINT) AS g FROM {sq.hilbert(ONE, 6)}")
def s3(spark, d):
    c = ip.with_h(one_cells(spark, d)).withColumn("sens", F.when(F.col("ftype") == PLACE, F.col("mass")).otherwise(F.lit(0).cast("long")))
    return se.curve_prefix(c, 1, 10, block=512)
