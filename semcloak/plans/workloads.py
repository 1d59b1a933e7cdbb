"""Registered queries: the experiment workloads, one query per method where the measures are compared."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from semcloak import density as dn
from semcloak import features as ft
from semcloak import generate as gn
from semcloak import grid as gr
from semcloak import measures as ms
from semcloak.kernels import curve_growth as ck
from semcloak.plans import inputs as ip
from semcloak.plans import sqltext as sq
from semcloak.plans.catalog import query
from semcloak.plans.maps import RECT_COLS, one_map, one_sql, rect_map, rect_sql, told
from semcloak.runtime import ship
from semcloak.sensitivity import psens

PLACE = ip.PLACE
BOUNDS = (5, 10, 20)


def _union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def _bounds(spark, bounds=BOUNDS):
    return F.broadcast(spark.createDataFrame([(t, t, 100) for t in bounds], "tau int, num long, den long"))  # a few rows


def _runs(spark, d, runs: list[tuple], schema: str, n: int, pitch: int, bounds=BOUNDS) -> DataFrame:
    """Runs (objects, salt, size, ...) with their bounds and their places from ``part``, one row each."""
    names = [f.split()[0] for f in schema.split(", ")]
    at = {c: names.index(c) for c in ("objects", "salt")}
    most = max((r[at["salt"]] + 1) * r[at["objects"]] for r in runs)
    part = gr.table(spark, d, "part").select("p_partkey").where(F.col("p_partkey") < most)
    rows = part.join(F.broadcast(spark.createDataFrame(runs, schema)), (F.col("p_partkey") >= F.col("salt") * F.col("objects")) & (F.col("p_partkey") < (F.col("salt") + 1) * F.col("objects")))  # the listed runs
    placed = ft.features_from_part(rows, n, pitch, F.col("objects"), F.col("size"), F.col("salt"), PLACE, keep=tuple(names[:-1]) + ("size",) if names[-1] != "size" else tuple(names))
    box = F.struct("feature_id", "x0", "y0", "x1", "y1")
    boxes = placed.groupBy(*names).agg(F.array_sort(F.collect_list(box)).alias("boxes"))
    return boxes.crossJoin(_bounds(spark, bounds))


def accuracy(spark, d, method, kinds, counts, salts, n=ip.N, pitch=ip.PITCH, size=4, bounds=BOUNDS) -> DataFrame:
    """(density, objects, salt, tau, regions, cells, avg_cells, map_bytes, status) of every run; each density is read once, all runs are one job."""
    named = {(k, s): f"{k}/{s if k == 'attraction' else 0}" for k in kinds for s in salts}
    densities = {name: ip.density(spark, d, k, n, s if k == "attraction" else 0) for (k, s), name in named.items()}
    runs = [(named[k, s], k, c, s, size) for k in kinds for c in counts for s in salts]
    rows = _runs(spark, d, runs, "density string, kind string, objects int, salt int, size int", n, pitch, bounds)
    out = gn.grow_runs(rows, densities, n, method)
    return out.select(F.col("kind").alias("density"), "objects", "salt", "tau", "regions", "cells", "avg_cells", "map_bytes", "status")


KINDS, COUNTS, SALTS = ("uniform", "attraction", "events", "lineitem"), (2, 4, 8, 12, 15), (0, 1, 2)


RECT_MEASURES = "CAST(count(x0) AS BIGINT) AS regions, CAST(coalesce(sum((x1 - x0 + 1) * (y1 - y0 + 1)), 0) AS BIGINT) AS cells, CASE WHEN count(x0) > 0 THEN CAST(sum((x1 - x0 + 1) * (y1 - y0 + 1)) AS DOUBLE) / count(x0) END AS avg_cells, CAST(16 * count(x0) AS BIGINT) AS map_bytes, max(status) AS status"


def rect_accuracy_sql(depth: int, kinds, counts, salts) -> str:
    one = lambda k, c, s, t: f"SELECT '{k}' AS density, {c} AS objects, {s} AS salt, {t} AS tau, * FROM ({rect_sql(k, c, [(PLACE, t, 100)], salt=s, depth=depth, columns=RECT_MEASURES)})"
    return " UNION ALL ".join(one(k, c, s, t) for k in kinds for c in counts for s in salts for t in BOUNDS)


def accuracy_sql(kinds=KINDS, counts=COUNTS, salts=SALTS) -> str:
    one = lambda k, c, s, t: f"SELECT '{k}' AS density, {c} AS objects, {s} AS salt, {t} AS tau, * FROM ({one_sql(k, c, [(PLACE, t, 100)], salt=s, final=sq.MEASURES)})"
    return " UNION ALL ".join(one(k, c, s, t) for k in kinds for c in counts for s in salts for t in BOUNDS)


METHODS = (("curve", "cg"), ("rect", "rg"), ("quadrant", "qg"))


def _accuracy_oracle(method: str, kinds, counts, salts) -> str:
    return accuracy_sql(kinds, counts, salts) if method == "curve" else rect_accuracy_sql(int(method == "quadrant"), kinds, counts, salts)


# one query per method and density: DuckDB slows down on unions of more than some fifty recursive queries
for _kind in KINDS:
    for _m, _name in METHODS:

        def _w1(spark, d, method=_m, kind=_kind):
            return accuracy(spark, d, method, (kind,), COUNTS, SALTS)

        query(f"w1_{_name}_{_kind}", _accuracy_oracle(_m, (_kind,), COUNTS, SALTS))(_w1)


BELL, OBSERVED = (2, 6, 10, 15), ("events", "lineitem")
_BY = ("density", "objects", "tau")
_OVER = "SELECT density, objects, tau, count(*) AS runs, CAST(sum(regions) AS BIGINT) AS regions, CAST(sum(cells) AS BIGINT) AS cells, avg((status IN ('DEGENERATE', 'INFEASIBLE'))::INT) AS degeneration, CASE WHEN sum(regions) > 0 THEN CAST(sum(cells) AS DOUBLE) / CAST(sum(regions) AS DOUBLE) END AS avg_cells FROM ({}) GROUP BY 1, 2, 3"

for _kind in OBSERVED:
    for _m, _name in METHODS:

        def _w2(spark, d, method=_m, kind=_kind):
            return ms.over_draws(accuracy(spark, d, method, (kind,), BELL, SALTS), _BY)

        query(f"w2_{_name}_{_kind}", _OVER.format(_accuracy_oracle(_m, (_kind,), BELL, SALTS)))(_w2)


@query("c3_over_draws", _OVER.format(accuracy_sql(("events",), BELL, SALTS)))
def c3(spark, d):
    return ms.over_draws(accuracy(spark, d, "curve", ("events",), BELL, SALTS), _BY)


def by_size(spark, d, method, n=128, pitch=16, count=6, sides=range(1, 11)) -> DataFrame:
    rows = _runs(spark, d, [("a", count, 0, k) for k in sides], "density string, objects int, salt int, size int", n, pitch, (5, 10))
    return gn.grow_runs(rows, {"a": ip.density(spark, d, "attraction", n)}, n, method).select("size", "tau", "regions", "cells", "avg_cells", "map_bytes", "status")


W3 = " UNION ALL ".join(f"SELECT {s} AS size, {t} AS tau, * FROM ({one_sql('attraction', 6, [(PLACE, t, 100)], 128, 16, str(s), final=sq.MEASURES)})" for s in range(1, 11) for t in (5, 10))


def _rect_w3(depth: int) -> str:
    one = lambda s, t: f"SELECT {s} AS size, {t} AS tau, * FROM ({rect_sql('attraction', 6, [(PLACE, t, 100)], 128, 16, str(s), depth=depth, columns=RECT_MEASURES)})"
    return " UNION ALL ".join(one(s, t) for s in range(1, 11) for t in (5, 10))


@query("w3_cg", W3)
def w3_cg(spark, d):
    return by_size(spark, d, "curve")


@query("w3_rg", _rect_w3(0))
def w3_rg(spark, d):
    return by_size(spark, d, "rect")


@query("w3_qg", _rect_w3(1))
def w3_qg(spark, d):
    return by_size(spark, d, "quadrant")


def objects_at_coverage(n: int, percent: int = 3, size: int = 4) -> int:
    return max(1, round(percent / 100 * n * n / (size * size)))


def by_grid(spark, d, method, sides=(32, 64, 128), pitch=8, timed=False, repeat=1) -> DataFrame:
    """Measures at fixed coverage over growing grids; with ``timed`` also milliseconds of each of ``repeat`` growths on one core."""
    out = []
    for n in sides:  # a grid is a job of its own: its density has another size
        rows = _runs(spark, d, [("a", objects_at_coverage(n), 0, 4)], "density string, objects int, salt int, size int", n, pitch, (10,))
        if timed:
            rows = rows.withColumn("repeat", F.explode(F.sequence(F.lit(1), F.lit(repeat))))
        more = ("repeat", "elapsed_ms") if timed else ()
        m = gn.grow_runs(rows, {"a": ip.density(spark, d, "attraction", n)}, n, method, timed=timed)
        out.append(m.select(F.lit(n).alias("grid_side"), "objects", "regions", "cells", "avg_cells", "map_bytes", "status", *more))
    return _union(out)


for _m, _name in METHODS:

    def _time(spark, d, method=_m):
        runs = by_grid(spark, d, method, (32, 64, 128, 256), timed=True, repeat=10)
        return runs.groupBy("grid_side", "objects", "regions", "map_bytes", "status").agg(F.avg("elapsed_ms").alias("elapsed_ms"), F.min("elapsed_ms").alias("least_ms"), F.count("*").alias("runs"))

    query(f"w4_time_{_name}")(_time)


W5 = " UNION ALL ".join(f"SELECT {n} AS grid_side, {objects_at_coverage(n)} AS objects, * FROM ({one_sql('attraction', objects_at_coverage(n), n=n, final=sq.MEASURES)})" for n in (32, 64, 128))


@query("w5_cg", W5)
def w5_cg(spark, d):
    return by_grid(spark, d, "curve")


def _rect_w5(depth: int) -> str:
    return " UNION ALL ".join(f"SELECT {n} AS grid_side, {objects_at_coverage(n)} AS objects, * FROM ({rect_sql('attraction', objects_at_coverage(n), n=n, depth=depth, columns=RECT_MEASURES)})" for n in (32, 64, 128))


@query("w5_rg", _rect_w5(0))
def w5_rg(spark, d):
    return by_grid(spark, d, "rect")


@query("w5_qg", _rect_w5(1))
def w5_qg(spark, d):
    return by_grid(spark, d, "quadrant")


for _m, _name in METHODS:

    def _w8(spark, d, method=_m):
        return accuracy(spark, d, method, OBSERVED, (2, 4, 8, 12), (0, 1))

    query(f"w8_{_name}", _accuracy_oracle(_m, OBSERVED, (2, 4, 8, 12), (0, 1)))(_w8)


def rect_wkt(maps: DataFrame) -> DataFrame:
    """(region_id, wkt) of rectangle maps, in cell coordinates."""
    x, y = [F.col(c).cast("string") for c in ("x0", "y0")], [(F.col(c) + 1).cast("string") for c in ("x1", "y1")]
    ring = [F.concat_ws(" ", a, b) for a, b in ((x[0], x[1]), (y[0], x[1]), (y[0], y[1]), (x[0], y[1]), (x[0], x[1]))]
    return maps.where("x0 IS NOT NULL").select("region_id", F.concat(F.lit("POLYGON (("), F.concat_ws(", ", *ring), F.lit("))")).alias("wkt"))


def curve_wkt(maps: DataFrame) -> DataFrame:
    return maps.where("h_lo IS NOT NULL").select("region_id", F.format_string("INTERVAL (%d, %d)", "h_lo", "h_hi").alias("wkt"))


@query("w9")
def w9(spark, d):
    """Side by side: the regions of the three methods on one small map, as text."""
    small = {"kind": "uniform", "count": 4, "n": 32, "pitch": 16}
    return _union([curve_wkt(one_map(spark, d, **small)).withColumn("method", F.lit("curve")), *[rect_wkt(rect_map(spark, d, depth=k, **small)).withColumn("method", F.lit(m)) for k, m in ((0, "rect"), (1, "quadrant"))]])


def ascii_rows(cells: DataFrame, side: int) -> DataFrame:
    """One line of text per grid row: '#' sensitive and covered, '+' covered, 'x' sensitive only, '.' neither.

    ``cells``: (gx, gy, sensitive, covered).
    """
    mark = F.when(F.col("sensitive") & F.col("covered"), "#").when(F.col("covered"), "+").when(F.col("sensitive"), "x").otherwise(".")
    return cells.groupBy("gy").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("gx", mark.alias("m")))), lambda s: s["m"]), "").alias("line"))


def irregular128(spark, d):
    from semcloak.plans.model import shapes

    return ft.cell_table(dn.uniform_density(spark, 128), shapes(spark, d, 128).where("gx + 2 * gy < 140"))


W10 = sq.curve_map(sq.hilbert(sq.cells(sq.uniform(128), f"(SELECT gx, gy, min(label) AS feature_id, '{PLACE}' AS ftype FROM {sq.vectors(128)} WHERE label IN (0, 1) AND gx + 2 * gy < 140 GROUP BY 1, 2)"), 7), [(PLACE, 3, 10)], 128 * 128 - 1, sq.regions(PLACE))


@query("w10_cg", W10)
def w10_cg(spark, d):
    return told(gn.curve_growth(irregular128(spark, d), ip.prefs(spark, (PLACE, 3, 10)), 128), PLACE)


_CELLS128 = f"(SELECT gx, gy, min(label) AS feature_id, '{PLACE}' AS ftype FROM {sq.vectors(128)} WHERE label IN (0, 1) AND gx + 2 * gy < 140 GROUP BY 1, 2)"
_BOXES128 = f"(SELECT feature_id, ftype, min(gx) AS x0, min(gy) AS y0, max(gx) AS x1, max(gy) AS y1 FROM {_CELLS128} GROUP BY 1, 2)"
# the two boxes are one input where they overlap
_INPUTS128 = f"(SELECT min(feature_id) AS feature_id, ftype, min(x0) AS x0, min(y0) AS y0, max(x1) AS x1, max(y1) AS y1 FROM (SELECT b.*, CASE WHEN EXISTS (SELECT 1 FROM {_BOXES128} o WHERE o.feature_id <> b.feature_id AND o.x0 <= b.x1 AND b.x0 <= o.x1 AND o.y0 <= b.y1 AND b.y0 <= o.y1) THEN -1 ELSE b.feature_id END AS part FROM {_BOXES128} b) GROUP BY part, ftype)"


def _rect_w10(pieces: str) -> str:
    return sq.rect_map(sq.cells(sq.uniform(128), _CELLS128), pieces, [(PLACE, 3, 10)], 128, ", ".join(RECT_COLS))


def rect_w10(spark, d, depth: int):
    c = irregular128(spark, d).where("ftype IS NOT NULL")
    return gn.quadrant_growth(irregular128(spark, d), ft.bounding_boxes(c.select("feature_id", "ftype", "gx", "gy")), ip.prefs(spark, (PLACE, 3, 10)), 128, depth).select(*RECT_COLS)


@query("w10_rg", _rect_w10(_INPUTS128))
def w10_rg(spark, d):
    return rect_w10(spark, d, 0)


@query("w10_qg")
def w10_qg(spark, d):
    return rect_w10(spark, d, 1)


# the step-wise walk over a 4 x 4 grid of movers: three places of one type, bound 25 %
_WALK = sq.hilbert(f"(SELECT gx, gy, c.mass, c.ftype FROM {sq.grid(4)} LEFT JOIN {sq.cells(sq.density(sq.events(4)), sq.raster(sq.features(4, 2, 3, '1', one_type=PLACE)))} c USING (gx, gy))", 2)
W11 = f"""WITH RECURSIVE line AS MATERIALIZED (SELECT list(CAST(CASE WHEN ftype = '{PLACE}' THEN 3 ELSE -1 END * coalesce(mass, 0) AS BIGINT) ORDER BY h) AS x FROM {_WALK}),
w AS (SELECT 1 AS step, 0 AS lo, 0 AS hi, CASE WHEN x[1] <= 0 THEN 'OK' ELSE 'NO' END AS verdict FROM line UNION ALL
SELECT step + 1, start, hi + 1, CASE WHEN list_sum(x[start + 1:hi + 2]) <= 0 THEN 'OK' ELSE 'NO' END FROM (SELECT *, CASE WHEN verdict = 'OK' THEN hi + 1 ELSE lo END AS start FROM w WHERE hi < 15), line)
SELECT CAST(step AS BIGINT) AS step, CAST(lo AS BIGINT) AS lo, CAST(hi AS BIGINT) AS hi, verdict FROM w"""


@query("w11", W11)
def w11(spark, d):
    import numpy as np
    import pyarrow as pa

    ship(spark)
    seen = gr.all_cells(spark, 4).join(ip.cells(spark, d, "events", 3, 4, 2, 1), ["gx", "gy"], "left")
    mass = F.coalesce("mass", F.lit(0).cast("long"))
    line = ip.with_h(seen, 4).select("h", mass.alias("mass"), F.when(F.col("ftype") == PLACE, mass).otherwise(F.lit(0).cast("long")).alias("sens"))

    def trace(cells: pa.Table) -> pa.Table:
        cells = cells.sort_by("h")
        m, s = (np.asarray(cells.column(c).combine_chunks()) for c in ("mass", "sens"))
        steps = ck.walk_trace(m, s[None], np.array([1]), np.array([4]))
        return pa.table(dict(zip(("step", "lo", "hi", "verdict"), map(list, zip(*steps, strict=True)), strict=True)))

    return line.groupBy().applyInArrow(trace, "step long, lo long, hi long, verdict string")  # 16 cells


# inference cases around hospitals, lakes and districts: one scene in each place of 4 x 4 cells
_SCENES = f"(SELECT f.feature_id, gx, gy, gx - x0 AS dx, gy - y0 AS dy, CASE WHEN gy - y0 < 2 THEN 'district' WHEN gx - x0 < 2 THEN 'hospital' ELSE 'lake' END AS kind FROM {sq.features(64, 8, 12, one_type=PLACE)} f JOIN {sq.raster(sq.features(64, 8, 12, one_type=PLACE))} r USING (feature_id))"
_VIEWS = {"inside": "dx = 0 AND dy >= 2", "with_lake": "dy >= 2", "partial": "(dy = 2 AND dx < 2) OR (dy < 2 AND dx < 3)"}
W12 = f"""WITH s AS (SELECT feature_id, dx, dy, kind, CASE WHEN kind = 'lake' THEN 0 ELSE coalesce(mass, 0) END AS mass FROM {_SCENES} LEFT JOIN {sq.density(sq.lineitem(64))} USING (gx, gy)),
v AS ({" UNION ALL ".join(f"SELECT *, '{v}' AS view FROM s WHERE {cond}" for v, cond in _VIEWS.items())}),
t AS (SELECT view || ' ' || feature_id AS region_id, CAST(sum(CASE WHEN kind = 'hospital' THEN mass ELSE 0 END) AS BIGINT) AS sens_mass, CAST(sum(mass) AS BIGINT) AS mass FROM v GROUP BY 1)
SELECT *, CASE WHEN mass > 0 THEN CAST(sens_mass AS DOUBLE) / mass ELSE 0 END AS psens FROM t"""


def scenes(spark, d):
    """(feature_id, gx, gy, dx, dy, ftype): in each place a hospital of 2 x 2 cells, a lake of 2 x 2 beside it, a district of 4 x 2 below."""
    p = ip.places(spark, d)
    at = ft.rasterise(p).drop("ftype").join(F.broadcast(p.select("feature_id", "x0", "y0")), "feature_id")  # a few places
    at = at.select("feature_id", "gx", "gy", (F.col("gx") - F.col("x0")).alias("dx"), (F.col("gy") - F.col("y0")).alias("dy"))
    return at.withColumn("ftype", F.when(F.col("dy") < 2, "district").when(F.col("dx") < 2, "hospital").otherwise("lake"))


@query("w12", W12)
def w12(spark, d):
    """What is concluded from three regions of each scene, by the suppliers seen in its cells; no one is on a lake."""
    at = scenes(spark, d)
    seen = ip.suppliers(spark, d).join(F.broadcast(at.select("gx", "gy")), ["gx", "gy"], "left_semi")  # the scenes' cells
    cells = dn.mask_density(ft.cell_table(dn.observed_density(seen), at.select("feature_id", "ftype", "gx", "gy")), ["lake"])
    regions = _union([at.where(cond).select(F.concat_ws(" ", F.lit(v), "feature_id").alias("region_id"), "gx", "gy") for v, cond in _VIEWS.items()])
    return ms.posterior(regions, cells, "hospital")


# a region of 24 cells: 2 of 6 cells of one hospital, all 3 of another, a lake of 4
@query("w13", "SELECT 1 AS region_id, CAST(5 AS BIGINT) AS sens_mass, CAST(20 AS BIGINT) AS mass, 0.25::DOUBLE AS psens")
def w13(spark, d):
    kinds = ["hospital"] * 5 + ["lake"] * 4 + [None] * 15
    cells = spark.createDataFrame([(k % 6, k // 6, 0 if t == "lake" else 1, t) for k, t in enumerate(kinds)] + [(10 + k, 0, 1, "hospital") for k in range(4)], "gx long, gy long, mass long, ftype string")
    region = cells.where("gx < 6").select(F.lit(1).alias("region_id"), "gx", "gy")
    return ms.posterior(region, cells, "hospital").withColumn("psens", psens(F.col("sens_mass"), F.col("mass")))


@query("w16", " UNION ALL ".join(f"SELECT {k} AS depth, * FROM ({rect_sql('lineitem', 8, [(PLACE, 1, 5)], depth=k, columns=RECT_MEASURES)})" for k in (0, 1, 2)))
def w16(spark, d):
    """Whole places against parts of them: subdivision depth 0, 1, 2."""
    return _union([ms.rect_measures(rect_map(spark, d, "lineitem", 8, [(PLACE, 1, 5)], depth=k)).select(F.lit(k).alias("depth"), "regions", "cells", "avg_cells", "map_bytes", "status") for k in (0, 1, 2)])


# ---------------------------------------------------------------- random placement, as the experiments have it


def accuracy_random(spark, method, n=128, counts=(6, 20, 40, 60), seeds=(0, 1, 2), size=4, density=None, bounds=BOUNDS, timed=False) -> DataFrame:
    """Means over seeds of randomly placed objects: (objects, tau, runs, regions, cells, degeneration, avg_cells)."""
    mass = dn.uniform_density(spark, n) if density is None else density
    runs = spark.createDataFrame([("m", c, size, 1000 * s + c) for c in counts for s in seeds], "density string, objects int, size int, seed int").crossJoin(_bounds(spark, bounds))  # the listed runs
    nowhere = F.lit(None).cast("array<struct<x0:long,y0:long,x1:long,y1:long>>")
    out = gn.grow_runs(runs.withColumn("boxes", nowhere), {"m": mass}, n, method, timed=timed)
    means = ms.over_draws(out, ("objects", "tau"))
    return means if not timed else means.join(out.groupBy("objects", "tau").agg(F.avg("elapsed_ms").alias("elapsed_ms")), ["objects", "tau"])


for _m, _name in METHODS:

    def _random(spark, d, method=_m):
        return accuracy_random(spark, method)

    def _random_skewed(spark, d, method=_m):
        return accuracy_random(spark, method, counts=(10, 40), density=ip.density(spark, d, "attraction", 128))

    query(f"w1_random_{_name}")(_random)
    query(f"w1_random_skewed_{_name}")(_random_skewed)
