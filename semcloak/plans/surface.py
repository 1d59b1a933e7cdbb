"""Registered queries: packed maps, SQL functions, the grid source, streaming against its batch answer."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from semcloak.curve import hilbert_index
from semcloak.enforce import map_cells
from semcloak.features import rasterise
from semcloak.functions import sqlfuncs
from semcloak.grid import all_cells
from semcloak.plans import inputs as ip
from semcloak.plans import sqltext as sq
from semcloak.plans.catalog import query
from semcloak.plans.model import EV, ONE, PERSONAL, personal
from semcloak.plans.workloads import ascii_rows
from semcloak.plans.maps import PERSONAL_MAPS, one_map, one_sql, personal_maps, positions_h, rect_map, rect_sql
from semcloak.runtime import shared_dir
from semcloak.sources import grid_source, tables
from semcloak.sources.maps import pack_curve, pack_rect
from semcloak.streaming import stream as st

N = ip.N


@query("e9_packed", one_sql(final="SELECT CAST(8 * count(*) AS BIGINT) AS bytes, string_agg(printf('%08X%08X', h_lo, h_hi), '' ORDER BY h_lo) AS packed FROM m"))
def e9(spark, d):
    return pack_curve(one_map(spark, d)).select(F.length("packed").cast("long").alias("bytes"), F.hex("packed").alias("packed"))


@query("e9_packed_rect", rect_sql(columns="CAST(16 * count(*) AS BIGINT) AS bytes, string_agg(printf('%08X%08X%08X%08X', x0, y0, x1, y1), '' ORDER BY x0, y0, x1, y1) AS packed"))
def e9_rect(spark, d):
    return pack_rect(rect_map(spark, d)).select(F.length("packed").cast("long").alias("bytes"), F.hex("packed").alias("packed"))


@query("u1_hilbert_sql", f"SELECT gx, gy, n, h FROM {sq.hilbert(sq.visits(sq.lineitem(N)), 6)}")
def u1(spark, d):
    sqlfuncs.register(spark)
    ip.visits(ip.suppliers(spark, d)).createOrReplaceTempView("visited_cells")
    return spark.sql("SELECT gx, gy, n, cloak_hilbert(gx, gy) AS h FROM visited_cells")


@query("u2_lookup", PERSONAL_MAPS + f"SELECT o.request_id, m.region_id FROM {sq.hilbert(sq.orders(N), 6)} o JOIN (SELECT profile_id, string_agg(ftype || ':' || num || ':' || den, '|' ORDER BY ftype) AS profile_sig FROM (SELECT c_custkey AS profile_id, t.ftype, [5, 10, 20][((c_custkey // 63 + t.k) % 3 + 1)::INT] AS num, 100 AS den FROM customer, (VALUES ('ECONOMY', 0), ('LARGE', 1), ('MEDIUM', 2), ('PROMO', 3), ('SMALL', 4), ('STANDARD', 5)) t(ftype, k) WHERE (((c_custkey % 63 + 1) >> t.k) & 1) = 1) GROUP BY 1) s ON s.profile_id = o.user_id JOIN maps m ON m.profile_sig = s.profile_sig AND o.h BETWEEN m.h_lo AND m.h_hi")
def u2(spark, d):
    """Enforcement by binary search in the profiles' sorted intervals (at most one per grid cell and profile), sent once."""
    sigs, maps = personal_maps(spark, d)
    find = sqlfuncs.lookup_in(maps)
    return positions_h(spark, d, sigs).select("request_id", find("profile_sig", "h").alias("region_id")).where("region_id IS NOT NULL")


@query("u4_curve_growth_udtf", one_sql("uniform", 8, final="SELECT region_id, h_lo, h_hi, (SELECT status FROM status) AS status FROM m"))
def u4(spark, d):
    sqlfuncs.register(spark)
    c = ip.cells(spark, d, "uniform", 8)
    c.select(F.lit("p").alias("sig"), hilbert_index(F.col("gx"), F.col("gy"), 6).alias("h"), "mass", F.when(F.col("ftype") == ip.PLACE, F.col("mass")).otherwise(F.lit(0)).cast("long").alias("sens"), F.lit(1).cast("long").alias("num"), F.lit(10).cast("long").alias("den")).createOrReplaceTempView("udtf_cells")
    return spark.sql("SELECT region_id, h_lo, h_hi, status FROM curve_growth(TABLE(udtf_cells) PARTITION BY sig ORDER BY h)")


@query("u5_rect_cells", f"SELECT feature_id, gx, gy FROM {sq.raster(sq.features(N, ip.PITCH, 15))}")
def u5(spark, d):
    sqlfuncs.register(spark)
    ip.places(spark, d, 15).createOrReplaceTempView("udtf_places")
    return spark.sql("SELECT feature_id, c.gx, c.gy FROM udtf_places, LATERAL rect_cells(x0, y0, x1, y1) c")


def on_grid(space, density):
    """The cells of a grid source, with their observed mass where the source has them reachable."""
    seen = density.select("gx", "gy", F.col("mass").alias("seen"))
    return space.join(seen, ["gx", "gy"], "left").withColumn("mass", F.when(F.col("mass") > 0, F.coalesce("seen", F.lit(0).cast("long"))).otherwise(F.lit(0).cast("long"))).drop("seen")


@query("src_grid", f"SELECT gx, gy, CASE WHEN (gx + gy) % 2 = 0 THEN coalesce(d.mass, 0) ELSE 0 END AS mass FROM {sq.grid(N)} g LEFT JOIN {EV} d USING (gx, gy) WHERE gx >= 10 AND gx < 20")
def src_grid(spark, d):
    grid_source.register(spark)
    space = spark.read.format("cloakgrid").option("side", N).option("density", "checker").load().where("gx >= 10 AND gx < 20")
    return on_grid(space, ip.density(spark, d, "events"))


@query("src_grid_curve", f"SELECT h, gx, gy, coalesce(d.mass, 0) AS mass FROM {sq.hilbert(sq.grid(N), 6)} g LEFT JOIN {EV} d USING (gx, gy) WHERE h >= 100 AND h < 1000")
def src_grid_curve(spark, d):
    grid_source.register(spark)
    space = spark.read.format("cloakgrid").option("side", N).option("order", "hilbert").load().where("h >= 100 AND h < 1000")
    return on_grid(space, ip.density(spark, d, "events")).select("h", "gx", "gy", "mass")


@query("src_csv_features", f"SELECT feature_id, ftype, x0, y0, x1, y1 FROM {sq.features(N, ip.PITCH, 15)}")
def src_csv(spark, d):
    """Places written as CSV and read back."""
    path = f"{shared_dir(spark)}/semcloak/features-{uuid.uuid4().hex}"
    tables.write_rows(ip.places(spark, d, 15, one_type=None), path, "csv")
    return tables.read_features(spark, path, "csv")


@query("src_json_profiles", f"SELECT profile_id, ftype, num, den FROM {PERSONAL}")
def src_json(spark, d):
    """Profiles written as JSON and read back."""
    path = f"{shared_dir(spark)}/semcloak/profiles-{uuid.uuid4().hex}"
    tables.write_rows(personal(spark, d), path, "json")
    return tables.read_profiles(spark, path, "json")


def _streamed(spark, d):
    raw = spark.read.parquet(f"{d}/events.parquet")
    return spark.readStream.schema(raw.schema).parquet(f"{d}/events.parquet*")


def _table(spark, df, mode):
    return st.run_once(df, "s" + uuid.uuid4().hex, mode, f"{shared_dir(spark)}/semcloak/stream-{uuid.uuid4().hex}")


@query("t1_enforce_stream", one_sql(final=f"SELECT e.event_id, CASE WHEN m.region_id IS NULL THEN 'exact' ELSE 'region' END AS kind, m.region_id FROM {sq.hilbert(sq.events(N), 6)} e LEFT JOIN m ON e.h BETWEEN h_lo AND h_hi"))
def t1(spark, d):
    from semcloak.grid import event_positions

    p = ip.with_h(event_positions(_streamed(spark, d), N)).withColumn("profile_sig", F.lit("p"))
    return _table(spark, st.enforce_stream(p, one_map(spark, d)).select("event_id", "kind", "region_id"), "append")


@query("t2_tumbling_counts", "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, count(*) AS n FROM events GROUP BY 1")
def t2(spark, d):
    e = _streamed(spark, d).withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", "1 hour")
    return _table(spark, e.groupBy(F.window("ts", "1 day").alias("w")).agg(F.count("*").alias("n")), "complete").select(F.date_format("w.start", "yyyy-MM-dd").alias("day"), "n")


@query("t3_sliding_counts", "SELECT strftime(s, '%Y-%m-%d %H') AS start, count(*) AS n FROM (SELECT date_trunc('hour', ts) - to_hours(CAST(k AS BIGINT)) AS s FROM events, range(6) r(k)) GROUP BY 1")
def t3(spark, d):
    e = _streamed(spark, d).withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", "1 hour")
    return _table(spark, e.groupBy(F.window("ts", "6 hours", "1 hour").alias("w")).agg(F.count("*").alias("n")), "complete").select(F.date_format("w.start", "yyyy-MM-dd HH").alias("start"), "n")


#: Windows that a watermark of a day has closed when all events are in.
_CLOSED = "(SELECT max(ts) - INTERVAL 1 DAY FROM events)"


def _movers(spark, d):
    from semcloak.grid import event_positions

    return event_positions(_streamed(spark, d).withColumn("ts", F.col("ts").cast("timestamp")), N)


@query("t2_daily_density", f"SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, gx, gy, count(DISTINCT mover_id) AS mass FROM {sq.events(N)} WHERE date_trunc('day', ts) + INTERVAL 1 DAY <= {_CLOSED} GROUP BY 1, 2, 3")
def t2_density(spark, d):
    """Distinct movers per cell and day, streamed: each day once, when it has closed."""
    return _table(spark, st.daily_density_exact(_movers(spark, d), "1 day"), "append").select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "gx", "gy", "mass")


@query("t3_sliding_density", f"SELECT strftime(s, '%Y-%m-%d %H') AS start, gx, gy, count(DISTINCT mover_id) AS mass FROM (SELECT gx, gy, mover_id, date_trunc('hour', ts) - to_hours(CAST(k AS BIGINT)) AS s FROM {sq.events(N)}, range(6) r(k)) WHERE s + INTERVAL 6 HOUR <= {_CLOSED} GROUP BY 1, 2, 3")
def t3_density(spark, d):
    """Distinct movers per cell in windows of six hours that begin every hour, streamed."""
    return _table(spark, st.density_exact(_movers(spark, d), "6 hours", "1 hour", "1 day"), "append").select(F.date_format("window.start", "yyyy-MM-dd HH").alias("start"), "gx", "gy", "mass")


@query("t8_update_counts", f"SELECT gx, gy, count(*) AS n FROM {sq.events(N)} GROUP BY 1, 2")
def t8_update(spark, d):
    """Observations per cell in update mode: the newest row of each cell."""
    counts = _movers(spark, d).groupBy("gx", "gy").agg(F.count("*").alias("n"))
    return st.run_once(counts, "s" + uuid.uuid4().hex, "update", f"{shared_dir(spark)}/semcloak/stream-{uuid.uuid4().hex}", ("gx", "gy"))


@query("t4_sessions", "SELECT user_id, count(*) AS sessions, CAST(sum(n) AS BIGINT) AS disclosures FROM (SELECT user_id, s, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, (lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) IS NULL OR ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) >= INTERVAL 30 MINUTE)::INT AS fresh FROM events)) GROUP BY 1, 2) GROUP BY 1")
def t4(spark, d):
    e = _streamed(spark, d).withColumn("ts", F.col("ts").cast("timestamp"))
    return _table(spark, st.disclosure_sessions(e), "complete").groupBy("user_id").agg(F.count("*").alias("sessions"), F.sum("disclosures").alias("disclosures"))


@query("u3_sens_agg", f"SELECT gx // 8 AS band, CASE WHEN sum(mass) > 0 THEN CAST(sum(CASE WHEN ftype = '{ip.PLACE}' THEN mass ELSE 0 END) AS DOUBLE) / CAST(sum(mass) AS DOUBLE) ELSE 0 END AS psens FROM {ONE} GROUP BY 1")
def u3(spark, d):
    return ip.cells(spark, d).groupBy(F.floor(F.col("gx") / 8).alias("band")).agg(sqlfuncs.sens_agg(F.col("mass"), F.col("ftype"), ip.PLACE).alias("psens"))


@query("e12_ascii", one_sql(final=f"SELECT gy, string_agg(CASE WHEN s AND c THEN '#' WHEN c THEN '+' WHEN s THEN 'x' ELSE '.' END, '' ORDER BY gx) AS line FROM (SELECT g.gx, g.gy, EXISTS (SELECT 1 FROM {sq.raster(sq.features(N, ip.PITCH, 12))} f WHERE f.gx = g.gx AND f.gy = g.gy) AS s, EXISTS (SELECT 1 FROM m WHERE g.h BETWEEN h_lo AND h_hi) AS c FROM {sq.hilbert(sq.grid(N), 6)} g) GROUP BY 1"))
def e12(spark, d):
    """The map as text, one line per grid row."""
    covered = map_cells(one_map(spark, d)).select("h", F.lit(True).alias("covered"))
    places = rasterise(ip.places(spark, d)).select("gx", "gy", F.lit(True).alias("sensitive"))
    c = ip.with_h(all_cells(spark, N)).join(covered, "h", "left").join(places, ["gx", "gy"], "left")
    return ascii_rows(c.select("gx", "gy", F.coalesce("sensitive", F.lit(False)).alias("sensitive"), F.coalesce("covered", F.lit(False)).alias("covered")), N)
