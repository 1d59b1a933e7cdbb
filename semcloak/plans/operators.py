"""Registered queries: the surrounding relational operators on this engine's tables."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql.window import Window

from semcloak import density as dn
from semcloak import features as ft
from semcloak import grid as gr
from semcloak.plans import inputs as ip
from semcloak.plans import sqltext as sq
from semcloak.plans.catalog import query
from semcloak.plans.model import CELLS, EV, LI, SLOT, TYPED, slot, typed_cells

N = ip.N


def typed(spark, d):
    return typed_cells(spark, d).where("ftype IS NOT NULL")


@query("op_semi", f"SELECT gx, gy, mass FROM {EV} e WHERE EXISTS (SELECT 1 FROM {TYPED} f WHERE f.gx = e.gx AND f.gy = e.gy)")
def op_semi(spark, d):
    return ip.density(spark, d, "events").join(ft.rasterise(ip.places(spark, d, 15)), ["gx", "gy"], "left_semi")


@query("op_anti", f"SELECT gx, gy FROM {TYPED} f WHERE NOT EXISTS (SELECT 1 FROM {EV} e WHERE f.gx = e.gx AND f.gy = e.gy)")
def op_anti(spark, d):
    return ft.rasterise(ip.places(spark, d, 15)).select("gx", "gy").join(ip.density(spark, d, "events"), ["gx", "gy"], "left_anti")


@query("op_asof", f"SELECT o.request_id, (SELECT max(e.ts) FROM {sq.events(N)} e WHERE e.mover_id = o.user_id AND date_diff('day', DATE '2024-01-01', CAST(e.ts AS DATE)) <= o.request_id % 30) AS seen FROM {sq.orders(N)} o")
def op_asof(spark, d):
    """Each request's latest earlier observation of its user: both sides merged in time order, no pairwise comparison."""
    e = ip.movers(spark, d).select(F.col("mover_id").alias("user_id"), F.datediff("ts", F.lit("2024-01-01").cast("date")).cast("long").alias("day"), "ts")
    r = ip.requests(spark, d).select("request_id", "user_id", (F.col("request_id") % 30).alias("day"))
    both = e.withColumn("k", F.lit(0)).unionByName(r.withColumn("k", F.lit(1)), allowMissingColumns=True)
    w = Window.partitionBy("user_id").orderBy("day", "k").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("seen", F.max("ts").over(w)).where("k = 1").select("request_id", "seen")


@query("op_interval", f"SELECT g.request_id, r.id AS band FROM {sq.hilbert(sq.orders(N), 6)} g JOIN (SELECT id, id * 97 AS lo, id * 97 + 60 AS hi FROM range(40) t(id)) r ON g.h BETWEEN r.lo AND r.hi")
def op_interval(spark, d):
    bands = spark.range(40).select(F.col("id").alias("band"), (F.col("id") * 97).alias("lo"), (F.col("id") * 97 + 60).alias("hi"))
    wide = bands.withColumn("b", F.explode(F.sequence(F.shiftright("lo", 6), F.shiftright("hi", 6))))
    return ip.with_h(ip.requests(spark, d)).withColumn("b", F.shiftright("h", 6)).join(wide, "b").where(F.col("h").between(F.col("lo"), F.col("hi"))).select("request_id", "band")


SLOTS = f"(SELECT s.slot, c.ftype, s.mass FROM {sq.density(SLOT, 'slot, ')} s JOIN {TYPED} c USING (gx, gy))"


def slots(spark, d):
    return dn.slot_density(ip.movers(spark, d), slot()).join(ft.rasterise(ip.places(spark, d, 15, one_type=None)), ["gx", "gy"]).select("slot", "ftype", "mass")


@query("op_cube", f"SELECT slot, ftype, CAST(sum(mass) AS BIGINT) AS mass FROM {SLOTS} GROUP BY CUBE (slot, ftype)")
def op_cube(spark, d):
    return slots(spark, d).cube("slot", "ftype").agg(F.sum("mass").alias("mass"))


@query("op_rollup", f"SELECT slot, ftype, CAST(sum(mass) AS BIGINT) AS mass FROM {SLOTS} GROUP BY ROLLUP (slot, ftype)")
def op_rollup(spark, d):
    return slots(spark, d).rollup("slot", "ftype").agg(F.sum("mass").alias("mass"))


@query("op_grouping_sets", f"SELECT slot, ftype, count(*) AS n FROM {SLOTS} GROUP BY GROUPING SETS ((slot), (ftype))")
def op_grouping_sets(spark, d):
    return slots(spark, d).groupingSets([["slot"], ["ftype"]], "slot", "ftype").agg(F.count("*").alias("n"))


@query("op_pivot", f"SELECT ftype, CAST(sum(mass) FILTER (WHERE slot = 'day') AS BIGINT) AS day, CAST(sum(mass) FILTER (WHERE slot = 'night') AS BIGINT) AS night FROM {SLOTS} GROUP BY 1")
def op_pivot(spark, d):
    return slots(spark, d).groupBy("ftype").pivot("slot", ["day", "night"]).agg(F.sum("mass"))


@query("op_unpivot", f"SELECT ftype, slot, CAST(sum(mass) AS BIGINT) AS mass FROM {SLOTS} GROUP BY 1, 2")
def op_unpivot(spark, d):
    return op_pivot(spark, d).unpivot("ftype", ["day", "night"], "slot", "mass").where("mass IS NOT NULL")


A, B = f"(SELECT gx, gy FROM {EV} WHERE mass >= 5)", f"(SELECT gx, gy FROM {LI} WHERE mass >= 14)"


def two_sets(spark, d):
    return ip.density(spark, d, "events").where("mass >= 5").select("gx", "gy"), ip.density(spark, d, "lineitem").where("mass >= 14").select("gx", "gy")


@query("op_union", f"SELECT * FROM {A} UNION SELECT * FROM {B}")
def op_union(spark, d):
    a, b = two_sets(spark, d)
    return a.unionByName(b).distinct()


@query("op_intersect", f"SELECT * FROM {A} INTERSECT SELECT * FROM {B}")
def op_intersect(spark, d):
    a, b = two_sets(spark, d)
    return a.intersect(b)


@query("op_except", f"SELECT * FROM {A} EXCEPT SELECT * FROM {B}")
def op_except(spark, d):
    a, b = two_sets(spark, d)
    return a.subtract(b)


@query("op_rank", f"SELECT gx, gy, rank() OVER w AS r, dense_rank() OVER w AS dr, ntile(4) OVER (PARTITION BY gx ORDER BY mass DESC, gy) AS q FROM {EV} WINDOW w AS (PARTITION BY gx ORDER BY mass DESC)")
def op_rank(spark, d):
    w = Window.partitionBy("gx").orderBy(F.desc("mass"))
    t = Window.partitionBy("gx").orderBy(F.desc("mass"), "gy")
    return ip.density(spark, d, "events").select("gx", "gy", F.rank().over(w).cast("long").alias("r"), F.dense_rank().over(w).cast("long").alias("dr"), F.ntile(4).over(t).cast("long").alias("q"))


@query("op_lag", f"SELECT event_id, gx - lag(gx) OVER w AS dx, lead(gy) OVER w - gy AS dy FROM {sq.events(N)} WINDOW w AS (PARTITION BY mover_id ORDER BY event_id)")
def op_lag(spark, d):
    w = Window.partitionBy("mover_id").orderBy("event_id")
    return ip.movers(spark, d).select("event_id", (F.col("gx") - F.lag("gx").over(w)).alias("dx"), (F.lead("gy").over(w) - F.col("gy")).alias("dy"))


@query("op_frame", f"SELECT gx, gy, CAST(sum(mass) OVER (PARTITION BY gx ORDER BY gy RANGE BETWEEN 2 PRECEDING AND 2 FOLLOWING) AS BIGINT) AS near FROM {EV}")
def op_frame(spark, d):
    return ip.density(spark, d, "events").select("gx", "gy", F.sum("mass").over(Window.partitionBy("gx").orderBy("gy").rangeBetween(-2, 2)).alias("near"))


@query("op_topk", f"SELECT gx, gy, mass FROM {EV} ORDER BY mass DESC, gx, gy LIMIT 25")
def op_topk(spark, d):
    return ip.density(spark, d, "events").orderBy(F.desc("mass"), "gx", "gy").limit(25)


@query("op_json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def op_json(spark, d):
    return gr.table(spark, d, "events").select("event_id", F.from_json("props", "k long")["k"].alias("k"))


@query("op_lateral", f"SELECT f.feature_id, t.gx, t.gy, t.mass FROM {sq.features(N, ip.PITCH, 15)} f, LATERAL (SELECT gx, gy, mass FROM {EV} e WHERE e.gx BETWEEN f.x0 AND f.x1 AND e.gy BETWEEN f.y0 AND f.y1 ORDER BY mass DESC, gx, gy LIMIT 2) t")
def op_lateral(spark, d):
    """The two most visited cells of each place, by a window over its own cells."""
    c = ft.rasterise(ip.places(spark, d, 15)).join(ip.density(spark, d, "events"), ["gx", "gy"])
    w = Window.partitionBy("feature_id").orderBy(F.desc("mass"), "gx", "gy")
    return c.withColumn("r", F.row_number().over(w)).where("r <= 2").select("feature_id", "gx", "gy", "mass")


@query("op_string", "SELECT p_partkey, p_type || '/' || regexp_extract(p_brand, '([0-9]+)', 1) AS label, printf('%03d', p_size) AS size FROM part")
def op_string(spark, d):
    return gr.table(spark, d, "part").select("p_partkey", F.concat_ws("/", "p_type", F.regexp_extract("p_brand", "([0-9]+)", 1)).alias("label"), F.format_string("%03d", "p_size").alias("size"))


@query("op_date", "SELECT CAST(hour(ts) AS INT) AS hour, strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, count(*) AS n FROM events GROUP BY 1, 2")
def op_date(spark, d):
    return gr.table(spark, d, "events").groupBy(F.hour("ts").alias("hour"), F.date_format(F.date_trunc("day", "ts"), "yyyy-MM-dd").alias("day")).agg(F.count("*").alias("n"))


@query("op_taxonomy", "SELECT r_name, n_name, count(*) AS suppliers FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)")
def op_taxonomy(spark, d):
    s, n, r = (gr.table(spark, d, t) for t in ("supplier", "nation", "region"))
    j = s.join(F.broadcast(n), s.s_nationkey == n.n_nationkey).join(F.broadcast(r), n.n_regionkey == r.r_regionkey)  # nations and regions are fixed lists
    return j.rollup("r_name", "n_name").agg(F.count("*").alias("suppliers"))


@query("op_full_join", f"SELECT gx, gy, coalesce(e.mass, 0) AS seen, coalesce(c.mass, 0) AS both, ftype FROM {EV} e FULL JOIN {CELLS} c USING (gx, gy)")
def op_full_join(spark, d):
    e = ip.density(spark, d, "events").withColumnRenamed("mass", "seen")
    return e.join(typed_cells(spark, d), ["gx", "gy"], "full").select("gx", "gy", F.coalesce("seen", F.lit(0)).alias("seen"), F.coalesce("mass", F.lit(0)).alias("both"), "ftype")


#: A request is in the sample if the hash of its number falls in the share's part of 2^32; the share may depend on a stratum.
_DRAW = "(request_id + 1) * 2654435761 % 4294967296"


@query("op_sample", f"SELECT request_id, gx, gy FROM {sq.orders(N)} WHERE {_DRAW} < 4294967296 // 20")
def op_sample(spark, d):
    """A twentieth of the requests for audits: the same rows however the data are partitioned."""
    draw = F.pmod((F.col("request_id") + 1) * F.lit(2654435761), F.lit(1 << 32))
    return ip.requests(spark, d).where(draw < (1 << 32) // 20).select("request_id", "gx", "gy")


@query("op_sample_by", f"SELECT gx // 16 AS band, count(*) AS n FROM {sq.orders(N)} WHERE {_DRAW} < 4294967296 // (2 + gx // 16) GROUP BY 1")
def op_sample_by(spark, d):
    """A share of each stratum: half of the first band of columns, a third of the next, and so on."""
    draw = F.pmod((F.col("request_id") + 1) * F.lit(2654435761), F.lit(1 << 32))
    band = F.floor(F.col("gx") / 16)
    return ip.requests(spark, d).withColumn("band", band).where(draw < F.floor(F.lit(1 << 32) / (2 + F.col("band")))).groupBy("band").agg(F.count("*").alias("n"))


for _hint in ("merge", "shuffle_hash"):

    def _hinted(spark, d, hint=_hint):
        """Requests with their users' segments, both sides shuffled on the user: the plan where neither side is small."""
        c = ip.gr.table(spark, d, "customer").select(F.col("c_custkey").alias("user_id"), F.col("c_mktsegment").alias("segment"))
        return ip.requests(spark, d).join(c.hint(hint), "user_id").groupBy("segment").agg(F.count("*").alias("n"))

    query(f"op_join_{_hint}", f"SELECT c_mktsegment AS segment, count(*) AS n FROM {sq.orders(N)} JOIN customer ON c_custkey = user_id GROUP BY 1")(_hinted)
