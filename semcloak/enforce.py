"""Run-time enforcement: a position inside a cloak region is replaced by the region."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def attach_signature(positions: DataFrame, signatures: DataFrame, user: str = "user_id") -> DataFrame:
    """Adds profile_sig; users without a profile have none."""
    return positions.join(signatures.withColumnRenamed("profile_id", user), user, "left")


def _disclosed(rows: DataFrame) -> DataFrame:
    inside = F.col("region_id").isNotNull()
    return rows.withColumn("kind", F.when(inside, "region").otherwise("exact")).withColumn("out_gx", F.when(~inside, F.col("gx"))).withColumn("out_gy", F.when(~inside, F.col("gy")))


def _levels(regions: DataFrame, bits: int) -> DataFrame:
    """Adds ``level``: the least k for which an interval spans at most 2^bits + 1 buckets of 2^(bits (k + 1)) positions."""
    length = F.col("h_hi") - F.col("h_lo")
    level = F.lit(0)
    for k in range(1, -(-62 // bits)):
        level = F.when(length >= F.lit(1 << bits * (k + 1)), k).otherwise(level) if bits * (k + 1) < 63 else level
    return regions.withColumn("level", level)


def enforce_curve(positions: DataFrame, maps: DataFrame, strategy: str = "bucket", bits: int = 6, salts: int = 1) -> DataFrame:
    """Positions (..., profile_sig, gx, gy, h) with kind, region_id and the disclosed cell (exact ones only).

    ``bucket``: both sides meet on (profile_sig, bucket of the curve); an interval stands in each bucket it spans, and long
    intervals use wider buckets, so that none stands in more than 2^bits + 1 of them. Every width in use is a join of its own. A bucket
    that holds most positions is split by the adaptive planner, or by ``salts``, which deals positions and repeats intervals.
    ``asof``: per (profile_sig, 2^(2 bits) positions) both sides are merged in curve order and the last interval's start is carried
    forward; an interval that reaches in from before stands at the bucket's begin.
    Neither compares every position with every interval.
    """
    regions = maps.where("h_lo IS NOT NULL").select("profile_sig", "region_id", "h_lo", "h_hi")
    if strategy == "bucket":
        leveled = _levels(regions, bits)
        levels = sorted(r.level for r in leveled.select("level").distinct().collect())  # a handful
        out, found = positions, F.lit(None).cast("long")
        if salts > 1:
            out = out.withColumn("_salt", F.pmod(F.xxhash64(*positions.columns), F.lit(salts)))
        for k in levels or [0]:
            width = min(bits * (k + 1), 62)
            wide = leveled.where(F.col("level") == k).select("profile_sig", F.col("region_id").alias(f"_r{k}"), "h_lo", "h_hi", F.explode(F.sequence(F.shiftright("h_lo", width), F.shiftright("h_hi", width))).alias("bucket"))
            if salts > 1:
                wide = wide.withColumn("_salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(salts - 1).cast("long"))))
            p, r = out.withColumn("_bucket", F.shiftright("h", width)).alias("p"), wide.alias("r")
            within = (F.col("p.profile_sig") == F.col("r.profile_sig")) & (F.col("p._bucket") == F.col("r.bucket")) & F.col("p.h").between(F.col("r.h_lo"), F.col("r.h_hi"))
            if salts > 1:
                within = within & (F.col("p._salt") == F.col("r._salt"))
            out = p.join(r, within, "left").select(*[f"p.{c}" for c in out.columns], f"r._r{k}")
            found = F.coalesce(found, F.col(f"_r{k}"))  # regions of a profile are disjoint: one width finds it
        return _disclosed(out.withColumn("region_id", found).select(*positions.columns, "region_id"))
    if strategy != "asof":
        raise ValueError(strategy)
    width = 2 * bits
    spans = regions.withColumn("_b", F.explode(F.sequence(F.shiftright("h_lo", width), F.shiftright("h_hi", width))))
    marks = spans.select("profile_sig", "_b", F.greatest("h_lo", F.shiftleft("_b", width)).alias("h"), F.lit(0).alias("_k"), F.struct("region_id", "h_hi").alias("_r"))
    both = positions.withColumn("_k", F.lit(1)).withColumn("_b", F.shiftright("h", width)).withColumn("_p", F.struct(*positions.columns)).select("profile_sig", "_b", "h", "_k", "_p").unionByName(marks, allowMissingColumns=True)
    last = F.last("_r", ignorenulls=True).over(Window.partitionBy("profile_sig", "_b").orderBy("h", "_k").rowsBetween(Window.unboundedPreceding, 0))
    seen = both.withColumn("_l", last).where("_k = 1")
    return _disclosed(seen.select("_p.*", F.when(F.col("_p.h") <= F.col("_l.h_hi"), F.col("_l.region_id")).alias("region_id")))


def rect_cells(maps: DataFrame, tile: int) -> DataFrame:
    """Regions (profile_sig, region_id, x0, y0, x1, y1) by the tiles they meet: adds tx, ty."""
    t = lambda c: F.floor(F.col(c) / tile)
    return maps.where("x0 IS NOT NULL").withColumn("tx", F.explode(F.sequence(t("x0"), t("x1")))).withColumn("ty", F.explode(F.sequence(t("y0"), t("y1"))))


def enforce_rect(positions: DataFrame, maps: DataFrame, tile: int = 8) -> DataFrame:
    """As enforce_curve for rectangle maps; both sides meet on (profile_sig, tile)."""
    p = positions.withColumn("tx", F.floor(F.col("gx") / tile)).withColumn("ty", F.floor(F.col("gy") / tile)).alias("p")
    r = rect_cells(maps.select("profile_sig", "region_id", "x0", "y0", "x1", "y1"), tile).alias("r")
    within = (F.col("p.profile_sig") == F.col("r.profile_sig")) & (F.col("p.tx") == F.col("r.tx")) & (F.col("p.ty") == F.col("r.ty")) & F.col("p.gx").between(F.col("r.x0"), F.col("r.x1")) & F.col("p.gy").between(F.col("r.y0"), F.col("r.y1"))
    return _disclosed(p.join(r, within, "left").select(*[f"p.{c}" for c in positions.columns], "r.region_id"))


def map_cells(maps: DataFrame) -> DataFrame:
    """(profile_sig, region_id, h) of every cell of interval maps."""
    return maps.where("h_lo IS NOT NULL").select("profile_sig", "region_id", F.explode(F.sequence("h_lo", "h_hi")).alias("h"))
