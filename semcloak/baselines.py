"""Cloaks that know nothing of places, and bounds to compare with."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from semcloak.runtime import ship


def block_cloak(positions: DataFrame, block: int) -> DataFrame:
    """Each position becomes the aligned square block that contains it: adds bx, by."""
    return positions.withColumn("bx", F.floor(F.col("gx") / block)).withColumn("by", F.floor(F.col("gy") / block))


def jitter_cloak(positions: DataFrame, side: int, key: Column, grid: int, seed: int = 0) -> DataFrame:
    """A square of ``side`` cells at a hashed offset around the position, kept inside the grid: adds x0, y0, x1, y1."""
    offset = lambda odd: F.floor(F.pmod((key + 1 + 100003 * seed) * F.lit(odd), F.lit(1 << 32)) * side / F.lit(1 << 32))
    low = lambda c, odd: F.least(F.lit(grid - side).cast("long"), F.greatest(F.lit(0).cast("long"), F.col(c) - offset(odd)))
    out = positions.withColumn("x0", low("gx", 2654435761)).withColumn("y0", low("gy", 2246822519))
    return out.withColumn("x1", F.col("x0") + side - 1).withColumn("y1", F.col("y0") + side - 1)


def k_anon_cloak(positions: DataFrame, k: int, order: int) -> DataFrame:
    """The smallest quadtree block with at least k distinct movers: adds level (0: a cell, order: everything), bx, by.

    Positions with no such block (fewer than k movers in all) have a null level.
    """
    levels = F.explode(F.sequence(F.lit(0), F.lit(order))).alias("level")
    at = positions.select("mover_id", "gx", "gy").distinct().select("mover_id", "gx", "gy", levels)
    at = at.select("mover_id", "level", F.expr("shiftright(gx, level)").alias("bx"), F.expr("shiftright(gy, level)").alias("by")).distinct()
    big = at.groupBy("level", "bx", "by").agg(F.count("*").alias("movers")).where(F.col("movers") >= k)
    cells = positions.select("gx", "gy").distinct().select("gx", "gy", levels).select("gx", "gy", "level", F.expr("shiftright(gx, level)").alias("bx"), F.expr("shiftright(gy, level)").alias("by"))
    best = cells.join(big, ["level", "bx", "by"]).groupBy("gx", "gy").agg(F.min(F.struct("level", "bx", "by", "movers")).alias("b")).select("gx", "gy", "b.*")
    return positions.join(best, ["gx", "gy"], "left")


def k_anon_filter(map_cells: DataFrame, positions: DataFrame, k: int) -> DataFrame:
    """(profile_sig, region_id, movers, anonymous): regions with at least k distinct movers. Both sides carry h."""
    inside = map_cells.join(positions.select("h", "mover_id").distinct(), "h").groupBy("profile_sig", "region_id").agg(F.count_distinct("mover_id").alias("movers"))
    every = map_cells.select("profile_sig", "region_id").distinct()
    return every.join(inside, ["profile_sig", "region_id"], "left").withColumn("movers", F.coalesce("movers", F.lit(0).cast("long"))).withColumn("anonymous", F.col("movers") >= k)


def merge_to_k(segments: list[tuple[int, int, bool, list]], k: int) -> list[tuple[int, int, int]]:
    """(h_lo, h_hi, movers known) of the regions that hold k movers. ``segments``: all of a curve in order, (h_lo, h_hi, region or
    gap, up to k of its movers).

    A region short of movers takes the following gaps and regions whole until it has them; at the curve's end it takes the preceding
    ones. A union of valid regions and of cells outside all regions meets the preferences, so what grows stays a valid cloak.
    """
    left: list[tuple[int, int, bool, set]] = []
    open_ = None
    for lo, hi, region, movers in segments:
        if open_:
            open_ = (open_[0], hi, True, open_[3] | set(movers))
        elif region:
            open_ = (lo, hi, True, set(movers))
        else:
            left.append((lo, hi, False, set(movers)))
        if open_ and len(open_[3]) >= k:
            left.append(open_)
            open_ = None
    while open_ and left and len(open_[3]) < k:
        before = left.pop()
        open_ = (before[0], open_[1], True, open_[3] | before[3])
    if open_ and len(open_[3]) >= k:
        left.append(open_)
    return [(lo, hi, len(movers)) for lo, hi, region, movers in left if region]


def k_anon_grow(maps: DataFrame, positions: DataFrame, k: int, size: int) -> DataFrame:
    """(profile_sig, region_id, h_lo, h_hi, movers): interval maps over a curve of ``size`` cells grown until each region holds k movers.

    ``movers`` counts up to what was looked at, at least k. A profile whose curve has fewer than k movers in all has one row with null
    bounds. Of each segment's movers k at most travel, whatever their number: they tell whether a union of segments has k.
    """
    ship(maps.sparkSession)
    regions = maps.where("h_lo IS NOT NULL").select("profile_sig", "h_lo", "h_hi")
    order = Window.partitionBy("profile_sig").orderBy("h_lo")
    after = regions.select("profile_sig", (F.col("h_hi") + 1).alias("h_lo"), (F.coalesce(F.lead("h_lo").over(order), F.lit(size)) - 1).alias("h_hi"))
    first = regions.groupBy("profile_sig").agg((F.min("h_lo") - 1).alias("h_hi")).select("profile_sig", F.lit(0).cast("long").alias("h_lo"), "h_hi")
    segments = regions.withColumn("region", F.lit(True)).unionByName(after.unionByName(first).where("h_lo <= h_hi").withColumn("region", F.lit(False)))
    cells = segments.select("profile_sig", F.col("h_lo").alias("seg"), F.explode(F.sequence("h_lo", "h_hi")).alias("h"))
    movers = cells.join(positions.select("h", "mover_id").distinct(), "h").select("profile_sig", "seg", F.col("mover_id").cast("string").alias("mover")).distinct()
    few = movers.withColumn("_r", F.row_number().over(Window.partitionBy("profile_sig", "seg").orderBy("mover"))).where(F.col("_r") <= k).groupBy("profile_sig", "seg").agg(F.collect_list("mover").alias("movers"))
    rows = segments.join(few.withColumnRenamed("seg", "h_lo"), ["profile_sig", "h_lo"], "left")

    def grow(table: pa.Table) -> pa.Table:
        table = table.sort_by("h_lo")
        got = merge_to_k([(r["h_lo"], r["h_hi"], r["region"], r["movers"] or []) for r in table.to_pylist()], k) or [(None, None, None)]
        sig = table.column("profile_sig")[0].as_py()
        lo, hi, n = (pa.array(x, pa.int64()) for x in zip(*got, strict=True))
        return pa.table({"profile_sig": pa.array([sig] * len(got), pa.string()), "region_id": pa.array(range(len(got)) if got[0][0] is not None else [None], pa.int64()), "h_lo": lo, "h_hi": hi, "movers": n})

    return rows.groupBy("profile_sig").applyInArrow(grow, "profile_sig string, region_id long, h_lo long, h_hi long, movers long")


def whole_space(cells: DataFrame, ftype: str) -> DataFrame:
    """(sens_mass, mass) of the whole space: the coarsest map there is."""
    return cells.agg(F.sum(F.when(F.col("ftype") == ftype, F.col("mass")).otherwise(0)).alias("sens_mass"), F.sum("mass").alias("mass"))


def area_lower_bound(cells: DataFrame, prefs: DataFrame) -> DataFrame:
    """(ftype, min_cells): cells of equal mass that any map needs, S / bound rounded up. ``prefs``: (ftype, num, den)."""
    s = cells.where("mass > 0").groupBy("ftype").agg(F.count("*").alias("s"))
    return prefs.join(F.broadcast(s), "ftype").select("ftype", F.ceil(F.col("s") * F.col("den") / F.col("num")).alias("min_cells"))  # one row per type


def ranked_overlap(region_cells: DataFrame, rank: str = "rank") -> DataFrame:
    """What an observer who knows the ranking leaves of each region: every cell goes to its first region."""
    w = Window.partitionBy("gx", "gy").orderBy(rank)
    return region_cells.withColumn("_r", F.row_number().over(w)).where("_r = 1").drop("_r")
