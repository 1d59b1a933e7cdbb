"""The sensitivity metric, the predicates built on it, and prefix sums that make it cheap.

All sums are integers. A region with mass M and mass S in places of a type meets the bound num / den exactly if
den * S - num * M <= 0; M = 0 meets every bound. Products need den, num <= 10^6 and M <= 9 * 10^12.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

#: Types that are broadcast at most.
MOST_TYPES = 10_000


def region_mass(cells: DataFrame, region_cells: DataFrame) -> DataFrame:
    """(region_id, mass) of regions given as (region_id, gx, gy)."""
    return region_cells.join(cells.select("gx", "gy", "mass"), ["gx", "gy"], "left").groupBy("region_id").agg(F.sum(F.coalesce("mass", F.lit(0).cast("long"))).alias("mass"))


def is_reachable(mass: Column) -> Column:
    return mass > 0


def sensitivity(region_cells: DataFrame, cells: DataFrame, types: DataFrame | None = None) -> DataFrame:
    """(region_id, ftype, sens_mass, mass, psens) for every region and each of the types (default: all in the cells)."""
    types = cells.select("ftype").where("ftype IS NOT NULL").distinct() if types is None else types
    at = region_cells.join(cells.select("gx", "gy", "mass", "ftype"), ["gx", "gy"], "left").withColumn("mass", F.coalesce("mass", F.lit(0).cast("long")))
    by_type = at.groupBy("region_id", "ftype").agg(F.sum("mass").alias("m"))
    total = by_type.groupBy("region_id").agg(F.sum("m").alias("mass"))
    # regions x types: a row is due for each pair; the list of types is sent only if it is short
    every = total.crossJoin(F.broadcast(types) if types.count() <= MOST_TYPES else types)
    s = every.join(by_type, ["region_id", "ftype"], "left").select("region_id", "ftype", F.coalesce("m", F.lit(0).cast("long")).alias("sens_mass"), "mass")
    return s.withColumn("psens", psens(F.col("sens_mass"), F.col("mass")))


def psens(sens_mass: Column, mass: Column) -> Column:
    return F.when(mass > 0, sens_mass / mass).otherwise(F.lit(0.0))


def satisfies(sens_mass: Column, mass: Column, num: Column, den: Column, strict: bool = False) -> Column:
    """Whether a region meets a bound; with ``strict`` equality fails (unless the region is unreachable)."""
    excess = den * sens_mass - num * mass
    return (excess < 0) | (mass == 0) if strict else excess <= 0


def is_sensitive(region_cells: DataFrame, cells: DataFrame, prefs: DataFrame) -> DataFrame:
    """Ids of regions that meet space of a type in the preferences."""
    places = cells.join(prefs.select("ftype").distinct(), "ftype", "left_semi").select("gx", "gy")
    return region_cells.join(places, ["gx", "gy"], "left_semi").select("region_id").distinct()


def cloak_check(region_cells: DataFrame, cells: DataFrame, prefs: DataFrame, strict: bool = False) -> DataFrame:
    """(region_id, sensitive, satisfied, is_cloak) of each region under one profile's preferences (ftype, num, den)."""
    s = sensitivity(region_cells, cells, prefs.select("ftype").distinct()).join(F.broadcast(prefs.select("ftype", "num", "den")), "ftype")
    met = s.groupBy("region_id").agg(F.bool_and(satisfies(F.col("sens_mass"), F.col("mass"), F.col("num"), F.col("den"), strict)).alias("satisfied"))
    touched = is_sensitive(region_cells, cells, prefs).withColumn("sensitive", F.lit(True))
    return met.join(touched, "region_id", "left").select("region_id", F.coalesce("sensitive", F.lit(False)).alias("sensitive"), "satisfied").withColumn("is_cloak", F.col("sensitive") & F.col("satisfied"))


def privacy_preserving(disclosures: DataFrame, cells: DataFrame, prefs: DataFrame, good_regions: DataFrame) -> DataFrame:
    """Disclosures (request_id, kind, gx, gy, region_id) with ``preserving``: an exact position outside places of the
    profile's types, or a region among the valid ones."""
    places = cells.join(prefs.select("ftype").distinct(), "ftype", "left_semi").select("gx", "gy", F.lit(True).alias("inside"))
    good = good_regions.select("region_id", F.lit(True).alias("good"))
    d = disclosures.join(places, ["gx", "gy"], "left").join(good, "region_id", "left")
    return d.withColumn("preserving", F.when(F.col("kind") == "exact", F.col("inside").isNull()).otherwise(F.col("good").isNotNull())).drop("inside", "good")


def summed_area(cells: DataFrame, side: int) -> DataFrame:
    """(gx, gy, total): sum of mass over all cells up to (gx, gy), for a grid with a row for every cell.

    Rows and columns are summed in windows of ``side`` cells each; no window spans the grid.
    """
    by_col = Window.partitionBy("gx").orderBy("gy").rowsBetween(Window.unboundedPreceding, 0)
    by_row = Window.partitionBy("gy").orderBy("gx").rowsBetween(Window.unboundedPreceding, 0)
    return cells.select("gx", "gy", F.sum("mass").over(by_col).alias("c")).select("gx", "gy", F.sum("c").over(by_row).alias("total"))


def rect_mass(rects: DataFrame, sat: DataFrame) -> DataFrame:
    """Mass of rectangles (feature_id, x0, y0, x1, y1) from four corners of a summed-area table."""
    corner = F.explode(F.array(*[F.struct(F.lit(s).alias("sign"), F.col(x).cast("long").alias("gx"), F.col(y).cast("long").alias("gy")) for s, x, y in ((1, "x1", "y1"), (-1, "xb", "y1"), (-1, "x1", "yb"), (1, "xb", "yb"))]))
    c = rects.withColumn("xb", F.col("x0") - 1).withColumn("yb", F.col("y0") - 1).select("feature_id", corner.alias("c")).select("feature_id", "c.*")
    return c.join(sat, ["gx", "gy"], "left").groupBy("feature_id").agg(F.sum(F.col("sign") * F.coalesce("total", F.lit(0).cast("long"))).alias("mass"))


def two_level_prefix(rows: DataFrame, position: str, value: Column, name: str, block: int) -> DataFrame:
    """Running sum of ``value`` by ``position`` without a window over everything: a window inside each block of
    positions, plus the sum of all earlier blocks (one row per block)."""
    b = F.floor(F.col(position) / block).alias("_b")
    rows = rows.withColumn("_v", value).withColumn("_b", b)
    sums = rows.groupBy("_b").agg(F.sum("_v").alias("_s"))
    before = sums.select("_b", (F.sum("_s").over(Window.orderBy("_b")) - F.col("_s")).alias("_before"))
    inside = F.sum("_v").over(Window.partitionBy("_b").orderBy(position).rowsBetween(Window.unboundedPreceding, 0))
    return rows.withColumn("_in", inside).join(before, "_b").withColumn(name, F.col("_in") + F.col("_before")).drop("_b", "_v", "_in", "_before")


def curve_prefix(cells: DataFrame, num: int, den: int, block: int = 1 << 16) -> DataFrame:
    """(h, g): the deficit series den * S(0..h) - num * M(0..h) of one preference. Input (h, mass, sens)."""
    return two_level_prefix(cells.select("h", "mass", "sens"), "h", den * F.col("sens") - num * F.col("mass"), "g", block).select("h", "g")
