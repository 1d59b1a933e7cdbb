"""Accuracy and cost measures of maps, and inference audits of disclosures."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from semcloak.sensitivity import psens


def curve_measures(maps: DataFrame, by: tuple[str, ...] = ("profile_sig",)) -> DataFrame:
    """(regions, cells, avg_cells, map_bytes, status) per map; 8 bytes a region."""
    size = F.col("h_hi") - F.col("h_lo") + 1
    return _measures(maps.withColumn("_n", size), by, 8)


def rect_measures(maps: DataFrame, by: tuple[str, ...] = ("profile_sig",)) -> DataFrame:
    """The same for rectangle maps; 16 bytes a region."""
    size = (F.col("x1") - F.col("x0") + 1) * (F.col("y1") - F.col("y0") + 1)
    return _measures(maps.withColumn("_n", size), by, 16)


def _measures(maps: DataFrame, by: tuple[str, ...], width: int) -> DataFrame:
    m = maps.groupBy(*by).agg(F.count("_n").alias("regions"), F.coalesce(F.sum("_n"), F.lit(0).cast("long")).alias("cells"), F.max("status").alias("status"))
    return m.withColumn("avg_cells", F.when(F.col("regions") > 0, F.col("cells") / F.col("regions"))).withColumn("map_bytes", F.col("regions") * width)


def over_draws(measures: DataFrame, by: tuple[str, ...]) -> DataFrame:
    """Means over repetitions with other draws, and the share of runs that did not end in a proper map."""
    return measures.groupBy(*by).agg(
        F.count("*").alias("runs"), F.sum("regions").alias("regions"), F.sum("cells").alias("cells"), F.avg(F.col("status").isin("DEGENERATE", "INFEASIBLE").cast("double")).alias("degeneration")
    ).withColumn("avg_cells", F.when(F.col("regions") > 0, F.col("cells") / F.col("regions")))


def max_residual(maps: DataFrame) -> DataFrame:
    """(profile_sig, ftype, sens_mass, mass) of each map's most sensitive region by type."""
    r = maps.where("mass > 0").select("profile_sig", "mass", F.explode("sens").alias("ftype", "s"))
    top = F.max(F.struct((F.col("s") / F.col("mass")).alias("r"), F.col("mass").alias("mass"), F.col("s").alias("s")))
    return r.groupBy("profile_sig", "ftype").agg(top.alias("t")).select("profile_sig", "ftype", F.col("t.s").alias("sens_mass"), F.col("t.mass").alias("mass"), F.col("t.r").alias("psens"))


def posterior(region_cells: DataFrame, cells: DataFrame, ftype: str) -> DataFrame:
    """(region_id, sens_mass, mass, psens): what an observer who knows the cells' masses concludes from a region."""
    at = region_cells.join(cells.select("gx", "gy", "mass", "ftype"), ["gx", "gy"])
    s = at.groupBy("region_id").agg(F.sum(F.when(F.col("ftype") == ftype, F.col("mass")).otherwise(F.lit(0).cast("long"))).alias("sens_mass"), F.sum("mass").alias("mass"))
    return s.withColumn("psens", psens(F.col("sens_mass"), F.col("mass")))


def breach_rate(judged: DataFrame, num: int, den: int) -> DataFrame:
    """(n, breaches) of disclosures with (sens_mass, mass): those above the bound."""
    return judged.agg(F.count("*").alias("n"), F.coalesce(F.sum((den * F.col("sens_mass") > num * F.col("mass")).cast("long")), F.lit(0).cast("long")).alias("breaches"))


def cloaked_share(disclosures: DataFrame) -> DataFrame:
    return disclosures.agg(F.count("*").alias("n"), F.coalesce(F.sum((F.col("kind") == "region").cast("long")), F.lit(0).cast("long")).alias("cloaked"))


def profile_leak(disclosures: DataFrame, region_types: DataFrame) -> DataFrame:
    """(user_id, n_regions, ftype): types found in every region that a user disclosed.

    ``region_types``: (profile_sig, region_id, ftype).
    """
    seen = disclosures.where("kind = 'region'").select("user_id", "profile_sig", "region_id").distinct()
    n = seen.groupBy("user_id").agg(F.count("*").alias("n_regions"))
    t = seen.join(region_types, ["profile_sig", "region_id"]).groupBy("user_id", "ftype").agg(F.count("*").alias("m"))
    return t.join(n, "user_id").where("m = n_regions").select("user_id", "n_regions", "ftype")


def timed(action: Callable[[], object]) -> tuple[object, float]:
    """Result and wall-clock milliseconds."""
    began = time.perf_counter()
    out = action()
    return out, (time.perf_counter() - began) * 1000
