"""Checks that a finished map holds what it promises."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from semcloak.enforce import map_cells


def audit_disjoint(maps: DataFrame) -> DataFrame:
    """(profile_sig, region_id) of intervals that begin before an earlier one of the map has ended."""
    w = Window.partitionBy("profile_sig").orderBy("h_lo", "h_hi").rowsBetween(Window.unboundedPreceding, -1)
    return maps.where("h_lo IS NOT NULL").withColumn("_e", F.max("h_hi").over(w)).where("h_lo <= _e").select("profile_sig", "region_id")


def audit_disjoint_rect(cells_of_regions: DataFrame) -> DataFrame:
    return cells_of_regions.groupBy("profile_sig", "gx", "gy").agg(F.count("*").alias("claims")).where("claims > 1")


def audit_cover(maps: DataFrame, cells: DataFrame, prefs: DataFrame) -> DataFrame:
    """Reachable cells (with h) of a profile's types that no region of its map holds; maps without regions count as such."""
    must = prefs.select("profile_sig", "ftype").join(cells.where("mass > 0").select("h", "ftype"), "ftype")
    return must.join(map_cells(maps).select("profile_sig", "h"), ["profile_sig", "h"], "left_anti")


def audit_position_independence(df: DataFrame, position_columns: tuple[str, ...] = ("user_id", "request_id", "ts")) -> bool:
    """Whether no column of a user's position appears in the plan that generates a map."""
    plan = df._jdf.queryExecution().optimizedPlan().toString()
    return not any(f"{c}#" in plan for c in position_columns)
