"""Partitions of the grid, merging, and whether any map can exist."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from semcloak.sensitivity import satisfies


def adjacent_pairs(partition: DataFrame) -> DataFrame:
    """(a, b) with a < b: elements with a common border. ``partition``: (gx, gy, element)."""
    right = partition.select((F.col("gx") - 1).alias("gx"), "gy", F.col("element").alias("other"))
    up = partition.select("gx", (F.col("gy") - 1).alias("gy"), F.col("element").alias("other"))
    pairs = partition.join(right.unionByName(up), ["gx", "gy"]).where("element <> other")
    return pairs.select(F.least("element", "other").alias("a"), F.greatest("element", "other").alias("b")).distinct()


def merge_elements(partition: DataFrame, a: Column, b: Column) -> DataFrame:
    """The derived partition in which element b has become part of a."""
    return partition.withColumn("element", F.when(F.col("element") == b, a).otherwise(F.col("element")))


def is_derived(coarse: DataFrame, fine: DataFrame) -> DataFrame:
    """One row (derived): whether every element of ``fine`` lies inside one element of ``coarse``."""
    both = fine.select("gx", "gy", F.col("element").alias("f")).join(coarse.select("gx", "gy", F.col("element").alias("c")), ["gx", "gy"])
    return both.groupBy("f").agg((F.count_distinct("c") == 1).alias("one")).agg(F.bool_and("one").alias("derived"))


def max_sensitivity(partition: DataFrame, cells: DataFrame, ftype: str) -> DataFrame:
    """(sens_mass, mass) of the element with the largest sensitivity (ties: larger mass)."""
    at = partition.join(cells.select("gx", "gy", "mass", "ftype"), ["gx", "gy"], "left")
    m = F.coalesce("mass", F.lit(0).cast("long"))
    e = at.groupBy("element").agg(F.sum(F.when(F.col("ftype") == ftype, m).otherwise(0)).alias("sens_mass"), F.sum(m).alias("mass")).where("mass > 0")
    return e.agg(F.max(F.struct((F.col("sens_mass") / F.col("mass")).alias("r"), "mass", "sens_mass")).alias("t")).select("t.sens_mass", "t.mass", F.col("t.r").alias("psens"))


def feasible(cells: DataFrame, prefs: DataFrame, strict: bool = False) -> DataFrame:
    """(profile_sig, feasible): whether the whole space meets a profile's bounds, the necessary condition for a map.

    ``prefs``: (profile_sig, ftype, num, den). One aggregate over the cells, whatever the number of profiles.
    """
    by_type = cells.groupBy("ftype").agg(F.sum("mass").alias("s"))
    total = by_type.agg(F.sum("s").alias("total"))
    p = prefs.join(F.broadcast(by_type), "ftype", "left").join(F.broadcast(total))  # one row per type, one in all
    return p.groupBy("profile_sig").agg(F.bool_and(satisfies(F.coalesce("s", F.lit(0).cast("long")), F.col("total"), F.col("num"), F.col("den"), strict)).alias("feasible"))
