"""Map and cell files: partitioned Parquet, packed bytes for small devices, text forms."""

from __future__ import annotations

import struct

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def write_maps(maps: DataFrame, path: str, version: int, layout: str = "per_profile", signatures: DataFrame | None = None) -> None:
    """``per_profile``: one folder per grid version, files clustered by signature (device-independent maps).
    ``per_user``: one row per user with the user's packed map."""
    if layout == "per_profile":
        maps.withColumn("grid_version", F.lit(version)).repartition("profile_sig").sortWithinPartitions("profile_sig", "region_id").write.partitionBy("grid_version").mode("append").parquet(path)
    elif layout == "per_user":
        signatures.join(pack_curve(maps), "profile_sig").withColumn("grid_version", F.lit(version)).write.partitionBy("grid_version").mode("append").parquet(path)
    else:
        raise ValueError(layout)


def read_maps(spark: SparkSession, path: str, version: int | None = None) -> DataFrame:
    """Maps of one grid version, by default the newest one. Only that version's folder is read."""
    maps = spark.read.parquet(path)
    if version is None:
        version = maps.agg(F.max("grid_version")).first()[0]
    return maps.where(F.col("grid_version") == version)


def _int_bytes(c: Column) -> Column:
    """Four big-endian bytes of an integer below 2^31."""
    return F.unhex(F.lpad(F.hex(c.cast("long")), 8, "0"))


def pack_curve(maps: DataFrame) -> DataFrame:
    """(profile_sig, packed): eight bytes per interval, in curve order."""
    one = F.concat(_int_bytes(F.col("h_lo")), _int_bytes(F.col("h_hi")))
    rows = maps.where("h_lo IS NOT NULL").groupBy("profile_sig").agg(F.array_sort(F.collect_list(F.hex(one))).alias("p"))
    return rows.select("profile_sig", F.unhex(F.array_join("p", "")).alias("packed"))


def pack_rect(maps: DataFrame) -> DataFrame:
    """(profile_sig, packed): sixteen bytes per rectangle."""
    one = F.concat(*[_int_bytes(F.col(c)) for c in ("x0", "y0", "x1", "y1")])
    rows = maps.where("x0 IS NOT NULL").groupBy("profile_sig").agg(F.array_sort(F.collect_list(F.hex(one))).alias("p"))
    return rows.select("profile_sig", F.unhex(F.array_join("p", "")).alias("packed"))


def unpack_curve(data: bytes) -> list[tuple[int, int]]:
    """On the device: the intervals of a packed map."""
    return [struct.unpack_from(">2i", data, k) for k in range(0, len(data), 8)]


def unpack_rect(data: bytes) -> list[tuple[int, int, int, int]]:
    return [struct.unpack_from(">4i", data, k) for k in range(0, len(data), 16)]


def write_cells(cells: DataFrame, path: str, parts: int) -> None:
    """Cells with h, range-partitioned and sorted along the curve, so that files cover compact regions."""
    cells.repartitionByRange(parts, "h").sortWithinPartitions("h").write.mode("overwrite").parquet(path)
