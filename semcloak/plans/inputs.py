"""The inputs of the registered queries, as DataFrames: positions, densities, places, cells."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from semcloak import density as dn
from semcloak import features as ft
from semcloak import grid as gr
from semcloak.curve import hilbert_index

N, PITCH = 64, 8
ORDER = 6
PLACE = "place"


def movers(spark: SparkSession, d: str, n: int = N) -> DataFrame:
    return gr.event_positions(gr.table(spark, d, "events"), n)


def suppliers(spark: SparkSession, d: str, n: int = N) -> DataFrame:
    return gr.lineitem_positions(gr.table(spark, d, "lineitem"), n)


def requests(spark: SparkSession, d: str, n: int = N) -> DataFrame:
    return gr.order_positions(gr.table(spark, d, "orders"), n)


def density(spark: SparkSession, d: str, kind: str, n: int = N, salt: int = 0) -> DataFrame:
    if kind == "events":
        return dn.observed_density(movers(spark, d, n))
    if kind == "lineitem":
        return dn.observed_density(suppliers(spark, d, n))
    if kind == "attraction":
        return dn.attraction_density(dn.attraction_points(gr.table(spark, d, "supplier"), n, salt), n, 8 if n == 64 else max(2, n // 25))
    return dn.uniform_density(spark, n)


def visits(positions: DataFrame) -> DataFrame:
    """(gx, gy, n): how often each cell that occurs was visited."""
    return positions.groupBy("gx", "gy").agg(F.count("*").alias("n"))


def places(spark: SparkSession, d: str, count: int = 12, n: int = N, pitch: int = PITCH, size=4, salt: int = 0, one_type: str | None = PLACE) -> DataFrame:
    return ft.features_from_part(gr.table(spark, d, "part"), n, pitch, count, size, salt, one_type)


def cells(spark: SparkSession, d: str, kind: str = "events", count: int = 12, n: int = N, pitch: int = PITCH, size=4, salt: int = 0, one_type: str | None = PLACE) -> DataFrame:
    return ft.cell_table(density(spark, d, kind, n, salt), ft.rasterise(places(spark, d, count, n, pitch, size, salt, one_type)))


def with_h(df: DataFrame, n: int = N) -> DataFrame:
    return df.withColumn("h", hilbert_index(F.col("gx"), F.col("gy"), max(1, (n - 1).bit_length())))


def prefs(spark: SparkSession, *rows: tuple[str, int, int], sig: str = "p") -> DataFrame:
    return spark.createDataFrame([(sig, *r) for r in rows], "profile_sig string, ftype string, num long, den long")
