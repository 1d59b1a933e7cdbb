"""The reference space as a regular grid, and how given tables map to its cells."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


@dataclass(frozen=True)
class GridSpec:
    """A square grid of ``side`` cells; ``order`` is the order of the smallest curve that covers it."""

    side: int

    @property
    def order(self) -> int:
        return max(1, (self.side - 1).bit_length())

    @property
    def padded(self) -> int:
        return 1 << self.order

    @property
    def cells(self) -> int:
        return self.side * self.side


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _div(a: Column, b: int) -> Column:
    """Integer division towards zero, as the oracles have it."""
    return (a / F.lit(b)).cast("long")


def _days(c: str) -> Column:
    return F.datediff(F.col(c), F.lit("1995-01-01").cast("date")).cast("long")


def event_positions(events: DataFrame, side: int) -> DataFrame:
    """Skewed observations: (mover_id, ts, gx, gy)."""
    k = F.get_json_object("props", "$.k").cast("long")
    return events.select(F.col("user_id").alias("mover_id"), "ts", F.least(F.lit(side - 1).cast("long"), F.floor(F.col("value") * side / 256)).alias("gx"), _div(k * side, 100).alias("gy"), "event_id")


def lineitem_positions(lineitem: DataFrame, side: int) -> DataFrame:
    """Near-uniform observations by supplier: (mover_id, ts, gx, gy)."""
    return lineitem.select(F.col("l_suppkey").alias("mover_id"), F.col("l_shipdate").alias("ts"), _div(_days("l_shipdate") * side, 2500).alias("gx"), F.floor((F.col("l_extendedprice") - 900) * side / 104100).alias("gy"))


def order_positions(orders: DataFrame, side: int) -> DataFrame:
    """Requests to be cloaked: (request_id, user_id, ts, gx, gy)."""
    return orders.select(F.col("o_orderkey").alias("request_id"), F.col("o_custkey").alias("user_id"), F.col("o_orderdate").alias("ts"), _div(_days("o_orderdate") * side, 2500).alias("gx"), F.floor(F.col("o_totalprice") * side / 500000).alias("gy"))


def vector_positions(embeddings: DataFrame, side: int) -> DataFrame:
    """Bell-shaped points with a label: (vec_id, label, gx, gy)."""
    place = lambda k: F.greatest(F.lit(0).cast("long"), F.least(F.lit(side - 1).cast("long"), F.floor((F.col("embedding")[k].cast("double") + 0.5) * side)))
    return embeddings.select("vec_id", "label", place(0).alias("gx"), place(1).alias("gy"))


def all_cells(spark: SparkSession, side: int) -> DataFrame:
    """(gx, gy) of every cell of the grid."""
    return spark.range(side * side).select((F.col("id") % side).alias("gx"), _div(F.col("id"), side).alias("gy"))
