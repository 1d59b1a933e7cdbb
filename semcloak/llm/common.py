"""Shared pieces of the training-data operators."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from semcloak.runtime import ship


_BATCH = "spark.sql.execution.arrow.maxRecordsPerBatch"


def prepare(spark: SparkSession) -> None:
    """Ship the package; where the session has the default Arrow batch of 10,000 rows, make it 1,000.

    Rows are whole texts here: 10,000 of them are tens of MB in the JVM and in each Python worker at once.
    """
    ship(spark)
    if spark.conf.get(_BATCH) == "10000":
        spark.conf.set(_BATCH, "1000")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    prepare(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def row_key(*names: str) -> Column:
    """128 bits (a struct of two longs) for the content of the named columns, nulls told apart from every value.

    Equal rows share it, so that facts about a text can be joined back to each of its rows.
    """
    parts = []
    for n in names:
        parts += [F.col(n).isNull(), F.coalesce(F.col(n).cast("string"), F.lit(""))]
    return F.struct(F.xxhash64(*parts).alias("a"), F.xxhash64(F.lit("second"), *reversed(parts)).alias("b"))
