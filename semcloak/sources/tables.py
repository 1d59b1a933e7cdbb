"""Places and profiles from and to CSV and JSON files."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from semcloak.profiles import valid_bound

FEATURES = "feature_id long, ftype string, x0 long, y0 long, x1 long, y1 long"
PROFILES = "profile_id long, ftype string, num long, den long"


def _read(spark: SparkSession, path: str, kind: str, schema: str) -> DataFrame:
    if kind not in ("csv", "json"):
        raise ValueError(f"{kind} is neither csv nor json")
    reader = spark.read.schema(schema).option("mode", "FAILFAST")
    return reader.option("header", True).csv(path) if kind == "csv" else reader.json(path)


def read_features(spark: SparkSession, path: str, kind: str = "csv") -> DataFrame:
    """Places; rows without a type, with a missing corner or with corners in the wrong order are refused when read."""
    ok = F.col("ftype").isNotNull() & (F.col("x0") <= F.col("x1")) & (F.col("y0") <= F.col("y1"))
    return _checked(_read(spark, path, kind, FEATURES), ok, "feature_id")


def read_profiles(spark: SparkSession, path: str, kind: str = "csv") -> DataFrame:
    """Profiles; rows whose bound is not strictly between 0 and 1 are refused when read."""
    return _checked(_read(spark, path, kind, PROFILES), F.col("ftype").isNotNull() & valid_bound(F.col("num"), F.col("den")), "profile_id")


def _checked(rows: DataFrame, ok, key: str) -> DataFrame:
    bad = F.raise_error(F.concat(F.lit(f"refused: {key} "), F.coalesce(F.col(key).cast("string"), F.lit("null"))))
    return rows.where(F.when(F.coalesce(ok, F.lit(False)), True).otherwise(bad.cast("boolean")))


def write_rows(rows: DataFrame, path: str, kind: str = "csv") -> None:
    writer = rows.write.mode("overwrite")
    if kind == "csv":
        writer.option("header", True).csv(path)
    elif kind == "json":
        writer.json(path)
    else:
        raise ValueError(f"{kind} is neither csv nor json")
