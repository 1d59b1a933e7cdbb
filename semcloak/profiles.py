"""Privacy profiles: bounds per place type, their signatures, and profile-level countermeasures.

A preference is (profile_id, ftype, num, den): at most num / den of a region's mass may lie in places of the type.
Bounds are strictly between 0 and 1.
"""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Bounds of the personal profiles, as hundredths.
PERSONAL_BOUNDS = (5, 10, 20)
SCALE = 1_000_000


class PrivacyProfile:
    """A user's bounds by type; built up like a profile editor would."""

    def __init__(self, prefs: dict[str, str | float | Fraction] | None = None, types: set[str] | None = None):
        self.types = types
        self.prefs: dict[str, Fraction] = {}
        for ftype, tau in (prefs or {}).items():
            self.add(ftype, tau)

    def add(self, ftype: str, tau: str | float | Fraction) -> PrivacyProfile:
        if self.types is not None and ftype not in self.types:
            raise ValueError(f"unknown type {ftype!r}")
        bound = Fraction(str(tau)).limit_denominator(SCALE)
        if not 0 < bound < 1:
            raise ValueError("a bound must lie strictly between 0 and 1")
        self.prefs[ftype] = bound
        return self

    def rows(self, profile_id: int) -> list[tuple[int, str, int, int]]:
        return [(profile_id, t, b.numerator, b.denominator) for t, b in sorted(self.prefs.items())]


PREF_SCHEMA = "profile_id long, ftype string, num long, den long"


def profiles_df(spark: SparkSession, profiles: list[PrivacyProfile]) -> DataFrame:
    return spark.createDataFrame([r for k, p in enumerate(profiles) for r in p.rows(k)], PREF_SCHEMA)


def from_map(profiles: DataFrame) -> DataFrame:
    """(profile_id, prefs MAP<type, DECIMAL>) to preference rows."""
    return profiles.select("profile_id", F.explode("prefs").alias("ftype", "tau")).select("profile_id", "ftype", F.round(F.col("tau") * SCALE).cast("long").alias("num"), F.lit(SCALE).cast("long").alias("den"))


def to_map(prefs: DataFrame) -> DataFrame:
    return prefs.groupBy("profile_id").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("ftype", (F.col("num") / F.col("den")).cast("decimal(9,6)").alias("tau"))))).alias("prefs"))


def validate(prefs: DataFrame) -> DataFrame:
    """The same rows; reading one with a bound outside (0, 1) fails."""
    ok = (F.col("num") > 0) & (F.col("num") < F.col("den"))
    return prefs.withColumn("num", F.when(ok, F.col("num")).otherwise(F.raise_error(F.lit("a bound must lie strictly between 0 and 1")).cast("long")))


def valid_bound(num: Column, den: Column) -> Column:
    return (num > 0) & (num < den)


def personal_profiles(customer: DataFrame, types: list[str]) -> DataFrame:
    """One profile per customer: which types and how strict follows from the customer key."""
    key = F.col("c_custkey")
    mask = key % (2 ** len(types) - 1) + 1
    each = F.explode(F.array(*[F.struct(F.lit(t).alias("ftype"), F.lit(k).alias("k")) for k, t in enumerate(sorted(types))]))
    p = customer.select(key.alias("profile_id"), mask.alias("mask"), each.alias("e")).where(F.getbit("mask", F.col("e.k")) == 1)
    level = (F.floor(F.col("profile_id") / (2 ** len(types) - 1)) + F.col("e.k")) % 3
    num = F.when(level == 0, PERSONAL_BOUNDS[0]).when(level == 1, PERSONAL_BOUNDS[1]).otherwise(PERSONAL_BOUNDS[2])
    return p.select("profile_id", "e.ftype", num.cast("long").alias("num"), F.lit(100).cast("long").alias("den"))


def profile_signature(prefs: DataFrame) -> DataFrame:
    """(profile_id, profile_sig): equal preference sets have equal signatures."""
    entry = F.concat_ws(":", "ftype", F.col("num").cast("string"), F.col("den").cast("string"))
    return prefs.groupBy("profile_id").agg(F.array_join(F.array_sort(F.collect_list(entry)), "|").alias("profile_sig"))


def signature_prefs(signatures: DataFrame) -> DataFrame:
    """(profile_sig, ftype, num, den) of each distinct signature, parsed from the signature itself."""
    entry = F.explode(F.split("profile_sig", r"\|")).alias("e")
    parts = F.split("e", ":")
    return signatures.select("profile_sig").distinct().select("profile_sig", entry).select("profile_sig", parts[0].alias("ftype"), parts[1].cast("long").alias("num"), parts[2].cast("long").alias("den"))


def maps_to_rebuild(wanted: DataFrame, built: DataFrame) -> DataFrame:
    """(profile_sig, grid_version) pairs that no built map covers."""
    return wanted.select("profile_sig", "grid_version").distinct().join(built, ["profile_sig", "grid_version"], "left_anti")


def system_profiles(customer: DataFrame, by_segment: DataFrame) -> DataFrame:
    """Everyone of a market segment has the segment's preferences. ``by_segment``: (segment, ftype, num, den)."""
    return customer.join(F.broadcast(by_segment), customer.c_mktsegment == by_segment.segment).select(F.col("c_custkey").alias("profile_id"), "ftype", "num", "den")  # a fixed list of segments is sent


def generalise_types(cells: DataFrame, taxonomy: DataFrame) -> DataFrame:
    """Cells with each type replaced by its group. ``taxonomy``: (ftype, parent), a small fixed list."""
    return cells.join(F.broadcast(taxonomy), "ftype", "left").withColumn("ftype", F.coalesce("parent", "ftype")).drop("parent")


def adaptive_profiles(prefs: DataFrame, visits: DataFrame, often: int) -> DataFrame:
    """Bounds halved for types that a user visited at least ``often`` times. ``visits``: (profile_id, ftype, visits)."""
    return prefs.join(visits, ["profile_id", "ftype"], "left").select("profile_id", "ftype", "num", (F.col("den") * F.when(F.col("visits") >= often, 2).otherwise(1)).alias("den"))
