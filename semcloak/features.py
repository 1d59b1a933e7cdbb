"""Places: typed rectangles and cell sets, their placement on the grid, their cells."""

from __future__ import annotations

import random
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from semcloak.runtime import ship

RECT = ("x0", "y0", "x1", "y1")


def features_from_part(part: DataFrame, side: int, pitch: int, count: int | Column, size: int | Column = 4, salt: int | Column = 0, one_type: str | None = None, keep: tuple[str, ...] = ()) -> DataFrame:
    """Disjoint rectangles from ``part``: each key has a slot of pitch x pitch cells and a jitter inside it.

    Takes the ``count`` keys from salt * count on (keys less than the number of slots apart have different slots).
    ``size``: fixed side, or a column, at most the pitch. ``keep``: further columns of ``part``, such as those that tell runs apart.
    """
    per_row = side // pitch
    slots = per_row * per_row
    size = F.lit(size) if isinstance(size, int) else size
    key = F.col("p_partkey")
    slot = F.pmod(key * 7919, F.lit(slots))
    p = part.where((key >= salt * count) & (key < (salt + 1) * count)).withColumn("size", size.cast("long")).withColumn("slot", slot.cast("long"))
    x0 = F.col("slot") % per_row * pitch + (key * 31) % (pitch - F.col("size") + 1)
    y0 = F.floor(F.col("slot") / per_row) * pitch + (key * 17) % (pitch - F.col("size") + 1)
    typed = F.lit(one_type) if one_type else F.col("p_type")
    p = p.select(*keep, key.alias("feature_id"), typed.alias("ftype"), x0.cast("long").alias("x0"), y0.cast("long").alias("y0"), F.col("size"))
    return p.select(*keep, "feature_id", "ftype", "x0", "y0", (F.col("x0") + F.col("size") - 1).alias("x1"), (F.col("y0") + F.col("size") - 1).alias("y1"))


def size_class(part_size: Column) -> Column:
    """Side 1 to 10 from sizes 1 to 50."""
    return F.floor((part_size - 1) / 5) + 1


def binomial_side(key: Column, n: int = 9, percent: int = 50) -> Column:
    """1 + the number of successes in n trials of the given chance, drawn from a hash of the key."""
    total = F.lit(1).cast("long")
    for k in range(n):
        total = total + F.when(F.pmod((key + 1 + 100003 * k) * F.lit(2654435761), F.lit(1 << 32)) * 100 < F.lit(percent * (1 << 32)), 1).otherwise(0)
    return total


def rasterise(features: DataFrame) -> DataFrame:
    """(feature_id, ftype, gx, gy): the cells of rectangles."""
    return features.select("feature_id", "ftype", "y0", "y1", F.explode(F.sequence("x0", "x1")).alias("gx")).select("feature_id", "ftype", "gx", F.explode(F.sequence("y0", "y1")).alias("gy"))


def overlapping_cells(feature_cells: DataFrame) -> DataFrame:
    """Cells claimed by more than one feature."""
    return feature_cells.groupBy("gx", "gy").agg(F.count("*").alias("claims")).where("claims > 1")


def resolve_overlaps(feature_cells: DataFrame, priority: Column) -> DataFrame:
    """Every cell keeps its first claimant by priority (then id): the inner place punches a hole in the outer one."""
    w = Window.partitionBy("gx", "gy").orderBy(priority, "feature_id")
    return feature_cells.withColumn("_r", F.row_number().over(w)).where("_r = 1").drop("_r")


def drop_conflicts(features: DataFrame) -> DataFrame:
    """Features none of whose cells a feature with a smaller id claims."""
    cells = rasterise(features)
    w = Window.partitionBy("gx", "gy").orderBy("feature_id")
    losers = cells.withColumn("_r", F.row_number().over(w)).where("_r > 1").select("feature_id").distinct()
    return features.join(losers, "feature_id", "left_anti")


def random_squares(side: int, count: int, size: int, seed: int, reachable: set[tuple[int, int]] | None = None) -> list[tuple[int, int, int, int]]:
    """``count`` disjoint squares at seeded random places, by rejection sampling; fewer where no place is found in 1000 tries each."""
    rng, taken, out, tries = random.Random(seed), set(), [], 0
    while len(out) < count and tries < 1000 * count:
        tries += 1
        x, y = rng.randrange(side - size + 1), rng.randrange(side - size + 1)
        cells = {(x + i, y + j) for i in range(size) for j in range(size)}
        if not cells & taken and (reachable is None or cells <= reachable):
            taken |= cells
            out.append((x, y, x + size - 1, y + size - 1))
    return out


def random_features(spark: SparkSession, side: int, count: int, size: int, seed: int, ftype: str = "place", reachable: set[tuple[int, int]] | None = None) -> DataFrame:
    """``random_squares`` as places (``count`` rows at the driver).

    ``reachable``: cells that may be used, all if None.
    """
    rows = [(k, ftype, *r) for k, r in enumerate(random_squares(side, count, size, seed, reachable))]
    return spark.createDataFrame(rows, "feature_id long, ftype string, x0 long, y0 long, x1 long, y1 long")


def random_features_among(cells: DataFrame, side: int, count: int, size: int, seed: int, ftype: str = "place") -> DataFrame:
    """``random_squares`` as places that use only cells of ``cells`` (gx, gy), such as those that were visited.

    The distinct cells, at most side * side, meet in one task; nothing comes to the driver.
    """
    ship(cells.sparkSession)
    inside = cells.where(F.col("gx").between(0, side - 1) & F.col("gy").between(0, side - 1)).select("gx", "gy").distinct()
    names = ("feature_id", "ftype", *RECT)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in batch.column("at").to_pylist():
                rows = [(k, ftype, *r) for k, r in enumerate(random_squares(side, count, size, seed, {(c["gx"], c["gy"]) for c in at}))]
                kinds = [pa.string() if n == "ftype" else pa.int64() for n in names]
                yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], t) for k, t in enumerate(kinds)], names)

    return inside.agg(F.collect_list(F.struct("gx", "gy")).alias("at")).mapInArrow(run, ", ".join(f"{n} {'string' if n == 'ftype' else 'long'}" for n in names))


def bounding_boxes(feature_cells: DataFrame) -> DataFrame:
    return feature_cells.groupBy("feature_id", "ftype").agg(F.min("gx").alias("x0"), F.min("gy").alias("y0"), F.max("gx").alias("x1"), F.max("gy").alias("y1"))


def split_quadrants(features: DataFrame, depth: int = 1) -> DataFrame:
    """Every rectangle in four (halves rounded up to the left and below; empty quarters dropped), ``depth`` times.

    Pieces are numbered: 4 * feature_id + quarter.
    """
    for _ in range(depth):
        mx, my = F.col("x0") + F.ceil((F.col("x1") - F.col("x0") + 1) / 2), F.col("y0") + F.ceil((F.col("y1") - F.col("y0") + 1) / 2)
        quarter = lambda k, a, b, c, d: F.struct((F.col("feature_id") * 4 + k).alias("feature_id"), a.alias("x0"), b.alias("y0"), c.alias("x1"), d.alias("y1"))
        four = F.array(
            quarter(0, F.col("x0"), F.col("y0"), mx - 1, my - 1), quarter(1, mx, F.col("y0"), F.col("x1"), my - 1), quarter(2, F.col("x0"), my, mx - 1, F.col("y1")), quarter(3, mx, my, F.col("x1"), F.col("y1"))
        )
        features = features.select("ftype", F.explode(four).alias("q")).select("q.feature_id", "ftype", "q.x0", "q.y0", "q.x1", "q.y1").where("x0 <= x1 AND y0 <= y1")
    return features


def coverage(feature_cells: DataFrame, side: int) -> DataFrame:
    """(sensitive_cells, cells): the share of space that places cover."""
    return feature_cells.select("gx", "gy").distinct().agg(F.count("*").alias("sensitive_cells")).withColumn("cells", F.lit(side * side).cast("long"))


def cell_table(density: DataFrame, feature_cells: DataFrame) -> DataFrame:
    """(gx, gy, mass, ftype, feature_id) of every cell that has mass or is part of a place."""
    return density.join(feature_cells, ["gx", "gy"], "full").select("gx", "gy", F.coalesce("mass", F.lit(0).cast("long")).alias("mass"), "ftype", "feature_id")
