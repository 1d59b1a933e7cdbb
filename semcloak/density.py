"""Position densities as integer masses per cell. A cell without a row, or with mass 0, is unreachable."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from semcloak.grid import all_cells


def uniform_density(spark: SparkSession, side: int) -> DataFrame:
    return all_cells(spark, side).withColumn("mass", F.lit(1).cast("long"))


def default_radius(side: int, points: int) -> int:
    """Radius at which discs of all points cover a cell about five times on average."""
    return max(1, round((4.8 * side * side / (3.141592653589793 * max(1, points))) ** 0.5))


def attraction_points(supplier: DataFrame, side: int, salt: int = 0) -> DataFrame:
    """(point_id, cx, cy, weight): places spread by a multiplicative hash of the supplier key."""
    spread = lambda add, odd: F.floor(F.pmod((F.col("s_suppkey") + add + 100003 * salt) * F.lit(odd), F.lit(1 << 32)) * side / F.lit(1 << 32))
    return supplier.select(F.col("s_suppkey").alias("point_id"), spread(1, 2654435761).alias("cx"), spread(7, 2246822519).alias("cy"), (1 + F.floor((F.col("s_acctbal") + 1000) / 1100)).alias("weight"))


def attraction_density(points: DataFrame, side: int, radius: int, shape: str = "disc", by: tuple[str, ...] = ()) -> DataFrame:
    """Each point adds its weight to the cells of its area of influence; overlapping areas add up.

    ``shape``: disc or square. ``by``: further key columns of ``points`` that separate densities.
    """
    d = F.explode(F.sequence(F.lit(-radius), F.lit(radius)))
    spread = points.select(*by, "cx", "cy", "weight", d.alias("dx")).select(*by, "cx", "cy", "weight", "dx", d.alias("dy"))
    if shape == "disc":
        spread = spread.where(F.col("dx") * F.col("dx") + F.col("dy") * F.col("dy") <= radius * radius)
    cell = spread.select(*by, (F.col("cx") + F.col("dx")).alias("gx"), (F.col("cy") + F.col("dy")).alias("gy"), "weight")
    return cell.where(F.col("gx").between(0, side - 1) & F.col("gy").between(0, side - 1)).groupBy(*by, "gx", "gy").agg(F.sum("weight").alias("mass"))


def observed_density(positions: DataFrame, by: tuple[str, ...] = (), approx: bool = False, rsd: float = 0.05) -> DataFrame:
    """Distinct movers per cell (null is no mover). Movers are made distinct per cell first, so that a crowded cell spreads over tasks."""
    if approx:
        return positions.groupBy(*by, "gx", "gy").agg(F.approx_count_distinct("mover_id", rsd).alias("mass"))
    return positions.select(*by, "gx", "gy", "mover_id").distinct().groupBy(*by, "gx", "gy").agg(F.count("mover_id").alias("mass"))


def interpolate(positions: DataFrame) -> DataFrame:
    """Positions plus the cells on the straight way to the mover's next snapshot (ties in time: by cell)."""
    w = Window.partitionBy("mover_id").orderBy("ts", "gx", "gy")
    p = positions.select("mover_id", "ts", "gx", "gy", F.lead("gx").over(w).alias("nx"), F.lead("gy").over(w).alias("ny"))
    steps = F.greatest(F.lit(1), F.coalesce(F.greatest(F.abs(F.col("nx") - F.col("gx")), F.abs(F.col("ny") - F.col("gy"))), F.lit(1)))
    p = p.withColumn("steps", steps.cast("long")).withColumn("k", F.explode(F.sequence(F.lit(0).cast("long"), F.col("steps") - 1)))
    way = lambda a, b: F.floor((2 * F.col(a) * F.col("steps") + 2 * F.col("k") * (F.coalesce(F.col(b), F.col(a)) - F.col(a)) + F.col("steps")) / (2 * F.col("steps")))
    return p.select("mover_id", "ts", way("gx", "nx").alias("gx"), way("gy", "ny").alias("gy"))


def normalise(cells: DataFrame) -> DataFrame:
    """Adds prob = mass / total mass."""
    total = cells.agg(F.sum("mass").alias("total"))
    return cells.join(F.broadcast(total)).withColumn("prob", F.col("mass") / F.col("total")).drop("total")  # one row is sent


def density_histogram(cells: DataFrame, bins: int, by: tuple[str, ...] = ()) -> DataFrame:
    """(bin, n_cells): cells by share of the largest mass, bins 1 to ``bins`` of equal width."""
    top = F.broadcast(cells.groupBy(*by).agg(F.max("mass").alias("top")))
    joined = cells.join(top, list(by)) if by else cells.join(top)
    b = F.least(F.lit(bins).cast("long"), F.floor(F.col("mass") * bins / F.col("top")) + 1).alias("bin")
    return joined.select(*by, b).groupBy(*by, "bin").agg(F.count("*").alias("n_cells"))


def density_grey(cells: DataFrame, levels: int) -> DataFrame:
    """(gx, gy, grey): darker (higher) for more frequented cells."""
    top = F.broadcast(cells.agg(F.max("mass").alias("top")))
    return cells.join(top).select("gx", "gy", F.floor(F.col("mass") * (levels - 1) / F.col("top")).alias("grey"))


def slot_density(positions: DataFrame, slot: Column) -> DataFrame:
    """One density per time slot: (slot, gx, gy, mass)."""
    return observed_density(positions.withColumn("slot", slot), by=("slot",))


def mask_density(cells: DataFrame, excluded: list[str]) -> DataFrame:
    """The density of an audience that cannot enter places of the excluded types."""
    return cells.withColumn("mass", F.when(F.col("ftype").isin(excluded), F.lit(0).cast("long")).otherwise(F.col("mass")))


def smooth_density(density: DataFrame, side: int, alpha: int) -> DataFrame:
    """Every cell of the grid with mass + alpha, so that unvisited does not mean unreachable."""
    grid = all_cells(density.sparkSession, side)
    return grid.join(density, ["gx", "gy"], "left").select("gx", "gy", (F.coalesce("mass", F.lit(0).cast("long")) + alpha).alias("mass"))
