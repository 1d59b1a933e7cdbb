"""Linear orders of grid cells as Catalyst expressions: Hilbert, Z-order, row by row.

The curve is built bit by bit from the top. With (x, y) the cell in the current square and (a, b) its top bits, the
quarter's place on the curve is 3a xor b; if b = 0 the rest is reflected when a = 1 and then transposed.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from semcloak.grid import all_cells


def hilbert_index(gx: Column, gy: Column, order: int) -> Column:
    """0-based position of a cell on the Hilbert curve over 2^order x 2^order cells."""
    start = F.struct(gx.cast("long").alias("x"), gy.cast("long").alias("y"), F.lit(0).cast("long").alias("d"))
    bits = F.sequence(F.lit(order - 1), F.lit(0), F.lit(-1))

    def step(s: Column, k: Column) -> Column:
        top = lambda c: F.getbit(c, k).cast("long")
        a, b = top(s["x"]), top(s["y"])
        rest = F.call_function("shiftleft", F.lit(1).cast("long"), k) - 1
        u, v = s["x"].bitwiseAND(rest), s["y"].bitwiseAND(rest)
        flip = lambda c: F.when((b == 0) & (a == 1), rest - c).otherwise(c)
        x, y = flip(u), flip(v)
        quarter = (3 * a).bitwiseXOR(b)
        d = s["d"] * 4 + quarter
        return F.struct(F.when(b == 0, y).otherwise(x).alias("x"), F.when(b == 0, x).otherwise(y).alias("y"), d.alias("d"))

    return F.aggregate(bits, start, step)["d"]


def hilbert_cell(h: Column, order: int) -> Column:
    """struct(gx, gy) of the cell at a position of the curve: quarters from the smallest square up."""
    start = F.struct(F.lit(0).cast("long").alias("x"), F.lit(0).cast("long").alias("y"), h.cast("long").alias("rest"))
    levels = F.sequence(F.lit(0), F.lit(order - 1))

    def step(s: Column, k: Column) -> Column:
        size = F.call_function("shiftleft", F.lit(1).cast("long"), k)
        a = F.floor(s["rest"] / 2).bitwiseAND(F.lit(1))
        b = s["rest"].bitwiseXOR(a).bitwiseAND(F.lit(1).cast("long"))
        flip = lambda c: F.when((b == 0) & (a == 1), size - 1 - c).otherwise(c)
        x, y = flip(s["x"]), flip(s["y"])
        nx, ny = F.when(b == 0, y).otherwise(x), F.when(b == 0, x).otherwise(y)
        return F.struct((nx + size * a).alias("x"), (ny + size * b).alias("y"), F.floor(s["rest"] / 4).alias("rest"))

    last = F.aggregate(levels, start, step)
    return F.struct(last["x"].alias("gx"), last["y"].alias("gy"))


def zorder_index(gx: Column, gy: Column, order: int) -> Column:
    """Bits of gx and gy interleaved."""
    total = F.lit(0).cast("long")
    for k in range(order):
        total = total + F.getbit(gx.cast("long"), F.lit(k)).cast("long") * (1 << (2 * k)) + F.getbit(gy.cast("long"), F.lit(k)).cast("long") * (2 << (2 * k))
    return total


def row_index(gx: Column, gy: Column, order: int) -> Column:
    return gy.cast("long") * (1 << order) + gx.cast("long")


CURVES = {"hilbert": hilbert_index, "zorder": zorder_index, "rowmajor": row_index}


def curve_adjacency(spark: SparkSession, side: int, curve: str = "hilbert", cells: DataFrame | None = None) -> DataFrame:
    """(steps, not_adjacent): how many steps of the curve leave the common border. Runs on equi-joined neighbours,
    so no single task sorts the curve.

    ``cells``: distinct (gx, gy) between which steps are judged, by default all that the curve covers.
    """
    order = max(1, (side - 1).bit_length())
    at = (all_cells(spark, 1 << order) if cells is None else cells.select("gx", "gy").where("gx IS NOT NULL AND gy IS NOT NULL")).withColumn("h", CURVES[curve](F.col("gx"), F.col("gy"), order))
    nxt = at.select((F.col("h") - 1).alias("before"), F.col("gx").alias("nx"), F.col("gy").alias("ny"))
    # h is never null here; with plain equality Spark would test that on every row below the cells' aggregate
    step = F.abs(F.col("gx") - F.col("nx")) + F.abs(F.col("gy") - F.col("ny"))
    return at.join(nxt, F.col("h").eqNullSafe(F.col("before"))).agg(F.count("*").alias("steps"), F.sum((step != 1).cast("long")).alias("not_adjacent"))
