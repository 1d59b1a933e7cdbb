"""The engine's functions for SQL users: scalar SQL functions, a lookup, a table function for curve growth."""

from __future__ import annotations

from array import array
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from semcloak.kernels import curve_growth as ck


def _hilbert_expression(order: int) -> str:
    """hilbert_index as one SQL expression over x and y: aggregate over the bits from the top."""
    return (
        f"aggregate(sequence({order - 1}, 0, -1), named_struct('x', x, 'y', y, 'd', 0L), (s, k) -> "
        "named_struct("
        "'x', if(getbit(s.y, k) = 0, if(getbit(s.x, k) = 1, shiftleft(1L, k) - 1 - (s.y & (shiftleft(1L, k) - 1)), s.y & (shiftleft(1L, k) - 1)), s.x & (shiftleft(1L, k) - 1)), "
        "'y', if(getbit(s.y, k) = 0, if(getbit(s.x, k) = 1, shiftleft(1L, k) - 1 - (s.x & (shiftleft(1L, k) - 1)), s.x & (shiftleft(1L, k) - 1)), s.y & (shiftleft(1L, k) - 1)), "
        "'d', s.d * 4 + ((3 * getbit(s.x, k)) ^ getbit(s.y, k)))).d"
    )


def sens_agg(mass: Column, ftype: Column, kind: str) -> Column:
    """Aggregate: sensitivity of the grouped cells with respect to a type."""
    m = F.sum(mass)
    return F.when(m > 0, F.sum(F.when(ftype == kind, mass).otherwise(0)) / m).otherwise(0.0)


@F.pandas_udf(T.LongType())
def cloak_lookup(h: pd.Series, starts: pd.Series, ends: pd.Series) -> pd.Series:
    """Region number of a curve position in a map given by its sorted starts and ends; null outside.

    One pass over all the batch's intervals. For positions in bulk use ``lookup_in``, which does not carry a map with every row.
    """
    known = (h.notna() & starts.notna()).to_numpy() & (starts.str.len().fillna(0) > 0).to_numpy()
    out = np.full(len(h), -1, np.int64)
    if known.any():
        x = h[known].to_numpy(np.int64)
        size = starts[known].str.len().to_numpy(np.int64)
        first = np.concatenate([[0], np.cumsum(size)[:-1]])
        a, b = np.concatenate(starts[known].to_numpy()), np.concatenate(ends[known].to_numpy())
        k = np.add.reduceat(a <= np.repeat(x, size), first) - 1
        out[known] = np.where((k >= 0) & (x <= b[first + np.maximum(k, 0)]), k, -1)
    return pd.Series(pd.array(out, "Int64")).mask(out < 0)


#: Intervals of all profiles that ``lookup_in`` sends to every executor at most: 24 bytes each.
MOST_INTERVALS = 4_000_000


def lookup_in(maps: DataFrame):
    """A column function (profile_sig, h) -> region_id by binary search in all profiles' intervals, sent once to each executor.

    Refuses maps of more than MOST_INTERVALS intervals; enforce.enforce_curve has no such bound.
    """
    rows = maps.where("h_lo IS NOT NULL").select("profile_sig", "h_lo", "h_hi", "region_id")
    if rows.count() > MOST_INTERVALS:
        raise ValueError(f"more than {MOST_INTERVALS} intervals; use enforce_curve")
    got = rows.orderBy("profile_sig", "h_lo").toPandas()
    names, code = np.unique(got.profile_sig.to_numpy(str), return_inverse=True)
    order = np.lexsort((got.h_lo, code))
    sent = maps.sparkSession.sparkContext.broadcast((dict(zip(names.tolist(), range(len(names)), strict=True)), *(x[order] for x in (code, got.h_lo.to_numpy(np.int64), got.h_hi.to_numpy(np.int64), got.region_id.to_numpy(np.int64)))))

    @F.pandas_udf(T.LongType())
    def find(sig: pd.Series, h: pd.Series) -> pd.Series:
        number, of, lo, hi, region = sent.value
        c = sig.map(number).fillna(-1).to_numpy(np.int64)
        x = h.fillna(-1).to_numpy(np.int64)
        first = np.searchsorted(of, c, "left")
        last = np.searchsorted(of, c, "right")
        # bisection of all rows at once, each within its profile's intervals
        low, high = first.copy(), last.copy()
        while (open_ := low < high).any():
            mid = (low + high) // 2
            right = open_ & (lo[np.minimum(mid, len(lo) - 1)] <= x)
            low, high = np.where(right, mid + 1, low), np.where(open_ & ~right, mid, high)
        at = np.maximum(low - 1, 0)
        ok = (low > first) & (x >= 0)
        ok[ok] = x[ok] <= hi[at[ok]]
        return pd.Series(pd.array(np.where(ok, region[at] if len(region) else 0, 0), "Int64")).mask(~ok)

    return find


class CurveGrowthTable:
    """SELECT * FROM curve_growth(TABLE(cells) PARTITION BY sig ORDER BY h): rows with sig, h, mass, sens, num, den.

    ``sens``, ``num`` and ``den`` are numbers, or arrays with one entry for each preference of the profile.
    """

    def __init__(self):
        self.sig, self.bound = None, None
        self.h, self.mass, self.sens = array("q"), array("q"), array("q")

    def eval(self, row) -> Iterator[tuple]:
        several = isinstance(row["num"], list)
        if self.bound is None:
            self.sig, self.bound = row["sig"], [list(x) if several else [x] for x in (row["num"], row["den"])]
        self.h.append(row["h"])
        self.mass.append(row["mass"])
        self.sens.extend(row["sens"] if several else [row["sens"]])

    def terminate(self) -> Iterator[tuple]:
        if self.h:
            h, mass, sens = (np.frombuffer(x, np.int64) for x in (self.h, self.mass, self.sens))
            num, den = (np.array(x, np.int64) for x in self.bound)
            m = ck.curve_map(mass, sens.reshape(len(h), -1).T, num, den)
            for k, (a, b) in enumerate(zip(m.lo, m.hi, strict=True)):
                yield self.sig, k, int(h[a]), int(h[b]), m.status


def register(spark: SparkSession, order: int = 6) -> None:
    """cloak_hilbert(x, y), cloak_ok(sens, mass, num, den), rect_cells(x0, y0, x1, y1), cloak_lookup, curve_growth."""
    from pyspark.sql.functions import udtf

    from semcloak.runtime import ship

    ship(spark)
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION cloak_hilbert(x BIGINT, y BIGINT) RETURNS BIGINT RETURN {_hilbert_expression(order)}")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION cloak_ok(sens BIGINT, mass BIGINT, num BIGINT, den BIGINT) RETURNS BOOLEAN RETURN den * sens - num * mass <= 0")
    spark.sql(
        "CREATE OR REPLACE TEMPORARY FUNCTION rect_cells(x0 BIGINT, y0 BIGINT, x1 BIGINT, y1 BIGINT) RETURNS TABLE (gx BIGINT, gy BIGINT) RETURN SELECT a.gx, b.gy FROM (SELECT explode(sequence(rect_cells.x0, rect_cells.x1)) AS gx) a, (SELECT explode(sequence(rect_cells.y0, rect_cells.y1)) AS gy) b"
    )
    spark.udf.register("cloak_lookup", cloak_lookup)
    spark.udtf.register("curve_growth", udtf(CurveGrowthTable, returnType="sig string, region_id long, h_lo long, h_hi long, status string"))
