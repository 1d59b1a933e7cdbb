"""The accuracy, storage and time experiments at their published sizes; markdown rows on stdout.

python experiments.py accuracy|storage [SF_DIR]   (random placement; minutes on 8 cores, not part of the tests)
"""

from __future__ import annotations

import sys

from pyspark.sql import functions as F

from semcloak.plans import inputs as ip
from semcloak.plans import workloads as wl
from semcloak.runtime import local_session

METHODS = ("curve", "rect", "quadrant")


def accuracy(spark, sf: str, n: int = 512, counts=(100, 300, 500, 700, 1000), seeds=range(10)) -> None:
    """Mean cells per region, regions per run and share of degenerate or infeasible runs, 512 x 512 cells, uniform and skewed."""
    for kind in ("uniform", "attraction"):
        for method in METHODS:
            got = wl.accuracy_random(spark, method, n, counts, tuple(seeds), density=ip.density(spark, sf, kind, n))
            for r in got.orderBy("tau", "objects").collect():  # one row for each setting
                print(f"| {kind} | {method} | .{r.tau:02d} | {r.objects} | {r.avg_cells and round(r.avg_cells)} | {r.regions / r.runs:.0f} | {r.degeneration:.1f} |", flush=True)


def storage(spark, sf: str, sides=(128, 256, 512, 1024, 2048)) -> None:
    """Regions, bytes and milliseconds of one map over growing grids, coverage 3 %, bound .1, skewed density."""
    for n in sides:
        count, seeds = wl.objects_at_coverage(n), range(10 if n <= 512 else 3 if n <= 1024 else 1)
        for method in METHODS:
            got = wl.accuracy_random(spark, method, n, (count,), tuple(seeds), density=ip.density(spark, sf, "attraction", n), bounds=(10,), timed=True)
            for r in got.select("*", F.round("elapsed_ms").cast("long").alias("ms")).collect():
                print(f"| {n} | {count} | {method} | {r.runs} | {r.regions / r.runs:.0f} | {r.regions / r.runs * (8 if method == 'curve' else 16) / 1000:.1f} | {r.degeneration:.1f} | {r.ms} |", flush=True)


if __name__ == "__main__":
    session = local_session("8", "experiments")
    session.sparkContext.setLogLevel("ERROR")
    {"accuracy": accuracy, "storage": storage}[sys.argv[1]](session, sys.argv[2] if len(sys.argv) > 2 else "/root/testdata/sf0.1")
