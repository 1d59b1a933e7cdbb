"""Schemas at the engine's borders, and the check that a DataFrame fits one."""

from __future__ import annotations

from pyspark.sql import DataFrame

POSITIONS = {"mover_id": "bigint", "ts": None, "gx": "bigint", "gy": "bigint"}
CELLS = {"gx": "bigint", "gy": "bigint", "mass": "bigint", "ftype": "string"}
FEATURES = {"feature_id": "bigint", "ftype": "string", "x0": "bigint", "y0": "bigint", "x1": "bigint", "y1": "bigint"}
PREFS = {"profile_sig": "string", "ftype": "string", "num": "bigint", "den": "bigint"}


def expect(df: DataFrame, schema: dict[str, str | None]) -> DataFrame:
    """The DataFrame itself, if it has the columns with their types (None: any type); further columns are allowed."""
    have = dict(df.dtypes)
    for name, kind in schema.items():
        if name not in have:
            raise ValueError(f"column {name} is missing; there are {sorted(have)}")
        if kind is not None and have[name] != kind:
            raise ValueError(f"column {name} is {have[name]}, not {kind}")
    return df
