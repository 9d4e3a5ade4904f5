"""Column contracts and fixed parameters of the engine."""

from __future__ import annotations

from pyspark.sql import DataFrame

# page capacities for 4 096-byte pages and the version-copy threshold (fixed values)
LEAF_CAPACITY = 255
BRANCH_CAPACITY = 204
BOX_BRANCH_CAPACITY = 170
THRESHOLD = 0.5
FILL = 0.69  # mean page fill of a box tree built by insertion

POINT = "pid long, x double, y double, w decimal(38,2)"
WINDOW = "qid long, x0 double, x1 double, y0 double, y1 double"
PROBE = "qid long, sign int, t double, strict boolean, y0 double, y1 double"


def require(df: DataFrame, *columns: str) -> DataFrame:
    """The frame's needed columns, or a clear error."""
    missing = [c for c in columns if c not in df.columns]
    if missing:
        raise ValueError(f"columns {missing} are missing; there are {df.columns}")
    return df.select(*columns)
