"""Points on an exact grid.

Every attribute is scaled to 0..1 and put on a grid of 2**20 steps as BIGINT. Sums of grid
values are exact in any order, so all execution modes return the same bits.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

STEPS = 1 << 20


def bounds(df: DataFrame, cols: Sequence[str]) -> dict[str, tuple[float, float]]:
    """(lo, hi) of each column in one pass; (0, 0) without values."""
    row = df.agg(*[f(F.col(c).cast("double")).alias(f"{n}_{c}") for c in cols for n, f in (("lo", F.min), ("hi", F.max))]).first()
    return {c: (row[f"lo_{c}"] or 0.0, row[f"hi_{c}"] or 0.0) for c in cols}


def scaled(col: str, lo: float, hi: float) -> Column:
    """0..1; a constant column is 0."""
    return (F.col(col).cast("double") - F.lit(lo)) / F.lit(hi - lo) if hi > lo else F.col(col).cast("double") * 0.0


def on_grid(value: Column) -> Column:
    return F.floor(value * F.lit(float(STEPS)) + F.lit(0.5)).cast("long")


def unit_range(df: DataFrame, cols: Sequence[str], found: dict[str, tuple[float, float]] | None = None) -> DataFrame:
    """`df` with each column scaled to 0..1."""
    found = found or bounds(df, cols)
    return df.select(*[scaled(c, *found[c]).alias(c) if c in cols else F.col(c) for c in df.columns])


def standard_score(df: DataFrame, cols: Sequence[str]) -> DataFrame:
    """`df` with each column's mean taken off and divided by its deviation; a constant column is 0."""
    row = df.agg(*[f(c).alias(f"{n}_{c}") for c in cols for n, f in (("m", F.avg), ("s", F.stddev_pop))]).first()
    return df.select(*[((F.col(c) - F.lit(row[f"m_{c}"])) / F.lit(row[f"s_{c}"]) if row[f"s_{c}"] else F.col(c) * 0.0).alias(c) if c in cols else F.col(c) for c in df.columns])


def scale(df: DataFrame, cols: Sequence[str], method: str = "unit", user: dict[str, tuple[float, float]] | None = None) -> DataFrame:
    """method: unit, score, none, or range with the user's (lo, hi) of each column."""
    if method == "none":
        return df
    if method == "score":
        return standard_score(df, cols)
    return unit_range(df, cols, user if method == "range" else None)


def null_policy(df: DataFrame, cols: Sequence[str], policy: str = "drop") -> DataFrame:
    """drop: rows with a null or NaN in any of `cols` go; fail: the query fails on one; sentinel: they stay, marked in `incomplete`.

    Rows marked incomplete belong to no cluster (-1) of the tasks that use the missing attribute.
    """
    bad = F.lit(False)
    for c in cols:
        value = F.col(c).cast("double")
        bad = bad | value.isNull() | F.isnan(value)
    if policy == "drop":
        return df.where(~bad)
    if policy == "sentinel":
        return df.withColumn("incomplete", bad)
    if policy == "fail":
        return df.where(F.when(bad, F.raise_error(F.lit("a clustering attribute is null or NaN")).cast("boolean")).otherwise(F.lit(True)))
    raise ValueError(f"unknown policy {policy}")


def to_grid(df: DataFrame, cols: Sequence[str], keys: Sequence[str] = (), found: dict[str, tuple[float, float]] | None = None) -> DataFrame:
    """`keys` and the grid columns g0, g1, ... of `cols`; rows with a missing value go."""
    found = found or bounds(df, cols)
    kept = null_policy(df, cols, "drop")
    return kept.select(*keys, *[on_grid(scaled(c, *found[c])).alias(f"g{i}") for i, c in enumerate(cols)])
