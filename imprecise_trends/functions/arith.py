"""Rounding and the coefficients of the two update operations, as Column expressions."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def _steps(c: Column, places: int, nudge: float) -> Column:
    unit = 10.0**places
    scaled = c * unit
    # beyond 2^52 a double has no places left to round, and floor() would run out of longs
    return F.when(F.abs(scaled) < 2.0**52, F.floor(scaled + nudge) / unit).otherwise(c.cast("double"))


def snapped(c: Column, places: int) -> Column:
    """Rounding to a decimal grid, halves up; values too large to have such places stay as they are."""
    return _steps(c, places, 0.5)


def rounded(c: Column, places: int = 6) -> Column:
    """Rounding for the comparison of results with other SQL engines only: the nudge keeps decimal ties off the last bit."""
    return _steps(c, places, 0.50037)


def inside(t: Column, k: Column) -> tuple[Column, Column]:
    """(slope, intercept) shift per unit of measure of an object at tick k of a window of t ticks; t = 1 gives (0, 1)."""
    one = t == 1
    slope = F.when(one, 0.0).otherwise(6.0 * (2 * k - t - 1) / F.nullif(t * t * t - t, F.lit(0)))
    intercept = F.when(one, 1.0).otherwise(2.0 * (2 * t - 3 * k + 1) / F.nullif(t * (t - 1), F.lit(0)))
    return slope, intercept


def beyond(t: Column) -> dict[str, Column]:
    """Coefficients of the update that lengthens a window of t ticks by one: new slope = c1 slope + c2 intercept + c3 measure, likewise d for the intercept."""
    return {"c1": (t - 4) / (t + 2), "c2": -6.0 / ((t + 1) * (t + 2)), "c3": 6.0 / ((t + 1) * (t + 2)), "d1": t * 0 + 2.0, "d2": (t + 3) / (t + 1), "d3": -2.0 / (t + 1)}
