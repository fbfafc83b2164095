"""Ordinary least squares on certain measures: the control for expected lines."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def fit_line(df: DataFrame, by: list[str], tick: str, y: str) -> DataFrame:
    x, v = F.col(tick).cast("double"), F.col(y).cast("double")
    return df.groupBy(*by).agg(F.count("*").alias("n"), F.regr_slope(v, x).alias("slope"), F.regr_intercept(v, x).alias("intercept"), F.regr_r2(v, x).alias("r2"))


def zero_filled(objects: DataFrame, by: list[str]) -> DataFrame:
    """(cell, tick, y): expected total of every tick of the cell's window, local from 1, empty ticks 0."""
    window = objects.groupBy(*by).agg(F.min("tick").alias("lo"), F.max("tick").alias("hi"))
    totals = objects.groupBy(*by, "tick").agg((F.sum("em") / 1000.0).alias("y"))
    every = window.select(*by, "lo", F.explode(F.sequence("lo", "hi")).alias("tick"))
    return every.join(totals, [*by, "tick"], "left").select(*by, (F.col("tick") - F.col("lo") + 1).alias("tick"), F.coalesce("y", F.lit(0.0)).alias("y"))
