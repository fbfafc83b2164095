"""Exact updates of line distributions, as flat rows (keys, eta, theta, p).

`absorb` adds an object inside the window, `extend` one that lengthens it by a tick. Both are a join of
the distribution with the object's alternatives and a sum of probabilities of equal lines. Lines are
compared on a fine decimal grid, as grouping by raw doubles would part equal lines.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.arith import beyond, inside, snapped

GRID = 9


def measure_pmf(objects: DataFrame, keys: list[str]) -> DataFrame:
    """(keys, m, p): alternatives of equal measure merged."""
    return objects.select(*keys, F.inline("inst")).groupBy(*keys, "m").agg((F.sum("w") / 1000.0).alias("p"))


def _merged(lines: DataFrame, keys: list[str]) -> DataFrame:
    on_grid = lines.withColumn("eta", snapped(F.col("eta"), GRID)).withColumn("theta", snapped(F.col("theta"), GRID))
    return on_grid.groupBy(*keys, "eta", "theta").agg(F.sum("p").alias("p"))


def seed(pmf: DataFrame, keys: list[str]) -> DataFrame:
    """The distribution after a cell's first object: flat lines."""
    return pmf.select(*keys, F.lit(0.0).alias("eta"), F.col("m").cast("double").alias("theta"), "p")


def absorb(lines: DataFrame, pmf: DataFrame, keys: list[str], t: Column, k: Column) -> DataFrame:
    """pmf: (keys, m, p) of the arriving object at local tick k of a window of t ticks."""
    a, b = inside(t, k)
    joined = lines.join(pmf.withColumnRenamed("p", "q"), keys)
    return _merged(joined.select(*keys, (F.col("eta") + a * F.col("m")).alias("eta"), (F.col("theta") + b * F.col("m")).alias("theta"), (F.col("p") * F.col("q")).alias("p")), keys)


def extend(lines: DataFrame, pmf: DataFrame, keys: list[str], t: Column) -> DataFrame:
    """pmf: (keys, m, p) of the object one tick after a window of t ticks."""
    c = beyond(t)
    x = lines.join(pmf.withColumnRenamed("p", "q"), keys)
    eta = c["c1"] * F.col("eta") + c["c2"] * F.col("theta") + c["c3"] * F.col("m")
    theta = c["d1"] * F.col("eta") + c["d2"] * F.col("theta") + c["d3"] * F.col("m")
    return _merged(x.select(*keys, eta.alias("eta"), theta.alias("theta"), (F.col("p") * F.col("q")).alias("p")), keys)


def skip(lines: DataFrame, keys: list[str], t: int, ticks: int) -> DataFrame:
    """Lengthens the window by empty ticks: measures of 0."""
    for n in range(t, t + ticks):
        c = beyond(F.lit(n))
        lines = lines.select(*keys, (c["c1"] * F.col("eta") + c["c2"] * F.col("theta")).alias("eta"), (c["d1"] * F.col("eta") + c["d2"] * F.col("theta")).alias("theta"), "p")
    return _merged(lines, keys)


def prepend(lines: DataFrame, keys: list[str], t: int, ticks: int) -> DataFrame:
    """Lengthens the window to the left by empty ticks: the line is read backwards, lengthened, and turned again."""
    turned = lambda df, n: df.select(*keys, (-F.col("eta")).alias("eta"), (F.col("theta") + (n + 1) * F.col("eta")).alias("theta"), "p")
    return _merged(turned(skip(turned(lines, t), keys, t, ticks), t + ticks), keys)


def shift_pmf(objects: DataFrame, keys: list[str], t: Column, k: Column | None = None) -> DataFrame:
    """(keys, d_eta, d_theta, p): an object's alternatives as shifts of the line; k: local tick, None one past the window of t ticks."""
    if k is not None:
        per = inside(t, k)
    else:
        c = beyond(t)
        per = c["c3"], c["d3"]
    flat = objects.select(*keys, per[0].alias("a"), per[1].alias("b"), F.inline("inst"))
    return flat.groupBy(*keys, (F.col("a") * F.col("m")).alias("d_eta"), (F.col("b") * F.col("m")).alias("d_theta")).agg((F.sum("w") / 1000.0).alias("p"))


def explaining_measure(old: tuple[Column, Column], new: tuple[Column, Column], t: Column, k: Column | None = None, tolerance: float = 1e-6) -> Column:
    """The measure that takes the old line to the new one, null if none does. k: local tick, None one past the window."""
    if k is not None:
        a, b = inside(t, k)
        from_theta = (new[1] - old[1]) / F.nullif(b, F.lit(0.0))
        from_eta = (new[0] - old[0]) / F.nullif(a, F.lit(0.0))
        eta_same, theta_same = F.abs(new[0] - old[0]) < tolerance, F.abs(new[1] - old[1]) < tolerance
        return F.when((a == 0) & eta_same, from_theta).when((b == 0) & theta_same, from_eta).when(F.abs(from_eta - from_theta) < tolerance, from_theta)
    c = beyond(t)
    x = (new[0] - c["c1"] * old[0] - c["c2"] * old[1]) / c["c3"]
    y = (new[1] - c["d1"] * old[0] - c["d2"] * old[1]) / c["d3"]
    return F.when(F.abs(x - y) < tolerance, x)


def moments(lines: DataFrame, keys: list[str]) -> DataFrame:
    """The five moments of a line distribution."""
    p, e, t = F.col("p"), F.col("eta"), F.col("theta")
    s = lines.groupBy(*keys).agg(F.sum(p * e).alias("e_eta"), F.sum(p * t).alias("e_theta"), F.sum(p * e * e).alias("ee"), F.sum(p * t * t).alias("tt"), F.sum(p * e * t).alias("et"))
    return s.select(*keys, "e_eta", "e_theta", (F.col("ee") - F.col("e_eta") ** 2).alias("v_eta"), (F.col("tt") - F.col("e_theta") ** 2).alias("v_theta"), (F.col("et") - F.col("e_eta") * F.col("e_theta")).alias("cov"))


def to_array(lines: DataFrame, keys: list[str]) -> DataFrame:
    return lines.groupBy(*keys).agg(F.array_sort(F.collect_list(F.struct("eta", "theta", "p"))).alias("lines"))


def from_array(cells: DataFrame, keys: list[str]) -> DataFrame:
    return cells.select(*keys, F.inline("lines"))
