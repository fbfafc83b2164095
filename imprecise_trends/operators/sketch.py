"""Moment sketches of the distribution of regression lines.

A line over T ticks is a linear image of two sums, S0 = sum of M and S1 = sum of tick x M, so the five
moments of (slope, intercept) follow from five plain sums over objects: no order, partial aggregation,
merging by addition. `fold_cell` is the sequential form that updates the five moments object by object.

The additive form has n, t_lo, t_hi, e0, e1 (x 1000) and v0, v1, v2 (x 1e6). Ticks are global; they become
local to the cell's window only in `finalize`.
"""

from __future__ import annotations

from math import comb

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.arith import rounded

EXACT, FAST = "decimal(38,0)", "double"
SUMS = ["e0", "e1", "v0", "v1", "v2"]
MOMENTS = ["e_eta", "e_theta", "v_eta", "v_theta", "cov"]


def _terms(kind: str, anchor: int = 0) -> dict[str, Column]:
    """What is summed. In exact arithmetic only the products that can pass 2^63 are made as decimals; ticks may be up to 3e8 from the anchor there."""
    k, e, v = F.col("tick") - F.lit(anchor), F.col("em"), F.col("vm")
    if kind == FAST:
        k, e, v = (c.cast(FAST) for c in (k, e, v))
        return {"e0": e, "e1": k * e, "v0": v, "v1": k * v, "v2": k * k * v}
    wide = v.cast("decimal(20,0)")
    return {"e0": e, "e1": k * e, "v0": v, "v1": wide * k.cast("decimal(10,0)"), "v2": wide * (k * k).cast("decimal(17,0)")}


def additive(objects: DataFrame, by: list[str], arithmetic: str = FAST, anchor: int = 0) -> DataFrame:
    """Sums of objects (tick, em, vm) per cell: one partial and one final hash aggregate.

    anchor: a tick near the data, from which FAST sums count. Ticks that are large against the window, as seconds
    since 1970 are, cancel in doubles without it; `finalize` must be given the same one.
    """
    sums = [F.sum(c.cast(arithmetic)).alias(k) for k, c in _terms(arithmetic, anchor).items()]
    return objects.groupBy(*by).agg(F.count("*").alias("n"), F.min("tick").alias("t_lo"), F.max("tick").alias("t_hi"), *sums)


def roll_up(cells: DataFrame, by: list[str]) -> DataFrame:
    """A coarser cuboid from a finer one. Cells must be independent: not with objects that spread over cells."""
    kind = cells.schema["e0"].dataType.simpleString()
    return cells.groupBy(*by).agg(F.sum("n").alias("n"), F.min("t_lo").alias("t_lo"), F.max("t_hi").alias("t_hi"), *(F.sum(c).cast(kind).alias(c) for c in SUMS))


def line_moments(t_lo: Column, t_hi: Column, e0: Column, e1: Column, v0: Column, v1: Column, v2: Column) -> dict[str, Column]:
    """The five moments; null where the window has one tick."""
    t = (t_hi - t_lo + 1).cast("double")
    d = (t_lo - 1).cast("double")
    local = t_hi > t_lo
    c = F.when(local, 12.0 / (t * t * t - t))
    h = (t + 1.0) / 2.0
    s1, w1, w2 = e1 - d * e0, v1 - d * v0, v2 - 2.0 * d * v1 + d * d * v0
    e_eta = c * (s1 - h * e0)
    v_eta = c * c * F.greatest(w2 - 2.0 * h * w1 + h * h * v0, F.lit(0.0))
    q = c * (w1 - h * v0)
    return {"e_eta": e_eta, "e_theta": e0 / t - h * e_eta, "v_eta": v_eta, "v_theta": F.when(local, F.greatest(v0 / (t * t) - 2.0 * h * q / t + h * h * v_eta, F.lit(0.0))), "cov": q / t - h * v_eta}


def finalize(cells: DataFrame, places: int | None = None, anchor: int = 0) -> DataFrame:
    """Replaces the sums by the moments of slope and intercept, in units of the measure."""
    unit = {"e0": 1e3, "e1": 1e3, "v0": 1e6, "v1": 1e6, "v2": 1e6}
    # sums are shifted to the window while still exact: no cancellation in doubles
    d = (F.col("t_lo") - 1 - F.lit(anchor)).cast("decimal(10,0)" if cells.schema["e0"].dataType.simpleString() != FAST else FAST)
    e1 = F.col("e1") - d * F.col("e0")
    v1 = F.col("v1") - d * F.col("v0")
    v2 = F.col("v2") - 2 * d * F.col("v1") + d * d * F.col("v0")
    as_double = {k: c.cast("double") / unit[k] for k, c in {"e0": F.col("e0"), "e1": e1, "v0": F.col("v0"), "v1": v1, "v2": v2}.items()}
    local = cells.withColumns(as_double)
    one = F.lit(1)
    made = line_moments(one, F.col("t_hi") - F.col("t_lo") + 1, *(F.col(c) for c in SUMS))
    return local.withColumns({k: rounded(c, places) if places is not None else c for k, c in made.items()}).drop(*SUMS)


def from_line(slope: Column, intercept: Column, t: Column) -> tuple[Column, Column]:
    """(S0, S1) of a given line over local ticks 1..t: the inverse of the map to lines."""
    h = (t + 1.0) / 2.0
    s0 = t * (intercept + h * slope)
    return s0, slope * (t * t * t - t) / 12.0 + h * s0


def cumulants(objects: DataFrame, by: list[str], order: int = 4) -> DataFrame:
    """(cell, n, t_lo, t_hi, k1.. of the slope): joint cumulants of higher order, r + 1 plain sums for order r.

    Cumulants of independent objects add up, so that of order r of the slope is (12 / (T^3 - T))^r times the sum of
    (K - h)^r kappa_r(M), which the sums of tick^j kappa_r(M) give. Null where the window has one tick.
    objects: (tick, inst) with alternatives in units of the measure; ticks from the least of all are what is summed.
    """
    if not 1 <= order <= 4:
        raise ValueError("orders 1 to 4")
    total = lambda f: F.aggregate("inst", F.lit(0.0), lambda a, x: a + f(x) * x["w"] / 1000.0)
    about = lambda r: total(lambda x: F.pow(x["m"] - F.col("_mu"), F.lit(r)))
    kappa = {1: F.col("_mu"), 2: about(2), 3: about(3), 4: about(4) - 3 * about(2) * about(2)}
    rows = objects.withColumn("_mu", total(lambda x: x["m"])).withColumns({f"_k{r}": kappa[r] for r in range(1, order + 1)})
    sums = [F.sum(F.pow(F.col("tick").cast("double"), F.lit(j)) * F.col(f"_k{r}")).alias(f"_s{r}_{j}") for r in range(1, order + 1) for j in range(r + 1)]
    cells = rows.groupBy(*by).agg(F.count("*").alias("n"), F.min("tick").alias("t_lo"), F.max("tick").alias("t_hi"), *sums)
    t = (F.col("t_hi") - F.col("t_lo") + 1).cast("double")
    middle, scale = (F.col("t_lo") + F.col("t_hi")) / 2.0, F.when(t > 1, 12.0 / (t * t * t - t))
    slope = lambda r: F.pow(scale, F.lit(r)) * sum((comb(r, j) * F.pow(-middle, F.lit(r - j)) * F.col(f"_s{r}_{j}") for j in range(r + 1)), F.lit(0.0))
    return cells.select(*by, "n", "t_lo", "t_hi", *(slope(r).alias(f"k{r}") for r in range(1, order + 1)))


def _fold(ticks, ems, vms) -> tuple | None:
    """Sequential updates in order of arrival; gaps count as measure 0, ticks before the window extend it to the left."""
    state = None
    for k, e, v in zip(ticks, ems, vms, strict=True):
        if state is None:
            state, lo, hi = (0.0, e, 0.0, v, 0.0), k, k
            continue
        while hi < k - 1:
            state, hi = _lengthened(state, hi - lo + 1, 0.0, 0.0), hi + 1
        while lo > k:
            state, lo = _prepended(state, hi - lo + 1), lo - 1
        if k == hi + 1:
            state, hi = _lengthened(state, hi - lo + 1, e, v), k
        else:
            state = _absorbed(state, hi - lo + 1, k - lo + 1, e, v)
    return (*state, lo, hi) if state else None


def _absorbed(s, t, k, e, v):
    a, b = (0.0, 1.0) if t == 1 else (6 * (2 * k - t - 1) / (t**3 - t), 2 * (2 * t - 3 * k + 1) / (t * (t - 1)))
    return s[0] + a * e, s[1] + b * e, s[2] + a * a * v, s[3] + b * b * v, s[4] + a * b * v


def _lengthened(s, t, e, v):
    c1, c2, c3 = (t - 4) / (t + 2), -6 / ((t + 1) * (t + 2)), 6 / ((t + 1) * (t + 2))
    d1, d2, d3 = 2, (t + 3) / (t + 1), -2 / (t + 1)
    return (c1 * s[0] + c2 * s[1] + c3 * e, d1 * s[0] + d2 * s[1] + d3 * e, c1 * c1 * s[2] + c2 * c2 * s[3] + 2 * c1 * c2 * s[4] + c3 * c3 * v,
            d1 * d1 * s[2] + d2 * d2 * s[3] + 2 * d1 * d2 * s[4] + d3 * d3 * v, (c1 * d2 + c2 * d1) * s[4] + c1 * d1 * s[2] + c2 * d2 * s[3] + c3 * d3 * v)


def _prepended(s, t):
    """An empty tick before the window: the mirror image of lengthening by one."""
    def mirror(x, n):  # a line over 1..n read backwards
        eta, theta, ve, vt, c = x
        return -eta, theta + (n + 1) * eta, ve, vt + (n + 1) ** 2 * ve + 2 * (n + 1) * c, -c - (n + 1) * ve

    return mirror(_lengthened(mirror(s, t), t, 0.0, 0.0), t + 1)


def fold_cell(objects: DataFrame, by: list[str], order: list[str], places: int | None = None) -> DataFrame:
    """The sequential form: one group a cell, objects in order of arrival. For cross-checks; it can't be split."""
    kinds = ", ".join(f"`{c}` {objects.schema[c].dataType.simpleString()}" for c in by)

    def run(key, group: pd.DataFrame) -> pd.DataFrame:
        group = group.sort_values(order)
        got = _fold(group["tick"], group["em"] / 1e3, group["vm"] / 1e6)
        return pd.DataFrame([(*key, len(group), got[5], got[6], *(got[:5] if got[6] > got[5] else [None] * 5))], columns=[*by, "n", "t_lo", "t_hi", *MOMENTS])

    out = objects.groupBy(*by).applyInPandas(run, f"{kinds}, n long, t_lo long, t_hi long, " + ", ".join(f"{c} double" for c in MOMENTS))
    return out.withColumns({c: rounded(F.col(c), places) for c in MOMENTS}) if places is not None else out


def over_window(objects: DataFrame, frame, extra: list[str] = ()) -> DataFrame:
    """The sketch of each object's frame: running sketches, moving ones."""
    terms = {k: c.cast("decimal(38,0)") for k, c in _terms(EXACT).items()}
    framed = objects.withColumns({"n": F.count("*").over(frame), "t_lo": F.min("tick").over(frame), "t_hi": F.max("tick").over(frame), **{k: F.sum(c).over(frame).cast(EXACT) for k, c in terms.items()}})
    return finalize(framed, 6)


def running(objects: DataFrame, by: list[str], order: list[str]) -> DataFrame:
    return over_window(objects, Window.partitionBy(*by).orderBy(*order).rowsBetween(Window.unboundedPreceding, 0))


def moving(objects: DataFrame, by: list[str], ticks: int) -> DataFrame:
    return over_window(objects, Window.partitionBy(*by).orderBy("tick").rangeBetween(-ticks + 1, 0))
