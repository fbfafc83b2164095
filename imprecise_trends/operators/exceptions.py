"""Probabilistic exception queries: cells with P(slope >= tau) above a probability threshold.

Sketch bounds (one-sided Chebyshev) decide most cells. Only objects of undecided cells are read again and
refined: by the exact slope distribution, or by the bracket where that would be too large. What may be asked for
is a rising line (slope at least tau), a falling one (at most tau), either (size at least tau) or a slope between
two values, and the same of the intercept. Null dimension values are cells like others.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import convolve
from .runs import with_cells

DIRECTIONS = ("rise", "fall", "either", "between")


def upper_bound(e: Column, v: Column, tau) -> Column:
    """P(slope >= tau) is at most this where e <= tau, else 1."""
    a2 = (F.lit(tau) if not isinstance(tau, Column) else tau) - e
    return F.when(a2 <= 0, 1.0).when(v == 0, 0.0).otherwise(v / (v + a2 * a2))


def lower_bound(e: Column, v: Column, tau) -> Column:
    """P(slope >= tau) is at least this where e >= tau, else 0."""
    a2 = e - (F.lit(tau) if not isinstance(tau, Column) else tau)
    return F.when(a2 < 0, 0.0).when(v == 0, 1.0).otherwise(a2 * a2 / F.nullif(v + a2 * a2, F.lit(0.0)))


def enclosed(e: Column, v: Column, tau, direction: str = "rise") -> tuple[Column, Column]:
    """(least, greatest) probability that the value qualifies; between takes tau as (least, greatest)."""
    if direction == "rise":
        return lower_bound(e, v, tau), upper_bound(e, v, tau)
    if direction == "fall":
        turned = -tau
        return lower_bound(-e, v, turned), upper_bound(-e, v, turned)
    if direction == "either":  # disjoint ends for tau > 0
        rise, fall = enclosed(e, v, tau, "rise"), enclosed(e, v, -tau, "fall")
        return F.greatest(rise[0], fall[0]), F.least(rise[1] + fall[1], F.lit(1.0))
    below, above = enclosed(e, v, tau[0], "fall"), enclosed(e, v, tau[1], "rise")
    outside = F.when(e < tau[0], below[0]).when(e > tau[1], above[0]).otherwise(0.0)  # the ends themselves are inside
    return F.greatest(1 - below[1] - above[1], F.lit(0.0)), 1 - outside


def bounded(cells: DataFrame, tau, tau_p: float, direction: str = "rise", of: str = "eta") -> DataFrame:
    """Adds prob_low, prob_high and verdict (accept, reject, undecided) from the moments of `of`, eta or theta; windows of one tick are rejected."""
    e, v = F.col(f"e_{of}"), F.col(f"v_{of}")
    low, high = enclosed(e, v, tau, direction)
    known = F.col("e_eta").isNotNull()
    cells = cells.withColumn("prob_low", F.when(known, low).otherwise(0.0)).withColumn("prob_high", F.when(known, high).otherwise(0.0))
    verdict = F.when(F.col("prob_low") > tau_p, "accept").when(F.col("prob_high") <= tau_p, "reject").otherwise("undecided")
    return cells.withColumn("verdict", verdict)


def tail(pmf: DataFrame, by: list[str], tau, direction: str = "rise", column: str = "eta") -> DataFrame:
    """(cell, prob): the mass that qualifies; between takes tau as (least, greatest)."""
    x = F.col(column)
    hit = {"rise": lambda: x >= tau, "fall": lambda: x <= tau, "either": lambda: F.abs(x) >= tau, "between": lambda: x.between(*tau)}[direction]()
    return pmf.groupBy(*by).agg(F.sum(F.when(hit, F.col("p")).otherwise(0.0)).alias("prob"))


def exact(pmf: DataFrame, by: list[str], tau, tau_p: float, direction: str = "rise", column: str = "eta") -> DataFrame:
    """Cells whose qualifying mass is above tau_p; compared at nine places, so that equal masses compare equal."""
    return above(tail(pmf, by, tau, direction, column), tau_p)


def above(tails: DataFrame, tau_p: float) -> DataFrame:
    return tails.where(F.round("prob", 9) > tau_p)


def slopes(objects: DataFrame, by: list[str]) -> DataFrame:
    """(cell, eta, p) of objects with alternatives."""
    pmf = convolve.slope_pmf(objects, by)
    t = F.col("t_hi") - F.col("t_lo") + 1
    return pmf.where(t > 1).withColumn("eta", 6.0 * F.col("z") / (t * t * t - t))


def values(objects: DataFrame, by: list[str], of: str = "eta") -> DataFrame:
    """(cell, eta or theta, p): slopes need one dimension, intercepts the whole lattice."""
    return slopes(objects, by) if of == "eta" else convolve.to_lines(convolve.sum_pmf(objects, by)).where("t_hi > t_lo")


def query(cells: DataFrame, objects: DataFrame, by: list[str], tau, tau_p: float, prune: bool = True, refine: str = "exact", bins: int = 1 << 14, max_bins: int = 1 << 22, direction: str = "rise", of: str = "eta") -> DataFrame:
    """(cell, prob_low, prob_high, decided_by) of the exceptional cells.

    cells: finalized sketches; objects: their objects with alternatives. The undecided keys meet the objects
    in a semi join; Spark broadcasts them only while their size allows it. Cells that neither bracket nor
    normal band decides are returned too: decided_by is estimate where the estimate is above tau_p, else open.
    refine `exact` takes every direction, of slopes and intercepts; bracket and estimate take rise and fall of slopes.
    """
    if direction not in DIRECTIONS or refine != "exact" and (direction not in ("rise", "fall") or of != "eta"):
        raise ValueError(f"{refine} can't answer {direction} of {of}")
    judged = bounded(cells, tau, tau_p, direction, of)
    if not prune:
        judged = judged.withColumn("verdict", F.when(F.col("e_eta").isNull(), "reject").otherwise("undecided"))
    accepted = judged.where("verdict = 'accept'").select(*by, "prob_low", "prob_high", F.lit("bound").alias("decided_by"))
    undecided = judged.where("verdict = 'undecided'").select(*by)
    kept = with_cells(objects, undecided, by, "left_semi")
    if refine == "exact":
        found = above(convolve.tails(kept, by, tau, direction, of), tau_p).select(*by, F.col("prob").alias("prob_low"), F.col("prob").alias("prob_high"), F.lit("pmf").alias("decided_by"))
    elif refine == "estimate":
        bracket = convolve.slope_bracket(kept, by, F.lit(tau), bins, True, direction=direction)
        found = bracket.where(F.col("p_low") > tau_p).select(*by, F.col("p_low").alias("prob_low"), F.col("p_high").alias("prob_high"), F.lit(refine).alias("decided_by"))
    else:
        bracket = convolve.slope_bracket(kept, by, F.lit(tau), bins, tau_p=tau_p, max_bins=max_bins, direction=direction)
        open_ = F.col("decided_by") == "estimate"
        how = F.when(open_ & (F.col("p_mid") <= tau_p), "open").otherwise(F.col("decided_by"))
        found = bracket.where((F.col("p_low") > tau_p) | open_).select(*by, F.col("p_low").alias("prob_low"), F.col("p_high").alias("prob_high"), how.alias("decided_by"))
    return accepted.unionByName(found)


def drill(exceptional: DataFrame, objects: DataFrame, parents: list[str], to: list[str], additive, finalize, tau: float, tau_p: float) -> DataFrame:
    """Cells of a finer cuboid below exceptional cells, cubed online from the matching objects only.

    Slopes of children may cancel in a calm parent: what lies below calm cells isn't searched.
    """
    below = with_cells(objects, exceptional.select(*parents).distinct(), parents, "left_semi") if parents else objects
    return bounded(finalize(additive(below, to)), tau, tau_p)


def normal_band(objects: DataFrame, by: list[str], tau: float) -> DataFrame:
    """(cell, p_mid, radius): normal tail and its certified distance, 0.56 x sum of third absolute central moments / variance^1.5."""
    x = with_cells(objects, convolve.windows(objects, by), by).withColumn("_c", (2 * F.col("tick") - F.col("t_lo") - F.col("t_hi")).cast("double"))
    mean = F.aggregate("inst", F.lit(0.0), lambda a, i: a + i["m"] * i["w"] / 1000.0)
    x = x.withColumn("_mu", mean)
    part = lambda power: F.aggregate("inst", F.lit(0.0), lambda a, i: a + F.pow(F.abs(i["m"] - F.col("_mu")), F.lit(power)) * i["w"] / 1000.0)
    s = x.groupBy(*by).agg(F.max(F.col("t_hi") - F.col("t_lo") + 1).cast("double").alias("_t"), F.sum(F.col("_c") * F.col("_mu")).alias("_mean"), F.sum(F.col("_c") ** 2 * part(2.0)).alias("_var"), F.sum(F.abs(F.col("_c")) ** 3 * part(3.0)).alias("_third"))
    z = (tau * (F.pow("_t", F.lit(3.0)) - F.col("_t")) / 6.0 - F.col("_mean")) / F.sqrt("_var")
    y = F.abs(z) / 2.0**0.5
    k = 1 / (1 + 0.3275911 * y)
    erfc = k * (0.254829592 + k * (-0.284496736 + k * (1.421413741 + k * (-1.453152027 + k * 1.061405429)))) * F.exp(-y * y)
    return s.where("_var > 0 and _t > 1").select(*by, F.when(z >= 0, erfc / 2).otherwise(1 - erfc / 2).alias("p_mid"), (0.56 * F.col("_third") / F.pow("_var", F.lit(1.5)) + 2e-7).alias("radius"))
