"""Cost and accuracy measures."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

SKETCH_BYTES, ADDITIVE_BYTES, POINT_BYTES = 40, 64, 24


def timed(make: Callable[[], DataFrame]) -> float:
    """Seconds to plan and run, results thrown away."""
    start = time.perf_counter()
    make().write.format("noop").mode("overwrite").save()
    return time.perf_counter() - start


def space(cells: DataFrame, kind: str = "sketch", held: str | None = None) -> DataFrame:
    """(entries, bytes) of aggregated state: 5 numbers a cell, or 3 a point of a distribution or a world. held: a column that tells how many entries a row stands for; fails where bytes exceed 64 bits."""
    each = {"sketch": SKETCH_BYTES, "additive": ADDITIVE_BYTES}.get(kind, POINT_BYTES)
    if not held:
        return cells.agg(F.count("*").alias("entries"), (F.count("*") * each).alias("bytes"))
    total = F.coalesce(F.sum(F.col(held).cast("decimal(28,0)")), F.lit(0))
    fits = F.when(total <= (2**63 - 1) // each, total.cast("long")).otherwise(F.raise_error(F.lit("more bytes than 64 bits count")).cast("long"))
    return cells.agg(fits.alias("entries")).select("entries", (F.col("entries") * each).alias("bytes"))


def largest_difference(a: DataFrame, b: DataFrame, keys: list[str], value: str = "p") -> DataFrame:
    """(max_abs, variation): largest difference and total variation of two distributions; a missing point counts as 0."""
    joined = a.select(*keys, F.col(value).alias("x")).join(b.select(*keys, F.col(value).alias("y")), keys, "full_outer")
    gap = F.abs(F.coalesce("x", F.lit(0.0)) - F.coalesce("y", F.lit(0.0)))
    return joined.agg(F.max(gap).alias("max_abs"), (F.sum(gap) / 2).alias("variation"))


def moment_agreement(a: DataFrame, b: DataFrame, keys: list[str], columns: list[str], floor: float = 1e-9) -> DataFrame:
    """Largest relative difference of each column; values below `floor` count as that large."""
    joined = a.select(*keys, *(F.col(c).alias(f"a_{c}") for c in columns)).join(b.select(*keys, *(F.col(c).alias(f"b_{c}") for c in columns)), keys)
    return joined.agg(*(F.max(F.abs(F.col(f"a_{c}") - F.col(f"b_{c}")) / F.greatest(F.abs(F.col(f"b_{c}")), F.lit(floor))).alias(c) for c in columns))


def bound_violations(judged: DataFrame, truth: DataFrame, keys: list[str]) -> DataFrame:
    """Cells whose true probability lies outside its bounds; should be none."""
    return judged.join(truth, keys).where((F.col("prob") < F.col("prob_low") - 1e-9) | (F.col("prob") > F.col("prob_high") + 1e-9))


def decided_share(judged: DataFrame) -> DataFrame:
    return judged.agg(F.avg((F.col("verdict") != "undecided").cast("double")).alias("decided"))


def answer_quality(found: DataFrame, truth: DataFrame, keys: list[str]) -> DataFrame:
    """(precision, recall) of an exception set."""
    both = found.select(*keys).withColumn("f", F.lit(1)).join(truth.select(*keys).withColumn("t", F.lit(1)), keys, "full_outer")
    hit = F.sum(F.coalesce(F.col("f") * F.col("t"), F.lit(0)))
    return both.agg(F.try_divide(hit, F.sum("f")).alias("precision"), F.try_divide(hit, F.sum("t")).alias("recall"))


def answers_quality(found: dict[str, DataFrame], truth: DataFrame, keys: list[str]) -> DataFrame:
    """(method, precision, recall) of several exception sets; the truth is made once, and null keys meet."""
    names = list(found)
    every = truth.select(*keys, F.lit("").alias("_of"))
    for name, got in found.items():
        every = every.unionByName(got.select(*keys, F.lit(name).alias("_of")))
    at = lambda name: F.max((F.col("_of") == name).cast("int"))
    cells = every.groupBy(*keys).agg(at("").alias("_t"), *(at(n).alias(f"_f{k}") for k, n in enumerate(names)))
    one = lambda k, n: F.struct(F.lit(n).alias("method"), F.try_divide(F.sum(F.col(f"_f{k}") * F.col("_t")), F.sum(f"_f{k}")).alias("precision"), F.try_divide(F.sum(F.col(f"_f{k}") * F.col("_t")), F.sum("_t")).alias("recall"))
    return cells.agg(F.array(*(one(k, n) for k, n in enumerate(names))).alias("_x")).select(F.inline_outer("_x"))


class CumulativePmf:
    """A table function over arrays of values and masses: (value, mass up to it)."""

    def eval(self, values: list, masses: list):
        total = 0.0
        for at, p in sorted(zip(values, masses, strict=True)):
            total += p
            yield at, total


def tail_of():
    """(values, masses, least) -> mass at or above least, for arrays: an Arrow function of whole batches."""
    import pyarrow as pa

    def tail(values, masses, least):
        import numpy as np

        own = np.repeat(np.arange(len(values)), values.value_lengths().to_numpy(zero_copy_only=False))
        hit = values.flatten().to_numpy() >= least.to_numpy(zero_copy_only=False)[own]
        return pa.array(np.bincount(own, weights=masses.flatten().to_numpy() * hit, minlength=len(values)))

    tail.__annotations__ = dict.fromkeys(("values", "masses", "least", "return"), pa.Array)
    return F.arrow_udf(tail, "double")
