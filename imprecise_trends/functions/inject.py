"""Uncertainty for certain rows: m alternatives in a box of 20 % around the measure, with weights out of 1000.

Deterministic integer arithmetic stands in for a random generator; any SQL engine gets the same rows.
Needs columns seed and cents (measure x 100). Everything is unrolled into flat expressions, so that it
stays inside generated code.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def _measure(i: int, step: int) -> Column:
    draw = f"((seed % 100003) * {7919 * i + 31} + {104729 * i}) % 10007"
    return F.expr(f"cents * (90054 + 2 * ({draw})) div {100060 * step}")


def _weight(i: int) -> Column:
    return F.expr(f"1 + ((seed % 99991) * {104729 * i + 17} + {7919 * i}) % 9")


def _weighed(df: DataFrame, m: int, step: int) -> DataFrame:
    """Adds m1.., p1..: measures and per-mille weights."""
    df = df.withColumns({f"_w{i}": _weight(i) for i in range(1, m + 1)})
    df = df.withColumns({f"_s{i}": sum((F.col(f"_w{k}") for k in range(2, i + 1)), F.col("_w1")) for i in range(1, m + 1)})
    share = lambda i: F.expr(f"1000 * _s{i} div _s{m}")
    df = df.withColumns({f"m{i}": _measure(i, step) for i in range(1, m + 1)} | {f"p{i}": share(i) - share(i - 1) if i > 1 else share(1) for i in range(1, m + 1)})
    return df.drop(*(f"_{x}{i}" for x in "ws" for i in range(1, m + 1)))


def with_moments(df: DataFrame, m: int = 10, step: int = 100) -> DataFrame:
    """Adds em = 1000 E(M) and vm = 1e6 Var(M) as exact integers; reads nothing but seed and cents."""
    df = _weighed(df, m, step)
    every = range(1, m + 1)
    df = df.withColumn("em", sum((F.col(f"p{i}") * F.col(f"m{i}") for i in every[1:]), F.col("p1") * F.col("m1")))
    square = sum((F.col(f"p{i}") * F.col(f"m{i}") * F.col(f"m{i}") for i in every[1:]), F.col("p1") * F.col("m1") * F.col("m1"))
    return df.withColumn("vm", 1000 * square - F.col("em") * F.col("em")).drop(*(f"{x}{i}" for x in "mp" for i in every))


def with_alternatives(df: DataFrame, m: int = 10, step: int = 100) -> DataFrame:
    """Adds inst: array of (m, w), put together from flat columns."""
    every = range(1, m + 1)
    inst = F.array(*(F.struct(F.col(f"m{i}").alias("m"), F.col(f"p{i}").alias("w")) for i in every))
    return _weighed(df, m, step).withColumn("inst", inst).drop(*(f"{x}{i}" for x in "mp" for i in every))


def spread(df: DataFrame, dimension: str, width: int, m: int = 10, step: int = 100, name: str = "bin") -> DataFrame:
    """Objects whose readings differ in a numeric dimension too, within 20 % of its value: one row for each bin an object may be in.

    Adds `name` (the bin) and inst, which holds the readings of that bin and 0 for what remains of the 1000. One
    object feeds several cells of a cuboid then, so cells aren't independent: coarser ones are summed from the
    readings and not from finer ones (`path_sketches(independent=False)`).
    """
    def place(i: int) -> Column:
        draw = f"((seed % 99989) * {7919 * i + 57} + {104729 * i}) % 10007"
        return F.expr(f"`{dimension}` * (90054 + 2 * ({draw})) div 100060 div {width}")

    df = with_alternatives(df, m, step).withColumn("_at", F.array(*(place(i) for i in range(1, m + 1))))
    df = df.withColumn("_all", F.zip_with("_at", "inst", lambda at, x: F.struct(at.alias("at"), x["m"].alias("m"), x["w"].alias("w"))))
    df = df.withColumn(name, F.explode(F.array_distinct("_at")))
    own = F.transform(F.filter("_all", lambda x: x["at"].eqNullSafe(F.col(name))), lambda x: F.struct(x["m"].alias("m"), x["w"].alias("w")))
    df = df.withColumn("_own", own).withColumn("_rest", 1000 - F.aggregate("_own", F.lit(0).cast("long"), lambda a, x: a + x["w"]))
    none = F.array(F.struct(F.lit(0).cast("long").alias("m"), F.col("_rest").alias("w")))
    return df.withColumn("inst", F.when(F.col("_rest") > 0, F.concat("_own", none)).otherwise(F.col("_own"))).drop("_at", "_all", "_own", "_rest")


def nested_moments(df: DataFrame) -> DataFrame:
    """em and vm from an array of alternatives."""
    total = lambda f: F.aggregate("inst", F.lit(0).cast("long"), lambda a, x: a + f(x))
    em = total(lambda x: x["w"] * x["m"])
    return df.withColumn("em", em).withColumn("vm", 1000 * total(lambda x: x["w"] * x["m"] * x["m"]) - em * em)


def checked(df: DataFrame) -> DataFrame:
    """Fails on rows whose weights don't add up to 1000."""
    total = F.aggregate("inst", F.lit(0).cast("long"), lambda a, x: a + x["w"])
    # a column and not a filter: filters are pushed below, and would make the alternatives twice
    return df.withColumn("inst", F.when(total == 1000, F.col("inst")).otherwise(F.raise_error(F.concat(F.lit("weights add up to "), total.cast("string"))).cast(df.schema["inst"].dataType)))
