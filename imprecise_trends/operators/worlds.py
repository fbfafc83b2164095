"""The brute-force baseline: every possible world of a cell."""

from __future__ import annotations

from itertools import chain

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import convolve
from .runs import by_runs

MAX_WORLDS = 2**22
BLOCK_WORLDS = 2**13


def enumerate_worlds(objects: DataFrame, by: list[str], order: list[str], max_worlds: int = MAX_WORLDS) -> DataFrame:
    """(cell, world, s0, s1, p, t_lo, t_hi): worlds are numbers; an object's choice is a digit of the number.

    Fails on a cell with more than `max_worlds` worlds: the method is exponential, and nothing is left out.
    """
    cell = Window.partitionBy(*by)
    sized = objects.withColumn("size", F.size("inst")).withColumn("place", F.row_number().over(cell.orderBy(*order)))
    below = F.coalesce(F.sum(F.log("size")).over(cell.orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0))
    sized = sized.withColumn("unit", F.round(F.exp(below)).cast("long")).withColumn("worlds", F.round(F.exp(F.sum(F.log("size")).over(cell))))
    sized = sized.withColumn("worlds", F.when(F.col("worlds") <= max_worlds, F.col("worlds").cast("long")).otherwise(F.raise_error(F.lit("too many possible worlds")).cast("long")))
    chosen = sized.select(*by, "tick", "inst", "size", "unit", F.explode(F.sequence(F.lit(0).cast("long"), F.col("worlds") - 1)).alias("world"))
    choice = F.get("inst", F.expr("int(world div unit % size)"))
    chosen = chosen.withColumn("x", choice)
    return chosen.groupBy(*by, "world").agg(F.sum("x.m").alias("s0"), F.sum(F.col("x.m") * F.col("tick")).alias("s1"), F.product(F.col("x.w") / 1000.0).alias("p"), F.min("tick").alias("t_lo"), F.max("tick").alias("t_hi"))


def counted(objects: DataFrame, by: list[str]) -> DataFrame:
    """(cell, worlds): how many rows `enumerate_worlds` would make of each cell, exactly and without making them. Fails above 64 bits."""
    sizes = objects.select(*by, F.size("inst").cast("long").alias("size")).groupBy(*by).agg(F.product(F.col("size").cast("double")).alias("about"), F.collect_list("size").alias("own"))
    exact = F.aggregate("own", F.lit(1).cast("long"), lambda a, x: a * x)
    # the product of doubles is a little off only where it is far above 2^53
    return sizes.select(*by, F.when(F.col("about") < 2.0**63 * (1 - 1e-12), exact).otherwise(F.raise_error(F.lit("more possible worlds than 64 bits count")).cast("long")).alias("worlds"))


def distribution(worlds: DataFrame, by: list[str]) -> DataFrame:
    """(cell, t_lo, t_hi, s0, s1, p)."""
    return worlds.groupBy(*by, "t_lo", "t_hi", "s0", "s1").agg(F.sum("p").alias("p"))


def _block(members: list[tuple[int, np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(s0, s1, p) of every world of a few objects (tick, measures, probabilities), worlds of equal sums together."""
    s0, s1, p = np.zeros(1, dtype=np.int64), np.zeros(1, dtype=np.int64), np.ones(1)
    for tick, m, w in members:
        s0, s1, p = (s0[:, None] + m).ravel(), (s1[:, None] + tick * m).ravel(), np.outer(p, w).ravel()
    points = np.stack([s0, s1], axis=1)
    lean = convolve.leaning(points)
    flat = convolve.upright(points, lean)
    low, width = flat.min(axis=0), int(np.ptp(flat[:, 1])) + 1
    key, p = convolve.merged((flat[:, 0] - low[0]) * width + flat[:, 1] - low[1], p)
    points = convolve.upright(np.stack([key // width, key % width], axis=1) + low, -lean)
    return points[:, 0], points[:, 1], p


def by_blocks(objects: DataFrame, by: list[str], order: list[str], block_worlds: int = BLOCK_WORLDS) -> DataFrame:
    """(cell, s0, s1, p), rows of arrays: a cell's objects in order of tick, in blocks of at most `block_worlds` worlds, all of which are enumerated.

    A world of the cell is one world of each of its blocks, so that cells of any number of worlds can be told by their blocks. Every object is in a block.
    """
    def run(key, slices):
        import pyarrow as pa

        held, size = [], 1
        for piece in slices:
            given = piece.filter(pa.array(piece.column("inst").value_lengths().fill_null(0).to_numpy(zero_copy_only=False) > 0))
            for tick, (m, w) in zip(given.column("tick").to_pylist(), convolve.measures_of(given), strict=True):
                if held and size * len(m) > block_worlds:
                    yield _block(held)
                    held, size = [], 1
                held.append((tick, m, w))
                size *= len(m)
        if held:
            yield _block(held)

    return by_runs(objects.select(*by, "tick", "inst", *(c for c in order if c not in (*by, "tick"))), by, ["tick", *order], "s0 array<long>, s1 array<long>, p array<double>", run)


def _slab_gaps(slabs, blocks: list[tuple], most: int):
    """(largest, sum of) differences of a cell's slabs and its blocks' worlds, at every point of the box of all sums, which is that of the blocks too."""
    lean = convolve.leaning(*(z for z, _ in blocks))
    low, boxes = np.zeros(2, dtype=np.int64), []
    for z, p in blocks:
        z = convolve.upright(z, lean)
        low += z.min(axis=0)
        box = np.zeros(np.ptp(z, axis=0) + 1)
        box[tuple((z - z.min(axis=0)).T)] = p
        boxes.append(box)
    for (points, mass), (k, gap) in zip(slabs, convolve.convolved(*convolve.halves(boxes), most), strict=True):
        row, column = (convolve.upright(points, lean) - low).T
        gap[row - k, column] -= mass
        yield float(np.abs(gap).max()), float(np.abs(gap).sum())


def gaps(objects: DataFrame, by: list[str], order: list[str], block_worlds: int = BLOCK_WORLDS, max_support: int = convolve.MAX_SUPPORT) -> DataFrame:
    """(cell, max_abs, variation): each cell's distribution over all its possible worlds against its convolution, at every point of either, where the latter is made.

    Worlds are enumerated by blocks; blocks meet by transforms over the boxes of their sums, convolution by shifts of its ticks.
    Boxes above `max_support` are compared by slabs, and there the last products of either are by transforms.
    """
    def give(t_lo, t_hi, slabs, blocks):
        first, second = next(slabs), next(slabs, None)
        if second:
            found = list(_slab_gaps(chain([first, second], slabs), blocks, min(convolve.SLAB, max_support)))
            yield max(most for most, _ in found), sum(total for _, total in found) / 2
            return
        points, mass = first
        own, p = convolve.tree(blocks, lambda a, b: convolve.fft_product(a, b, max_support))
        lean = convolve.leaning(points)
        flat = np.concatenate([convolve.upright(points, lean), convolve.upright(own, lean)])
        low, width = flat.min(axis=0), int(np.ptp(flat[:, 1])) + 1
        _, gap = convolve.merged((flat[:, 0] - low[0]) * width + flat[:, 1] - low[1], np.concatenate([mass, -p]))
        yield float(np.abs(gap).max()), float(np.abs(gap).sum() / 2)

    return convolve.by_lattice(objects, by, "max_abs double, variation double", give, max_support=max_support, beside=by_blocks(objects, by, order, block_worlds), slabs=True)


def sampled(objects: DataFrame, by: list[str], key: str, rounds: int, seed: int = 7) -> DataFrame:
    """Monte Carlo control: one drawn world a round, by a hash instead of a random generator."""
    drawn = objects.withColumn("round", F.explode(F.sequence(F.lit(1), F.lit(rounds))))
    draw = F.pmod(F.xxhash64(key, "round", F.lit(seed)), F.lit(1000))
    upto = F.aggregate("inst", F.struct(F.lit(0).cast("long").alias("s"), F.lit(None).cast("long").alias("m")), lambda a, x: F.struct((a["s"] + x["w"]).alias("s"), F.when(a["m"].isNull() & (a["s"] + x["w"] > draw), x["m"]).otherwise(a["m"]).alias("m")))
    drawn = drawn.withColumn("m", upto["m"])
    return drawn.groupBy(*by, "round").agg(F.min("tick").alias("t_lo"), F.max("tick").alias("t_hi"), F.sum("m").alias("s0"), F.sum(F.col("m") * F.col("tick")).alias("s1"))
