"""Cuboids: a popular path, its update by arriving objects, the full cube, dense cells, and a store partitioned by cuboid."""

from __future__ import annotations

from itertools import combinations, product

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import convolve, sketch
from .runs import with_cells

MAX_DOMAIN = 100_000_000


def paths(dimensions: list[str]) -> list[list[list[str]]]:
    """Every chain from the apex that adds one dimension a step."""
    if not dimensions:
        return [[[]]]
    out = []
    for d in dimensions:
        rest = [x for x in dimensions if x != d]
        out += [[*p, sorted(dimensions)] for p in paths(rest)]
    return out


def level_paths(levels: dict[str, list[str]]) -> list[list[list[str]]]:
    """Every chain from the apex where a step drills one dimension by one level; levels: columns of each dimension, coarse to fine."""
    def below(at: dict[str, int]) -> list[list[list[str]]]:
        own = [c for d, n in at.items() for c in levels[d][:n]]
        steps = [at | {d: n + 1} for d, n in at.items() if n < len(levels[d])]
        return [[own, *rest] for step in steps for rest in below(step)] if steps else [[own]]

    return below(dict.fromkeys(levels, 0))


def on_levels(path: list[list[str]], levels: dict[str, list[str]]) -> list[list[str]]:
    """A path, coarse to fine, checked: each step lowers one dimension by one level."""
    if path not in level_paths(levels):
        raise ValueError(f"{path} isn't a chain of single steps over {levels}")
    return path


def validated(path: list[list[str]]) -> list[list[str]]:
    """A path, coarse to fine: each cuboid must hold the one before it."""
    for a, b in zip(path, path[1:], strict=False):
        if not set(a) < set(b):
            raise ValueError(f"{b} doesn't refine {a}")
    return path


def _labelled(cells: DataFrame, cuboid: list[str], every: list[str], types: dict[str, str]) -> DataFrame:
    """All dimension columns, null where rolled up; the cuboid's name tells rolled up from null."""
    return cells.select(F.lit("/".join(cuboid) or "all").alias("cuboid"), *(F.col(d) if d in cuboid else F.lit(None).cast(types[d]).alias(d) for d in every), *(c for c in cells.columns if c not in every))


def path_sketches(objects: DataFrame, path: list[list[str]], arithmetic: str = sketch.FAST, cascade: bool = True, independent: bool = True) -> DataFrame:
    """Additive sketches of every cuboid of the path in one scan: the finest first, coarser ones from finer.

    With cascade off, or where cells aren't independent, each cuboid is summed from the objects.
    """
    every = validated(path)[-1]
    types = {d: objects.schema[d].dataType.simpleString() for d in every}
    finest = sketch.additive(objects, every, arithmetic)
    out, cells = _labelled(finest, every, every, types), finest
    for cuboid in reversed(path[:-1]):
        cells = sketch.roll_up(cells, cuboid) if cascade and independent else sketch.additive(objects, cuboid, arithmetic)
        cells = cells.where("n > 0") if not cuboid else cells
        out = out.unionByName(_labelled(cells, cuboid, every, types))
    return out


def on_path(objects: DataFrame, path: list[list[str]]) -> DataFrame:
    """Each object once a cuboid of the path, with its name, and nulls for rolled-up dimensions. Narrow: a stream may take it too."""
    every = validated(path)[-1]
    types = {d: objects.schema[d].dataType.simpleString() for d in every}
    at = F.array(*(F.struct(F.lit("/".join(c) or "all").alias("cuboid"), *((F.col(d) if d in c else F.lit(None).cast(types[d])).alias(d) for d in every)) for c in path))
    rest = [c for c in objects.columns if c not in every]
    return objects.select(*rest, F.explode(at).alias("_at")).select("_at.*", *rest)


def path_pmfs(objects: DataFrame, path: list[list[str]], salts: int = 8, max_support: int = convolve.MAX_SUPPORT) -> DataFrame:
    """Distributions of every cuboid of the path as arrays (cuboid, dimensions, t_lo, t_hi, s0, s1, p): finer cells multiply into coarser ones."""
    every = validated(path)[-1]
    types = {d: objects.schema[d].dataType.simpleString() for d in every}
    cells = convolve.sum_arrays(objects, every, salts, max_support=max_support)
    out = _labelled(cells, every, every, types)
    for cuboid in reversed(path[:-1]):
        cells = convolve.multiplied(cells, cuboid, [c for c in cells.columns if c in every and c not in cuboid], max_support=max_support)
        out = out.unionByName(_labelled(cells, cuboid, every, types))
    return out


def update_path(stored: DataFrame, arriving: DataFrame, path: list[list[str]], arithmetic: str = sketch.FAST, max_support: int = convolve.MAX_SUPPORT, chunk: int | None = None) -> DataFrame:
    """The stored cells of a path after more objects have come: each goes into its cell of every cuboid, new cells open.

    stored: of `path_sketches` or of `path_pmfs`. Both kinds of update are free of order, so what is within and what
    is beyond a cell's window needs no case, and the objects of a batch meet each other before they meet the store.
    With `chunk`, distributions come as rows of at most so many points.
    """
    every = validated(path)[-1]
    keys = ["cuboid", *every]
    if "s0" in stored.columns:
        return convolve.multiplied(stored.unionByName(path_pmfs(arriving, path, max_support=max_support)), keys, [], max_support=max_support, chunk=chunk)
    return sketch.roll_up(stored.unionByName(path_sketches(arriving, path, arithmetic)), keys)


def grouped(objects: DataFrame, sets: list[list[str]], dimensions: list[str], arithmetic: str = sketch.FAST) -> DataFrame:
    """The same by one grouping-sets aggregate: more rows before the shuffle, one state in a stream."""
    terms = sketch._terms(arithmetic)
    prepared = objects.select(*dimensions, "tick", *(c.alias(k) for k, c in terms.items()))
    sums = [F.sum(F.col(k).cast(arithmetic)).cast(arithmetic).alias(k) for k in terms]
    got = prepared.groupingSets([[F.col(d) for d in s] for s in sets], *dimensions).agg(F.grouping_id().alias("level"), F.count("*").alias("n"), F.min("tick").alias("t_lo"), F.max("tick").alias("t_hi"), *sums)
    return got


def full(objects: DataFrame, dimensions: list[str], arithmetic: str = sketch.FAST) -> DataFrame:
    """Every cuboid."""
    return grouped(objects, [list(s) for n in range(len(dimensions) + 1) for s in combinations(dimensions, n)], dimensions, arithmetic)


def dense(cells: DataFrame, dimensions: list[str], max_domain: int = MAX_DOMAIN, domains: dict[str, list] | None = None) -> DataFrame:
    """Adds the empty cells of a cuboid, as null lines. Domains are given, or the dimensions' distinct values.

    Their product is what is asked for, so it is counted first, and one above `max_domain` cells is refused.
    """
    found = [d for d in dimensions if d not in (domains or {})]
    sizes = list(cells.agg(*(F.count_distinct(F.struct(d)) for d in found)).first()) if found else []
    total = 1
    for n in [*sizes, *(len(domains[d]) for d in dimensions if domains and d in domains)]:
        total *= max(n, 1)
    if total > max_domain:
        raise ValueError(f"a dense cuboid of {total} cells")
    domain = cells.sparkSession.range(1).select()
    for d in dimensions:
        kind = cells.schema[d].dataType.simpleString()
        values = cells.select(d).distinct() if d in found else cells.sparkSession.range(1).select(F.explode(F.array(*(F.lit(x).cast(kind) for x in domains[d]))).alias(d))
        domain = domain.crossJoin(values)
    return with_cells(domain, cells, dimensions, "left")


def save(cells: DataFrame, path: str) -> None:
    cells.write.mode("overwrite").partitionBy("cuboid").parquet(path)


def load(spark, path: str, cuboid: str | None = None) -> DataFrame:
    """Reads a store; a cuboid is a partition, so others aren't read."""
    df = spark.read.parquet(path)
    return df.where(F.col("cuboid") == cuboid) if cuboid else df


def lattice(dimensions: list[str]) -> list[tuple[str, ...]]:
    return [tuple(d for d, on in zip(dimensions, bits, strict=True) if on) for bits in product((False, True), repeat=len(dimensions))]
