"""Structured Streaming forms of the batch functions.

Sketches need only Spark's built-in stateful aggregate: `sketches` on a streaming frame of objects is the batch
function. Late objects need no special case, sums being free of order; those behind the watermark are
dropped by Spark and counted in its progress. Distributions take `transform_with_state`-like custom state: `line_pmfs`.
"""

from __future__ import annotations

import pickle
from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import cube, sketch
from ..operators.convolve import MAX_SUPPORT, RoundedLines, added, merged, product, tree


def read(spark: SparkSession, path: str, schema, files_per_trigger: int | None = None) -> DataFrame:
    reader = spark.readStream.schema(schema)
    return (reader.option("maxFilesPerTrigger", files_per_trigger) if files_per_trigger else reader).parquet(path)


def deduplicated(objects: DataFrame, key: str, delay: str, time: str = "ts") -> DataFrame:
    """Drops retransmitted objects within the watermark."""
    return objects.withWatermark(time, delay).dropDuplicatesWithinWatermark([key])


def sketches(objects: DataFrame, by: list[str]) -> DataFrame:
    return sketch.additive(objects, by)


def windowed(objects: DataFrame, by: list[str], length: str, delay: str, slide: str | None = None, time: str = "ts") -> DataFrame:
    """Sketches of tumbling or sliding windows."""
    marked = objects.withWatermark(time, delay) if objects.isStreaming else objects
    return sketch.additive(marked.withColumn("window", F.window(time, length, slide) if slide else F.window(time, length)), ["window", *by])


def sessions(objects: DataFrame, by: list[str], gap: str, delay: str, time: str = "ts") -> DataFrame:
    marked = objects.withWatermark(time, delay) if objects.isStreaming else objects
    return sketch.additive(marked.withColumn("window", F.session_window(time, gap)), ["window", *by])


def path(objects: DataFrame, path_: list[list[str]]) -> DataFrame:
    """All cuboids of a path as one stateful aggregate."""
    return cube.grouped(objects, cube.validated(path_), path_[-1])


def line_pmfs(objects: DataFrame, by: list[str], kinds: str, max_support: int = MAX_SUPPORT, rounding: str = "lattice") -> DataFrame:
    """(cell, n, support, t_lo, t_hi, pmf) after each batch that reaches a cell; state: the cell's distribution.

    kinds: the cell columns' DDL. rounding `lattice` is exact and free of order: objects of a batch and tick meet
    first, then the state once a tick. `per_step` rounds slope and intercept after each object, in order of
    arrival (tick, then seed, within a batch). A hot cell can be salted by adding a salt to `by`; parts multiply when read.
    """
    def exact(state, frame):
        n, lo, hi, points, mass = state or (0, None, None, np.zeros((1, 2), dtype=np.int64), np.ones(1))
        for k, own in frame.groupby("tick"):
            parts = [merged(np.array([x["m"] for x in inst], dtype=np.int64), np.array([x["w"] for x in inst]) / 1000.0) for inst in own["inst"]]
            s, p = tree(parts, lambda a, b: added(a, b, max_support))
            points, mass = product((points, mass), (np.stack([s, k * s], axis=1), p), max_support)
            n, lo, hi = n + len(parts), int(k if lo is None else min(lo, k)), int(k if hi is None else max(hi, k))
        return (n, lo, hi, points, mass), len(mass), lo, hi, (points, mass)

    def stepped(state, frame):
        n, lines = state or (0, RoundedLines())
        frame = frame.sort_values([c for c in ("tick", "seed") if c in frame.columns])
        for k, inst in zip(frame["tick"], frame["inst"], strict=True):
            m, w = merged(np.array([x["m"] for x in inst], dtype=np.int64), np.array([x["w"] for x in inst]) / 1000.0)
            lines.arrive(int(k), list(zip(m.tolist(), w.tolist(), strict=True)))
        at = np.nonzero(lines.mass)
        return (n + len(frame), lines), len(at[0]), lines.lo, lines.hi, (np.stack([at[0] + lines.low[0], at[1] + lines.low[1]], axis=1), lines.mass[at])

    step = {"lattice": exact, "per_step": stepped}[rounding]

    def run(key, frames, state):
        held = pickle.loads(state.get[0]) if state.exists else None
        held, support, lo, hi, pmf = step(held, pd.concat(list(frames)))
        state.update((pickle.dumps(held),))
        yield pd.DataFrame([(*key, held[0], support, lo, hi, pickle.dumps(pmf))], columns=[*by, "n", "support", "t_lo", "t_hi", "pmf"])

    return objects.groupBy(*by).applyInPandasWithState(run, f"{kinds}, n long, support long, t_lo long, t_hi long, pmf binary", "state binary", "update", "NoTimeout")


def path_pmfs(objects: DataFrame, path_: list[list[str]], rounding: str = "lattice", max_support: int = MAX_SUPPORT) -> DataFrame:
    """The same for the cells of every cuboid of a path: one update of an object is one of each cuboid."""
    every = cube.validated(path_)[-1]
    placed = cube.on_path(objects, path_)
    kinds = ", ".join(f"`{c}` {placed.schema[c].dataType.simpleString()}" for c in ["cuboid", *every])
    return line_pmfs(placed, ["cuboid", *every], kinds, max_support, rounding)


def alerts(sums: DataFrame, tau: float, tau_p: float, sink: Callable[[DataFrame, int], None]):
    """A stream writer that hands the cells which bounds can't reject to `sink`, batch by batch."""
    from ..operators.exceptions import bounded

    def each(batch: DataFrame, number: int) -> None:
        sink(bounded(sketch.finalize(batch), tau, tau_p).where("verdict <> 'reject'"), number)

    return sums.writeStream.outputMode("update").foreachBatch(each)
