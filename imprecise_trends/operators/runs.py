"""Joins and grouped kernels over cells, whose keys may be null.

`by_runs` is the grouped kernel of this package: rows are dealt by key and sorted, and a task streams through
the runs of equal keys. Many small cells share a task without a call each, and a run is handed over as
slices, so a kernel that folds them holds no more than its own state.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator
from itertools import chain, groupby

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def kinds(df: DataFrame, by: list[str]) -> str:
    """The DDL of some columns, each followed by a comma."""
    return "".join(f"`{c}` {df.schema[c].dataType.simpleString()}, " for c in by)


def with_cells(rows: DataFrame, cells: DataFrame, by: list[str], how: str = "inner") -> DataFrame:
    """rows joined with one row a cell; null keys are equal. Without keys the cells are one row, which is broadcast."""
    if not by:
        return rows.crossJoin(F.broadcast(cells)) if how == "inner" else rows.join(F.broadcast(cells), F.lit(True), how)
    renamed = cells.withColumnsRenamed({c: f"_of_{c}" for c in by})
    on = [F.col(c).eqNullSafe(F.col(f"_of_{c}")) for c in by]
    return rows.join(renamed, on, how).drop(*(f"_of_{c}" for c in by))


def pieces(batches: Iterable, by: list[str]) -> Iterator[tuple[tuple, object]]:
    """(key, slice) for each run of equal keys inside a batch."""
    import pyarrow as pa

    for batch in batches:
        if not batch.num_rows:
            continue
        new = np.zeros(batch.num_rows, dtype=bool)
        new[0] = True
        for c in by:
            codes = batch.column(c).dictionary_encode().indices.fill_null(-1).to_numpy(zero_copy_only=False)
            new[1:] |= codes[1:] != codes[:-1]
        at = np.flatnonzero(new)
        keys = [batch.column(c).take(pa.array(at)).to_pylist() for c in by]
        for k, (begin, end) in enumerate(zip(at.tolist(), [*at[1:].tolist(), batch.num_rows], strict=True)):
            yield tuple(x[k] for x in keys), batch.slice(begin, end - begin)


def by_runs(rows: DataFrame, by: list[str], order: list[str], fields: str, kernel: Callable[[tuple, Iterator], Iterable[tuple]], partitions: int | None = None) -> DataFrame:
    """(by, fields): what kernel(key, slices) yields for the rows of each key, which come in `order`.

    slices are Arrow batches of the rows; fields is DDL of long, int, double, string and arrays of these.
    """
    n = partitions or int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    dealt = rows.repartition(n, *(F.col(c) for c in by)) if by else rows.repartition(1)
    dealt = dealt.sortWithinPartitions(*by, *order)
    parts = [x.split() for x in fields.split(", ")]

    def run(batches):
        import pyarrow as pa

        plain = {"long": pa.int64(), "int": pa.int32(), "double": pa.float64(), "string": pa.string()}
        types = [pa.list_(plain[k[6:-1]]) if k.startswith("array<") else plain[k] for _, k in parts]
        batches = iter(batches)
        first = next(batches, None)
        if first is None:
            return
        keys = [first.schema.field(c).type for c in by]

        def made(held):
            columns = list(zip(*held, strict=True))
            return pa.RecordBatch.from_arrays([pa.array(x, type=t) for x, t in zip(columns, [*keys, *types], strict=True)], names=[*by, *(name for name, _ in parts)])

        held, size = [], 0
        for key, own in groupby(pieces(chain([first], batches), by), key=lambda x: x[0]):
            for row in kernel(key, (piece for _, piece in own)):
                held.append((*key, *row))
                size += sum(len(x) if hasattr(x, "__len__") else 1 for x in row)
                if size > 1_000_000:
                    yield made(held)
                    held, size = [], 0
        if held:
            yield made(held)

    return dealt.mapInArrow(run, kinds(rows, by) + fields)
