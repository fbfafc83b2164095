"""Token counts by offset-mapped attribution.

A document is encoded once as a whole. Its tokens lie end to end, so their spans are running sums of
token lengths; sections are sorted spans as well; the interval join of the two is a binary search. A
token that crosses a section boundary is given out by a stated rule:

  first     to the section of its first byte
  last      to the section of its last byte
  majority  to the section with most of its bytes, the earlier one of equals
  share     to each section its part of the bytes (counts are then fractions)

Sections are lines by default, a line keeping its line end; `fields` joins several columns into one
document whose sections are the columns. Cases: null counts as empty; an empty document has one empty
section with no tokens; rows repeat as they are; an empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bpe import SLICE, coder, read_vocabulary


def line_starts(data: bytes) -> np.ndarray:
    """Byte starts of the lines of a text; a final line end opens no further line."""
    ends = np.flatnonzero(np.frombuffer(data, dtype=np.uint8) == 10) + 1
    return np.concatenate([[0], ends[ends < len(data)]]).astype(np.int64)


def attribute(lengths: np.ndarray, starts: np.ndarray, total: int, rule: str = "first") -> tuple[np.ndarray, int]:
    """Tokens of each section, and how many tokens cross a boundary. lengths: of the tokens, in order; starts: of the sections."""
    n = len(starts)
    if not len(lengths):
        return np.zeros(n, dtype=float if rule == "share" else np.int64), 0
    ends = np.cumsum(lengths)
    begins = ends - lengths
    head = np.searchsorted(starts, begins, side="right") - 1
    tail = np.searchsorted(starts, ends - 1, side="right") - 1
    crossing = np.flatnonzero(head != tail)
    if rule == "first":
        return np.bincount(head, minlength=n), len(crossing)
    if rule == "last":
        return np.bincount(tail, minlength=n), len(crossing)
    inside = head == tail
    counts = np.bincount(head[inside], minlength=n).astype(float)
    bounds = np.append(starts, total)
    for k in crossing:
        own = np.arange(head[k], tail[k] + 1)
        part = np.minimum(bounds[own + 1], ends[k]) - np.maximum(bounds[own], begins[k])
        if rule == "share":
            counts[own] += part / lengths[k]
        else:
            counts[own[np.argmax(part)]] += 1
    return (counts if rule == "share" else counts.astype(np.int64)), len(crossing)


def count_tokens(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", fields: list[str] | None = None, rule: str = "first", vocabulary: str | None = None) -> DataFrame:
    """(doc_id, n_tokens, n_sections, n_crossing, section_starts, section_tokens): one row a document, sections in order."""
    sent = docs.sparkSession.sparkContext.broadcast(read_vocabulary(vocabulary))
    columns = fields or [text_col]
    kind = "double" if rule == "share" else "long"
    schema = f"`{id_col}` {docs.schema[id_col].dataType.simpleString()}, n_tokens long, n_sections long, n_crossing long, section_starts array<long>, section_tokens array<{kind}>"

    def run(batches):
        import pyarrow as pa

        bpe = coder(sent.value)
        types = [pa.int64()] * 3 + [pa.list_(pa.int64()), pa.list_(pa.float64() if rule == "share" else pa.int64())]
        names = ["n_tokens", "n_sections", "n_crossing", "section_starts", "section_tokens"]
        for batch in batches:  # ids stay as Arrow has them
            for at in range(0, batch.num_rows, SLICE):
                part, rows = batch.slice(at, SLICE), []
                every = [[p or "" for p in parts] for parts in zip(*(part.column(f"f{k}").to_pylist() for k in range(len(columns))), strict=True)]
                for parts, ids in zip(every, bpe.encode_many("".join(p) for p in every), strict=True):
                    data = "".join(parts).encode()
                    lengths = bpe.token_len[np.frombuffer(ids, dtype="<u4")]
                    starts = np.cumsum([0, *(len(p.encode()) for p in parts[:-1])]).astype(np.int64) if fields else line_starts(data)
                    counts, crossing = attribute(lengths, starts, len(data), rule)
                    rows.append((len(lengths), len(starts), crossing, starts, counts))
                yield pa.RecordBatch.from_arrays([part.column("id"), *(pa.array(x, type=t) for x, t in zip(zip(*rows, strict=True), types, strict=True))], names=[id_col, *names])
        bpe.forget()

    return docs.select(F.col(id_col).alias("id"), *(F.col(c).cast("string").alias(f"f{k}") for k, c in enumerate(columns))).mapInArrow(run, schema)


QUERY = "op1_offset_mapped_token_counts"


def query(spark, sf_dir):
    return count_tokens(spark.read.parquet(f"{sf_dir}/documents.parquet"))
