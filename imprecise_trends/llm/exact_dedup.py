"""Exact dedup by a heavy-hitter split.

Misra-Gries summaries (Spark's native frequent-items sketch, which keeps a bounded number of counters and
lowers all of them when it is full) propose the digests that may be frequent: one a task, then merged level by level,
so that no task reads more than FAN of them. The exact counts and survivors of what they propose are then verified, and these at most
COUNTERS rows are broadcast: rows of frequent digests are decided where they are read and never
shuffled. What is left has groups of under about 2 / COUNTERS of the rows and takes an ordinary shuffle.

Cases: a null text counts as empty, so null and empty texts are one group. A null doc_id loses against
any other; if a whole group has null ids, keep_id is null. Rows that repeat both id and text carry the
same flags in `annotate`; `deduplicate` returns one of them. An empty table gives an empty result. Other
columns are ignored by `annotate` and passed through by `deduplicate`.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import ascii_lower, cut

#: Counters of a summary, 16 bytes each; at most as many digests are broadcast.
COUNTERS = 4_096
FAN = 64


def _proposed(keyed: DataFrame, counters: int) -> DataFrame:
    """(key) of the 64-bit keys that the merged summaries hold; at most `counters` rows."""
    k, placed = F.lit(counters), keyed.select("key", F.spark_partition_id().alias("task"))
    tasks = 1 + (placed.agg(F.max("task")).first()[0] or 0)
    summaries = placed.groupBy(F.floor(F.col("task") / FAN).alias("g")).agg(F.call_function("approx_top_k_accumulate", "key", k).alias("s"))
    while tasks > FAN:
        tasks = -(-tasks // FAN)
        if tasks > FAN:
            summaries = summaries.groupBy(F.floor(F.col("g") / FAN).alias("g")).agg(F.call_function("approx_top_k_combine", "s", k).alias("s"))
    whole = summaries.groupBy(F.lit(0).alias("g")).agg(F.call_function("approx_top_k_combine", "s", k).alias("s"))  # no group of no rows
    return whole.select(F.explode(F.call_function("approx_top_k_estimate", "s", k)).alias("x")).select(F.col("x.item").alias("key"))


def _winners(keyed: DataFrame, counters: int) -> DataFrame:
    """(digest, keep_id, group_size) of the digests the bounded pass proposes, with exact counts; each holds more than 1 / counters of a summary's rows."""
    proposed = _proposed(keyed, counters)
    return (keyed.join(F.broadcast(proposed), "key", "left_semi").groupBy("digest")
            .agg(F.max("id").alias("keep_id"), F.count("*").alias("group_size")).where("group_size > 1"))


def annotate(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", counters: int = COUNTERS) -> DataFrame:
    """(doc_id, keep_id, group_size, kept, text_sha256) for each row of docs."""
    keyed = cut(docs.select(F.col(id_col).alias("id"), F.sha2(ascii_lower(F.col(text_col)), 256).alias("digest")).withColumn("key", F.xxhash64("digest")))
    heavy = cut(_winners(keyed, counters))
    decided = keyed.join(F.broadcast(heavy), "digest").select("digest", "id", "keep_id", "group_size")
    group = Window.partitionBy("digest")
    rest = (keyed.join(F.broadcast(heavy), "digest", "left_anti")
            .select("digest", "id", F.max("id").over(group).alias("keep_id"), F.count("*").over(group).alias("group_size")))
    return decided.unionByName(rest).select(
        F.col("id").alias(id_col), "keep_id", "group_size",
        F.col("id").eqNullSafe(F.col("keep_id")).alias("kept"), F.col("digest").alias("text_sha256"))


def deduplicate(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", counters: int = COUNTERS) -> DataFrame:
    """The rows of docs that stay, with all their columns."""
    row = F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("row")
    digest = F.sha2(ascii_lower(F.col(text_col)), 256).alias("digest")
    keyed = cut(docs.select(digest, F.col(id_col).alias("id")).withColumn("key", F.xxhash64("digest")))
    heavy = F.broadcast(cut(_winners(keyed, counters)))
    rows = docs.select(digest, F.col(id_col).alias("id"), row)
    live = (rows.join(heavy, "digest", "left").where("group_size is null or id <=> keep_id").select("digest", "id", "row"))
    first = F.row_number().over(Window.partitionBy("digest").orderBy(F.desc_nulls_last("id")))
    return live.withColumn("place", first).where("place = 1").select("row.*")


QUERY = "op10_exact_dedup_heavy_hitters"
ORACLE = """
select doc_id, max(doc_id) over g as keep_id, count(*) over g as group_size,
       doc_id is not distinct from max(doc_id) over g as kept, text_sha256
from (select doc_id, sha256(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')) as text_sha256
      from documents)
window g as (partition by text_sha256)
"""


def query(spark, sf_dir):
    return annotate(spark.read.parquet(f"{sf_dir}/documents.parquet"))
