"""The corpus pipeline: reject toxic documents, drop exact and near copies, mix the sources, encode.

Each stage takes all that its predecessor kept, and is written and read again before the next.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from imprecise_trends.llm import bpe, exact_dedup, mixing, prob_minhash, toxicity
from imprecise_trends.llm.common import stored


def reject_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 3: rows that score below the cut-off, with the columns of documents."""
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    name = next(n for n in (f"_score{k}" for k in range(len(docs.columns) + 1)) if n not in docs.columns)
    kept = toxicity.scored(docs, toxicity.fit(docs, labels), score_col=name)
    return kept.where(F.col(name) < toxicity.CUT_OFF).select(*(F.col(f"`{c}`") for c in docs.columns))


def drop_exact_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 10: of equal texts the row with the largest doc_id."""
    return exact_dedup.deduplicate(docs)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 5: one document of each class."""
    return prob_minhash.deduplicate(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 2: each document as often as the mix takes it."""
    return mixing.mixed(docs)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 9: ids of each document of the mix, and digests of ids and decoded text."""
    return bpe.encode(docs, keep_decoded=False)


STAGES = [("toxicity", reject_toxic), ("exact dedup", drop_exact_copies), ("near dedup", drop_near_copies), ("source mixing", mix_sources), ("encoding", encode)]

#: The first stage's model can't be stated in SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        docs = stored(docs) if k < len(STAGES) - 1 else docs
    return docs
