"""The registered queries of the corpus operators, each over its whole table with production parameters, and their SQL."""

from __future__ import annotations

import corpus_pipeline

from . import bpe, exact_dedup, hnsw, license_scan, mixing, personal_data, prob_minhash, token_counts, toxicity, warc

MODULES = [token_counts, mixing, toxicity, license_scan, prob_minhash, personal_data, warc, hnsw, bpe, exact_dedup]


def queries():
    return {m.QUERY: m.query for m in MODULES} | {"pipeline": corpus_pipeline.run}


def oracle_sql():
    return {m.QUERY: m.ORACLE for m in MODULES if getattr(m, "ORACLE", None)}
