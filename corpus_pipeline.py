"""Corpus pipeline: language, near copies, contamination, tokens.

Each stage takes (spark, docs, sf_dir) and returns the documents it keeps, with
the columns of ``documents``; the last one returns the encoded corpus.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from comove.llm import q_bpe, q_decontam, q_jaccard, q_langid
from comove.llm.common import cut, table

STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("language_id", q_langid.stage),
    ("ngram_jaccard_join", q_jaccard.stage),
    ("decontamination", q_decontam.stage),
    ("bpe_encoding", q_bpe.stage),
]

#: A learned language model decides the first stage, which SQL cannot express.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = cut(docs, f"pipeline-{name}")
    return docs
