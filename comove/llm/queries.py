"""The registered queries of this subpackage, with their DuckDB SQL where it exists."""

from __future__ import annotations

from collections.abc import Callable
from importlib import import_module

from pyspark.sql import DataFrame, SparkSession

Query = Callable[[SparkSession, str], DataFrame]

#: Query name -> module of this subpackage that defines ``query`` (and ``ORACLE``).
MODULES = {
    "op1_lm_scoring": "q_lm",
    "op2_ngram_jaccard": "q_jaccard",
    "op3_chunk_fingerprints": "q_chunks",
    "op4_url_filters": "q_urls",
    "op5_tool_calls": "q_toolcalls",
    "op6_language_id": "q_langid",
    "op7_warc_writer": "q_warc",
    "op8_bpe_codec": "q_bpe",
    "op9_training_order": "q_shards",
    "op10_decontamination": "q_decontam",
}


def queries() -> dict[str, Query]:
    return {name: import_module(f"comove.llm.{m}").query for name, m in MODULES.items()}


def oracle_sql() -> dict[str, str]:
    found = {name: getattr(import_module(f"comove.llm.{m}"), "ORACLE", None) for name, m in MODULES.items()}
    return {name: sql for name, sql in found.items() if sql}
