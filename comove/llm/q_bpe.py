"""op8: byte-level BPE ids of every document, and back."""

from pyspark.sql import DataFrame, SparkSession

from comove.llm.bpe import encode_documents
from comove.llm.common import table


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encode_documents(table(spark, sf_dir, "documents"))


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document with its ids, one row each."""
    return encode_documents(docs, with_ids=True, with_decoded=False)
