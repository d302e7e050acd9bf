"""op1: language-model scores of every document, learned from nine tenths of them."""

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from comove.llm import lm
from comove.llm.common import held_by_crc, table


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lm.score(table(spark, sf_dir, "documents"), held_by_crc(F.col("doc_id"), 10, 0))
