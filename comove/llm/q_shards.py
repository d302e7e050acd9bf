"""op9: all documents' token sequences in a keyed training order, written and read back."""

from pyspark.sql import DataFrame, SparkSession

from comove.llm import shards
from comove.llm.common import table


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shards.records(shards.materialise(table(spark, sf_dir, "documents")))
