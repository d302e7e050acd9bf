"""op3: chunk fingerprints of every document and of its edited text."""

from pyspark.sql import DataFrame, SparkSession

from comove.llm.chunks import fingerprint_documents
from comove.llm.common import table


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprint_documents(table(spark, sf_dir, "documents"))
