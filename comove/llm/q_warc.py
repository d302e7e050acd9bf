"""op7: every page written to dictionary-compressed archives and read back."""

from pyspark.sql import DataFrame, SparkSession

from comove.llm import warc
from comove.llm.common import table


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.read(warc.write(table(spark, sf_dir, "pages")))
