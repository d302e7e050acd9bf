"""op2: documents linked by 3-word shingle sets at a Jaccard similarity of 0.9."""

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from comove.llm.common import table
from comove.llm.jaccard import join_classes


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = join_classes(table(spark, sf_dir, "documents"), k=3, num=90, den=100)
    return found.select("doc_id", "n_shingles", "component_id", "class_id", "n_links")


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies (five words, 0.8): the one with
    the smallest id, a null id last, then the smallest set digest and row key.
    Ids may repeat or be null: only the texts decide what is a copy.  Documents
    without words are no copies of each other; rows equal in every column are one
    document."""
    docs = docs.withColumn("row", F.xxhash64(*docs.columns))
    rows = join_classes(docs, k=5, num=80, den=100, count_links=False)
    first = rows.where("component is not null").groupBy("component").agg(F.min(F.struct(F.col("doc_id").isNull().alias("last"), "doc_id", "digest", "row")).alias("first"))
    keep = first.select("first.row").unionByName(rows.where("component is null").select("row").distinct())
    return docs.join(keep, "row", "left_semi").dropDuplicates(["row"]).drop("row")
