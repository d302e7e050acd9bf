"""op6: language of every document, learned from three quarters of them."""

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from comove.llm import langid
from comove.llm.common import held_by_crc, table


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    held_out = held_by_crc(F.col("doc_id"), 4, 2)
    model = langid.fit(docs, ~held_out)
    return langid.predict(docs.withColumn("held_out", held_out), model, ["doc_id", "held_out"])


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in a learned language; what has no letter, or no language that
    holds half of its words, goes."""
    model = langid.fit(docs, F.lit(True))
    names = docs.columns
    lang, score = (next(f"{c}_{i}" for i in range(len(names) + 1) if f"{c}_{i}" not in names) for c in ("judged", "share"))
    found = langid.predict(docs, model, names, lang, score)
    return found.where((F.col(lang) != "und") & (F.col(score) >= 0.5)).select(*names)
