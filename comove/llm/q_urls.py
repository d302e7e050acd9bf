"""op4: the verdict of four host and path rules on every page's url."""

from pyspark.sql import DataFrame, SparkSession

from comove.llm.common import LOWER, UPPER, table
from comove.llm.urls import judge

#: Host, path, verdict.
RULES = [
    ("net", "/", "block"),
    ("example.net", "/en/", "allow"),
    ("example.com", "/de/", "block"),
    ("org", "/fr/", "allow"),
]


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    rules = spark.createDataFrame(RULES, "host string, path string, verdict string")
    return judge(table(spark, sf_dir, "pages"), rules)


ORACLE = rf"""
WITH cut AS (
  SELECT page_id, coalesce(translate(regexp_extract(url, '^.*?://([^/?#]*)', 1, 's'), '{UPPER}', '{LOWER}'), '') AS host,
    coalesce(regexp_extract(url, '^.*?://[^/?#]*([^?#]*)', 1, 's'), '') AS path, row_number() OVER () AS r FROM pages
), rules(h, p, v) AS (VALUES {", ".join(str(r) for r in RULES)}
), fit AS (
  SELECT r, h || p AS rule, v, row_number() OVER (PARTITION BY r ORDER BY length(h || p) DESC) AS k
  FROM cut JOIN rules ON ends_with('.' || host, '.' || h) AND starts_with(path, p)
)
SELECT page_id, host, path, rule, coalesce(v, 'allow') AS verdict FROM cut LEFT JOIN (SELECT * FROM fit WHERE k = 1) USING (r)
"""
