"""op10: words of documents that stand in benchmark windows."""

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from comove.llm import decontam
from comove.llm.common import LOWER, UPPER, table


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontam.contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")).drop("row")


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that are not contaminated.  Rows are told apart by id and text, both
    of which may be null or repeat; equal rows share their fate."""
    found = decontam.contamination(docs, table(spark, sf_dir, "benchmark"), span=None)
    bad = found.where("contaminated").select(F.col("row").alias("bad_row")).distinct()
    return docs.join(bad, decontam.row_key() == F.col("bad_row"), "left_anti").select(*docs.columns)


ORACLE = rf"""
WITH docs AS (
  SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), '{UPPER}', '{LOWER}'), '[\x00-\x2F\x3A-\x60\x7B-\x7F]+'), lambda x: x <> '') AS w FROM documents
), items AS (
  SELECT DISTINCT item_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), '{UPPER}', '{LOWER}'), '[\x00-\x2F\x3A-\x60\x7B-\x7F]+'), lambda x: x <> '') AS w FROM benchmark
), sized AS (SELECT item_id, w, least(13, len(w)) AS n FROM items WHERE len(w) > 0
), windows AS (
  SELECT DISTINCT item_id, n, array_to_string(w[s:s + n - 1], ' ') AS phrase FROM (SELECT *, unnest(range(1, len(w) - n + 2)) AS s FROM sized)
), lengths AS (SELECT DISTINCT n FROM windows
), spots AS (
  SELECT doc_id, n, s, array_to_string(w[s:s + n - 1], ' ') AS phrase FROM (SELECT *, unnest(range(1, len(w) - n + 2)) AS s FROM docs, lengths WHERE len(w) >= n)
), found AS (SELECT DISTINCT doc_id, item_id, s, n FROM spots JOIN windows USING (n, phrase)
), hit AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(s, s + n)) AS p FROM found) GROUP BY doc_id
), terms AS (SELECT item_id, w, unnest(list_distinct(w)) AS term FROM items WHERE len(w) > 0
), rare AS (
  SELECT item_id, w, term, least(3, len(list_distinct(w))) AS need, row_number() OVER (PARTITION BY item_id, w ORDER BY n, term) AS k
  FROM terms JOIN (SELECT term, count(*) AS n FROM terms GROUP BY term) USING (term) QUALIFY k <= 3
), placed AS (
  SELECT doc_id, p, item_id, rare.w AS w, need, k FROM (SELECT doc_id, unnest(range(1, len(w) + 1)) AS p, unnest(w) AS term FROM docs) JOIN rare USING (term)
), near AS (
  SELECT a.doc_id, count(DISTINCT a.item_id) AS n_near FROM (SELECT * FROM placed WHERE k = 1) a
  LEFT JOIN (SELECT * FROM placed WHERE k = 2) b ON a.doc_id = b.doc_id AND a.item_id = b.item_id AND a.w = b.w AND abs(a.p - b.p) < 13
  LEFT JOIN (SELECT * FROM placed WHERE k = 3) c ON a.doc_id = c.doc_id AND a.item_id = c.item_id AND a.w = c.w AND abs(a.p - c.p) < 13
  WHERE (a.need < 2 OR b.p IS NOT NULL) AND (a.need < 3 OR c.p IS NOT NULL)
    AND greatest(a.p, coalesce(b.p, a.p), coalesce(c.p, a.p)) - least(a.p, coalesce(b.p, a.p), coalesce(c.p, a.p)) < 13
  GROUP BY a.doc_id
), listed AS (SELECT doc_id, count(*) AS n_items, string_agg(i, ',' ORDER BY i) AS names FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS i FROM found) GROUP BY doc_id)
SELECT docs.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items,
  sha256(coalesce(names, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(w) AS contaminated, CAST(coalesce(n_near, 0) AS BIGINT) AS n_near
FROM docs LEFT JOIN hit USING (doc_id) LEFT JOIN listed USING (doc_id) LEFT JOIN near USING (doc_id)
"""
