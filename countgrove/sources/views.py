"""Training views over the given tables, as SQL text that Spark and DuckDB both read."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..schema import RecordSchema
from .tables import register_views, table

#: The nine generated predictors, in the order that settles ties.
NINE = ("salary", "commission", "age", "elevel", "car", "zip", "hvalue", "hyears", "loan")

GENERATOR_SQL = """
SELECT rid, salary, CASE WHEN salary > 75000 THEN 0 ELSE 10000 + CAST(floor(ext * 65000 / 105000) AS BIGINT) END AS commission,
       age, elevel, car, zip, CAST(floor(50000 * (zip + 1) + ext * (zip + 1) * 100000 / 105000) AS BIGINT) AS hvalue, hyears, loan,
       CASE WHEN age < 40 OR age >= 60 THEN 1 ELSE 0 END AS f1,
       CASE WHEN 67 * (salary + CASE WHEN salary > 75000 THEN 0 ELSE 10000 + CAST(floor(ext * 65000 / 105000) AS BIGINT) END) - 20 * loan - 2000000 > 0 THEN 1 ELSE 0 END AS f7
FROM (
  SELECT ((l_orderkey * 20000 + l_partkey) * 1000 + l_suppkey) * 8 + l_linenumber AS rid,
         CAST(floor(20000 + o_totalprice * 130000 / 500000) AS BIGINT) AS salary,
         CAST(l_extendedprice AS DOUBLE) AS ext,
         20 + (l_partkey * 31 + l_linenumber) % 61 AS age,
         CAST(n_regionkey AS BIGINT) AS elevel,
         1 + l_suppkey % 20 AS car,
         CAST(round(l_tax * 100) AS BIGINT) AS zip,
         1 + (l_orderkey * 7919 + l_partkey * 104729 + l_suppkey * 1299709 + l_linenumber * 15485863) % 30 AS hyears,
         (l_orderkey * 7919 + l_partkey * 104729 + l_suppkey * 1299709 + l_linenumber * 15485863) % 500001 AS loan
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey
) g"""

#: Number features of a document that both engines compute alike.
DOCUMENT_SQL = """
SELECT doc_id AS rid, CAST(length(text) AS BIGINT) AS chars,
       CAST(length(text) - length(replace(text, ' ', '')) AS BIGINT) AS blanks,
       CAST(length(text) - length(replace(text, '!', '')) AS BIGINT) AS shouts,
       CAST(length(text) - length(replace(text, '|', '')) AS BIGINT) AS bars,
       CAST(length(text) - length(replace(text, '&', '')) AS BIGINT) AS marks,
       quality, toxic
FROM documents JOIN labels USING (doc_id)"""

EVENT_SQL = """
SELECT event_id AS rid, CAST(value AS DOUBLE) AS value, CAST(user_id % 50 AS BIGINT) AS cohort, CAST(event_id % 24 AS BIGINT) AS turn,
       CASE WHEN event_type = 'click' THEN 1 ELSE 0 END AS y
FROM events"""

TURN_SQL = """
SELECT conv_id * 1000 + turn AS rid, CAST(length(text) AS BIGINT) AS chars, CAST(turn AS BIGINT) AS turn,
       CAST(length(text) - length(replace(text, '?', '')) AS BIGINT) AS questions,
       CASE WHEN role = 'user' THEN 1 ELSE 0 END AS y
FROM conversations"""

STAR_SQL = """
SELECT ((l_orderkey * 20000 + l_partkey) * 1000 + l_suppkey) * 8 + l_linenumber AS rid,
       CAST(l_quantity AS DOUBLE) AS quantity, CAST(round(l_discount * 100) AS BIGINT) AS discount, CAST(round(l_tax * 100) AS BIGINT) AS tax,
       CAST(p_size AS BIGINT) AS p_size, p_brand, p_type, c_mktsegment, o_orderpriority, l_linestatus, l_returnflag,
       CASE WHEN l_returnflag = 'R' THEN 1 ELSE 0 END AS y
FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey JOIN customer ON o_custkey = c_custkey"""

PAGE_SQL = """
SELECT page_id AS rid, CAST(length(html) AS BIGINT) AS chars, CAST((length(html) - length(replace(html, '<p>', ''))) / 3 AS BIGINT) AS paragraphs,
       CAST(length(url) - length(replace(url, '/', '')) AS BIGINT) AS slashes,
       CASE WHEN html LIKE '%<html lang="en">%' THEN 1 ELSE 0 END AS y
FROM pages"""

VIEWS = {"generator": GENERATOR_SQL, "document": DOCUMENT_SQL, "event": EVENT_SQL, "turn": TURN_SQL, "star": STAR_SQL, "page": PAGE_SQL}


def view(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    register_views(spark, sf_dir)
    return spark.sql(VIEWS[name])


def generator_view(spark: SparkSession, sf_dir: str) -> DataFrame:
    return view(spark, sf_dir, "generator")


def generator_schema(function: int, categorical: bool = False) -> RecordSchema:
    """All nine predictors ordered; or education, car and zip code as categories."""
    loose = ("elevel", "car", "zip") if categorical else ()
    return RecordSchema(tuple(n for n in NINE if n not in loose), loose, f"f{function}", "rid")


def vector_view(spark: SparkSession, sf_dir: str, dims: int = 64) -> DataFrame:
    """embeddings as e_0 ... with y = 1 for label 0 of ten, and the label itself."""
    df = table(spark, sf_dir, "embeddings")
    return df.select(F.col("vec_id").alias("rid"), *[F.get("embedding", i).cast("double").alias(f"e_{i}") for i in range(dims)], F.col("label"), (F.col("label") == 0).cast("int").alias("y"))
