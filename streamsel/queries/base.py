"""A register of queries with their SQL, and inputs that several of them share."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from streamsel.functions import points as P
from streamsel.sources.tables import table

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(run):
        QUERIES[name] = run
        if sql:
            ORACLES[name] = sql
        return run

    return add


def text_tf(spark: SparkSession, sf_dir: str, m: int, name: str = "documents", id_col: str = "doc_id") -> DataFrame:
    """Long term counts (point_id, feature_id, value) over the m words in most documents."""
    docs = table(spark, sf_dir, name, id_col, "text")
    return P.text_long(docs, P.vocabulary(P.word_counts(docs, id_col, "text"), m), id_col, "text")


def text_unit(spark: SparkSession, sf_dir: str, m: int) -> DataFrame:
    """Packed unit points of documents."""
    docs = table(spark, sf_dir, "documents", "doc_id", "text")
    return P.text_points(docs, P.text_vocabulary(docs, "doc_id", "text", m))


def unit_long(tf: DataFrame) -> DataFrame:
    sizes = tf.groupBy("point_id").agg(F.sqrt(F.sum(F.col("value") * F.col("value"))).alias("norm"))
    return tf.join(sizes, "point_id").select("point_id", "feature_id", (F.col("value") / F.col("norm")).alias("value"))


def tf_sql(m: int, name: str = "documents", id_col: str = "doc_id") -> str:
    """CTEs `tf` and `unit` (point_id, feature_id, value)."""
    return f"""
tok AS (SELECT {id_col} AS point_id, unnest(regexp_extract_all(lower(coalesce(text, '')), '\\p{{L}}+')) AS word FROM {name}),
cnt AS (SELECT point_id, word, count(*) AS n FROM tok GROUP BY ALL),
voc AS (SELECT word, row_number() OVER (ORDER BY df DESC, word) - 1 AS feature_id, df
        FROM (SELECT word, count(*) AS df FROM cnt GROUP BY word ORDER BY df DESC, word LIMIT {m})),
tf AS (SELECT point_id, CAST(feature_id AS BIGINT) AS feature_id, CAST(n AS DOUBLE) AS value, df FROM cnt JOIN voc USING (word)),
unit AS (SELECT point_id, feature_id, value / sqrt(sum(value * value) OVER (PARTITION BY point_id)) AS value FROM tf)"""


def longs(df: DataFrame, *names: str) -> DataFrame:
    return df.withColumns({n: F.col(n).cast("long") for n in names})


def rounded(df: DataFrame, digits: int, *names: str) -> DataFrame:
    """Rounded doubles without negative zeros."""
    return df.withColumns({n: F.round(n, digits) + F.lit(0.0) for n in names})
