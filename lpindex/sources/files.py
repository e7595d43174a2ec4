"""Query logs from text files, and graphs to and from XML."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from lpindex.functions.paths import parse

_QUERY = T.StructType([T.StructField("steps", T.ArrayType(T.StringType())), T.StructField("family", T.IntegerType()), T.StructField("value", T.StringType())])


def read_log(spark: SparkSession, path: str, kind: str = "text") -> DataFrame:
    """(query, steps, family, value) of a log with a path query a line; CSV and JSON logs have a column ``query``.  Lines that are no query are left out."""
    raw = spark.read.text(path).select(F.col("value").alias("query")) if kind == "text" else (spark.read.option("header", True) if kind == "csv" else spark.read).format(kind).load(path).select("query")

    @F.udf(_QUERY)
    def parsed(text):
        try:
            q = parse(text)
        except (ValueError, AttributeError):
            return None
        return list(q.steps), q.family, q.value

    return raw.withColumn("q", parsed("query")).where("q is not null").select("query", "q.steps", "q.family", "q.value")


def write_xml(rows: DataFrame, path: str, tag: str) -> None:
    """Each row as an element; struct and array columns as nested elements."""
    rows.write.format("xml").option("rowTag", tag).option("rootTag", f"{tag}_list").mode("overwrite").save(path)


def read_xml(spark: SparkSession, path: str, tag: str, schema: T.StructType) -> DataFrame:
    return spark.read.format("xml").option("rowTag", tag).schema(schema).load(path)
