"""Reports in and out of text formats, through Spark's own readers and writers."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

FORMATS = {"parquet": {}, "orc": {}, "json": {"ignoreNullFields": "false"}, "csv": {"header": "true", "escape": '"'}}


def save(df: DataFrame, path: str, kind: str, mode: str = "errorifexists") -> None:
    df.write.mode(mode).options(**FORMATS[kind]).format(kind).save(path)


def load(spark: SparkSession, path: str, kind: str, schema) -> DataFrame:
    """A saved report; the schema is given, so nothing is read to infer it."""
    return spark.read.schema(schema).options(**FORMATS[kind]).format(kind).load(path)
