"""Loaders of the flat tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def views(spark: SparkSession, sf_dir: str, *names: str) -> None:
    """Temporary views of tables, for SQL."""
    for n in names or TABLES:
        load(spark, sf_dir, n).createOrReplaceTempView(n)


def json_lines(spark: SparkSession, path: str, schema=None, share: float = 1.0) -> DataFrame:
    """Documents from JSON lines: by a given schema, or by one inferred from a share of them. Lines that aren't JSON become
    documents without fields where the schema is given, and stay in a column `_corrupt_record` where it is inferred."""
    reader = spark.read.option("mode", "PERMISSIVE")
    return (reader.schema(schema) if schema is not None else reader.option("samplingRatio", share)).json(path)
