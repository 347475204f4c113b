"""Lexicons in the common file formats: text with one word a line, CSV, JSON, ORC and Parquet; bucketed tables for repeated joins."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def write(lexicon: DataFrame, path: str, kind: str) -> None:
    """Text keeps the words alone, a line feed after each; the other formats keep all columns."""
    if kind == "text":
        lexicon.orderBy("ord").select("word").write.text(path)
    elif kind == "csv":
        lexicon.write.option("header", True).option("escape", '"').csv(path)
    else:
        lexicon.write.format(kind).save(path)


def read(spark: SparkSession, path: str, kind: str, schema: str) -> DataFrame:
    if kind == "text":
        return spark.read.text(path).withColumnRenamed("value", "word")
    if kind == "csv":
        return spark.read.schema(schema).option("header", True).option("escape", '"').csv(path)
    return spark.read.schema(schema).format(kind).load(path)


def save_bucketed(df: DataFrame, table: str, key: str, buckets: int, path: str) -> None:
    """A table in ``path``, bucketed and sorted by the key: joins and aggregates on it need no exchange."""
    df.write.mode("overwrite").option("path", path).bucketBy(buckets, key).sortBy(key).saveAsTable(table)
