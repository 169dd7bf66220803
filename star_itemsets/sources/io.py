"""Tables in and results out."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def load(spark: SparkSession, path: str, fmt: str = "parquet", schema: str | None = None, **options: str) -> DataFrame:
    """Any of Spark's formats; give a schema for text formats, so that no pass is spent on inferring one."""
    reader = spark.read.format(fmt).options(**options)
    return (reader.schema(schema) if schema else reader).load(path)


def save_itemsets(itemsets: DataFrame, path: str, by: str = "k", mode: str = "errorifexists") -> None:
    itemsets.write.mode(mode).partitionBy(by).parquet(path)


def write_bucketed(fact: DataFrame, table: str, key: str, buckets: int) -> None:
    """A fact bucketed by the key of its largest dimension: replacing that key then needs no shuffle of the fact."""
    fact.write.bucketBy(buckets, key).sortBy(key).mode("overwrite").saveAsTable(table)
