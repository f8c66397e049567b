"""Given tables, and taxonomy edges from other formats with enforced schemas."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

EDGE = "node string, parent string"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_edges(spark: SparkSession, path: str, kind: str = "csv") -> DataFrame:
    """(node, parent) rows from csv, json, orc, parquet or tab-separated text; bad rows fail."""
    reader = spark.read.schema(EDGE)
    if kind == "text":
        return reader.option("sep", "\t").option("mode", "FAILFAST").csv(path)
    if kind in ("csv", "json"):
        reader = reader.option("mode", "FAILFAST")
    return reader.format(kind).load(path)


def write_partitioned(df: DataFrame, path: str, by: list[str]) -> DataFrame:
    """Write as Parquet folders by column values, and read back with those columns as partitions."""
    df.write.mode("overwrite").partitionBy(*by).parquet(path)
    return df.sparkSession.read.parquet(path)
