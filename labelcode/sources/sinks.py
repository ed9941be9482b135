"""Sinks: partitioned folders with dynamic overwrite, and tables bucketed so that joins on the key need no shuffle."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def write_partitioned(df: DataFrame, path: str, by: list[str], mode: str = "overwrite") -> DataFrame:
    """Parquet under ``by=value`` folders; 'overwrite' replaces only the partitions that ``df`` has. Returns the table as it is now.

    Rows are dealt by the partition columns first, so that a folder gets few files; skewed values are split by size.
    """
    df.hint("rebalance", *by).write.partitionBy(*by).option("partitionOverwriteMode", "dynamic").mode(mode).parquet(path)
    return df.sparkSession.read.parquet(path)


def write_bucketed(df: DataFrame, name: str, path: str, key: str, buckets: int, sort: bool = True) -> DataFrame:
    """A table bucketed (and sorted) by ``key``: joins and groups on the key with another such table need no exchange."""
    writer = df.repartition(buckets, key).write.bucketBy(buckets, key).option("path", path).mode("overwrite")
    (writer.sortBy(key) if sort else writer).saveAsTable(name)
    return df.sparkSession.table(name)


def drop_bucketed(spark: SparkSession, name: str) -> None:
    spark.sql(f"DROP TABLE IF EXISTS {name}")
