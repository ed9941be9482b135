"""The usual exchange format of multi-label corpora: ``label,label i:v i:v`` per line, in built-in functions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


def parse_lines(lines: DataFrame) -> DataFrame:
    """(value) to (y array<int>, features array<struct<i,v>>). A line may have no label or no feature."""
    head, *_ = [F.regexp_extract("value", r"^([0-9,]*)", 1)]
    y = F.when(head == "", F.array().cast("array<int>")).otherwise(F.transform(F.split(head, ","), lambda x: x.cast("int")))
    cells = F.regexp_extract_all("value", F.lit(r"([0-9]+:[-+0-9.eE]+)"), 1)
    return lines.select(y.alias("y"), F.transform(cells, lambda c: F.struct(F.split_part(c, F.lit(":"), F.lit(1)).cast("int").alias("i"), F.split_part(c, F.lit(":"), F.lit(2)).cast("double").alias("v"))).alias("features"))


def format_lines(rows: DataFrame) -> DataFrame:
    """(y, features) to (value)."""
    cells = F.transform("features", lambda c: F.concat(c["i"].cast("string"), F.lit(":"), c["v"].cast("string")))
    return rows.select(F.concat(F.array_join(F.transform("y", lambda x: x.cast("string")), ","), F.lit(" "), F.array_join(cells, " ")).alias("value"))


class _Part(InputPartition):
    def __init__(self, lo: int, hi: int):
        self.lo, self.hi = lo, hi


class PlantedSource(DataSource):
    """``spark.read.format('planted_labels')``: generated label sets (ex_id, label), in parallel ranges.

    Options: rows, clusters, slots, partitions.
    """

    @classmethod
    def name(cls) -> str:
        return "planted_labels"

    def schema(self) -> str:
        return "ex_id long, label string"

    def reader(self, schema) -> DataSourceReader:
        opts = self.options

        class Reader(DataSourceReader):
            def partitions(self):
                n, k = int(opts.get("rows", 1000)), int(opts.get("partitions", 4))
                return [_Part(n * i // k, n * (i + 1) // k) for i in range(k)]

            def read(self, part):
                import hashlib

                p, s = int(opts.get("clusters", 10)), int(opts.get("slots", 5))
                for i in range(part.lo, part.hi):
                    h = int(hashlib.md5(f"planted:{i}".encode()).hexdigest()[:8], 16)
                    yield i, f"{h % p}:{h // p % s}"

        return Reader()


def register(spark: SparkSession) -> None:
    spark.dataSource.register(PlantedSource)
