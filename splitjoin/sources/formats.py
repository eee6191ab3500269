"""Round trips through file formats, bucketed and partitioned tables, and a generator source."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..plans.scratch import scratch_path


def round_trip(df: DataFrame, kind: str) -> DataFrame:
    """Write in a format and read back with the declared schema."""
    path = scratch_path(df.sparkSession, kind)
    writer = df.write.mode("overwrite")
    if kind == "csv":
        writer = writer.option("header", "true").option("escape", '"')
    writer.format(kind).save(path)
    reader = df.sparkSession.read.schema(df.schema)
    if kind == "csv":
        reader = reader.option("header", "true").option("escape", '"').option("multiLine", "true")
    return reader.format(kind).load(path)


def partitioned(df: DataFrame, by: str) -> DataFrame:
    path = scratch_path(df.sparkSession, "partitioned")
    df.repartition(by).write.mode("overwrite").partitionBy(by).parquet(path)
    return df.sparkSession.read.parquet(path)


class KeyRange(InputPartition):
    def __init__(self, low: int, high: int):
        self.low, self.high = low, high


class _Reader(DataSourceReader):
    def __init__(self, rows: int, parts: int):
        self.rows, self.parts = rows, parts

    def partitions(self):
        step = -(-self.rows // self.parts)
        return [KeyRange(i, min(i + step, self.rows)) for i in range(0, self.rows, step)]

    def read(self, partition):
        for k in range(partition.low, partition.high):
            yield k, k % 2, k % 100, f"{k:0>52}"


class BenchSource(DataSource):
    """Wide benchmark tuples made where they are read: format ``bench``, options rows and parts."""

    @classmethod
    def name(cls):
        return "bench"

    def schema(self):
        return "key_a long, two long, pct1 long, text1 string"

    def reader(self, schema):
        return _Reader(int(self.options.get("rows", "1000")), int(self.options.get("parts", "4")))


def bench_source(spark: SparkSession, rows: int, parts: int) -> DataFrame:
    spark.dataSource.register(BenchSource)
    return spark.read.format("bench").option("rows", str(rows)).option("parts", str(parts)).load()
