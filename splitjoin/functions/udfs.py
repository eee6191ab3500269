"""The mixer and other pieces as user-defined functions. None of them is on a path for large inputs."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import LongType
from pyspark.sql.udtf import AnalyzeArgument, AnalyzeResult

from .hashing import MULTIPLIERS, P


def mixed(k, seed: int):
    """The mixer on a Python number or a numpy array of 64-bit numbers."""
    a, b, c = (MULTIPLIERS[(seed + i) % 12] for i in (0, 5, 3))
    k = k % P
    first = (k * a + (seed + 1) * 7919) % P
    second = (first * first + (k * b) % P) % P
    return (second * c + (seed + 1) * 104729) % P


def scalar_mix(seed: int):
    return F.udf(lambda k: None if k is None else mixed(k, seed), LongType())


def pandas_mix(seed: int):
    def run(k: pd.Series) -> pd.Series:
        return mixed(k, seed)

    return F.pandas_udf(run, LongType())


def arrow_mix(seed: int):
    def run(k: pa.Array) -> pa.Array:
        return pa.array(mixed(k.to_numpy(zero_copy_only=False).astype(np.int64), seed))

    return F.arrow_udf(run, LongType())


def longest_chain():
    """An aggregate: the length of the most frequent value."""

    def run(k: pd.Series) -> int:
        return int(k.value_counts().max()) if len(k) else 0

    return F.pandas_udf(run, "long")


def packed_probe(outer: DataFrame, bitmap: bytes, bits: int, seed: int = 9) -> DataFrame:
    """Outer rows whose bit is set in a packed filter (bit i in byte i div 8)."""
    table = np.unpackbits(np.frombuffer(bitmap, np.uint8), bitorder="little")

    def run(batches):
        for batch in batches:
            k = batch.column(batch.schema.get_field_index("k")).to_numpy()
            yield batch.filter(pa.array(table[mixed(k, seed) % bits] == 1))

    return outer.mapInArrow(run, outer.schema)


def merge_cogroups(inner: DataFrame, outer: DataFrame) -> DataFrame:
    """One site's merge by cogroup: number of matches of each site."""

    def run(r: pd.DataFrame, s: pd.DataFrame) -> pd.DataFrame:
        site = (r if len(r) else s)["site"].iloc[0]
        return pd.DataFrame({"site": [site], "matches": [len(s.merge(r, on="k"))]})

    return inner.groupBy("site").cogroup(outer.groupBy("site")).applyInPandas(run, "site long, matches long")


@F.udtf(returnType="entry long, bucket long, site long, kind string")
class SplitTableRows:
    """Entries of the hybrid's partitioning table."""

    def eval(self, buckets: int, disks: int, sites: int):
        from ..plans.routing import hybrid_table

        yield from hybrid_table(buckets, disks, sites).rows()


@F.udtf
class Repeated:
    """Polymorphic: the columns of its table argument, each row ``times`` times."""

    @staticmethod
    def analyze(table: AnalyzeArgument, times: AnalyzeArgument) -> AnalyzeResult:
        return AnalyzeResult(schema=table.dataType)

    def eval(self, row, times: int):
        for _ in range(times):
            yield tuple(row)


def register_sql_functions(spark: SparkSession) -> None:
    """A scalar and a table function in SQL."""
    a, b, c = (MULTIPLIERS[(7 + i) % 12] for i in (0, 5, 3))
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION first_round(k BIGINT) RETURNS BIGINT RETURN (pmod(k, {P}) * {a} + {8 * 7919}) % {P}")
    spark.sql(
        f"CREATE OR REPLACE TEMPORARY FUNCTION mix7(k BIGINT) RETURNS BIGINT RETURN ((first_round(k) * first_round(k) + (pmod(k, {P}) * {b}) % {P}) % {P} * {c} + {8 * 104729}) % {P}"
    )
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION entries_of(buckets BIGINT, disks BIGINT) RETURNS TABLE (entry BIGINT) RETURN SELECT explode(sequence(0L, buckets * disks - 1))")
