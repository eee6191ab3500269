"""Bit-vector filters: one hash, built from the inner for each (bucket, site), tested on the outer.

Held as rows (bucket, site, bit): their number is bounded by buckets x sites x bits, so the size of a
broadcast is known before any data is read. ``packed`` gives the same filter as bitmaps.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.hashing import FILTER_SEED, key_hash

#: Most rows of a filter that are broadcast; larger ones are semi-joined by a shuffle.
BROADCAST_BITS = 2_000_000


@dataclass(frozen=True)
class BitFilterSpec:
    """``bits`` a site; ``scope``: one filter for the join, or for each bucket or pass; ``at``: joining or forming of buckets."""

    bits: int = 1973
    scope: str = "bucket"
    at: str = "form"

    def __post_init__(self):
        if self.scope not in ("join", "bucket", "pass") or self.at not in ("join", "form"):
            raise ValueError("scope is join, bucket or pass; at is join or form")


def bit_of(schema, on: list[str], bits: int, kind: str = "mix") -> Column:
    return key_hash(schema, on, FILTER_SEED, kind) % bits


def build_filter(inner: DataFrame, on: list[str], bits: int, by: tuple[str, ...] = ("bucket", "site"), kind: str = "mix") -> DataFrame:
    """Distinct (by..., bit) of the inner's keys."""
    rows = inner.dropna(subset=on)
    return rows.select(*by, bit_of(inner.schema, on, bits, kind).alias("bit")).distinct()


def packed(bits: DataFrame, by: tuple[str, ...] = ("bucket", "site")) -> DataFrame:
    """One bitmap for each group."""
    return bits.groupBy(*by, F.bitmap_bucket_number("bit").alias("part")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("bit")).alias("bitmap"))


def apply_filter(
    outer: DataFrame, bits: DataFrame, on: list[str], size: int, by: tuple[str, ...] = ("bucket", "site"), kind: str = "mix", keep: str = "left_semi", most: int | None = None
) -> DataFrame:
    """Outer tuples whose bit is set (``left_semi``) or not (``left_anti``). ``most``: bound on the filter's rows."""
    small = F.broadcast(bits) if most is not None and most <= BROADCAST_BITS else bits
    own = "__sj_bit"  # the outer may have a column of the name that filters use
    tested = outer.withColumn(own, bit_of(outer.schema, on, size, kind))
    return tested.join(small.withColumnRenamed("bit", own), [*by, own], keep).select(*outer.columns)


def preserves_outer(how: str) -> bool:
    """Whether tuples of the outer without a match belong to the result."""
    return how in ("left", "full", "anti")


def use_runtime_bloom(spark: SparkSession, application_bytes: int = 10 << 30, creation_bytes: int = 10 << 20) -> None:
    """Let Spark's optimizer add Bloom filters to shuffled joins: of inputs from ``application_bytes``, built from at most ``creation_bytes``."""
    spark.conf.set("spark.sql.optimizer.runtime.bloomFilter.enabled", "true")
    spark.conf.set("spark.sql.optimizer.runtime.bloomFilter.applicationSideScanSizeThreshold", str(application_bytes))
    spark.conf.set("spark.sql.optimizer.runtime.bloomFilter.creationSideThreshold", str(creation_bytes))
