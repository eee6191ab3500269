"""Joins by order instead of equality: bands, intervals, as-of."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def band_join(points: DataFrame, ranges: DataFrame, point: str, low: str, high: str, width: float) -> DataFrame:
    """Points inside [low, high): an equi-join on bands of ``width``; a range is sent to each band it touches."""
    p = points.withColumn("_band", F.floor(F.col(point) / width))
    r = ranges.withColumn("_band", F.explode(F.sequence(F.floor(F.col(low) / width), F.floor(F.col(high) / width))))
    return p.join(r, "_band").where((F.col(point) >= F.col(low)) & (F.col(point) < F.col(high))).drop("_band")


def interval_join(left: DataFrame, right: DataFrame, on: list[str], left_time: str, right_time: str, seconds: int) -> DataFrame:
    """Pairs with equal keys at most ``seconds`` apart: time in bins of that length, each left row sent to three of them."""

    def second(c: str) -> Column:
        return F.col(c).cast("timestamp").cast("double")

    lhs = left.withColumn("_bin", F.explode(F.expr(f"sequence(floor(cast(cast({left_time} as timestamp) as double) / {seconds}) - 1, floor(cast(cast({left_time} as timestamp) as double) / {seconds}) + 1)")))
    rhs = right.withColumn("_bin", F.floor(second(right_time) / seconds))
    return lhs.join(rhs, [*on, "_bin"]).where(F.abs(second(left_time) - second(right_time)) <= seconds).drop("_bin")


def asof_join(left: DataFrame, right: DataFrame, on: list[str], time: str, tie: str, value: str, strict: bool = True) -> DataFrame:
    """For each left row the value of the last right row of its key before it: one union, one sort by key, no pairs."""
    cols = [*on, time, tie]
    both = left.select(*cols, F.lit(1 if not strict else 0).alias("_side"), F.lit(None).cast(right.schema[value].dataType).alias("_v")).unionByName(
        right.select(*cols, F.lit(0 if not strict else 1).alias("_side"), F.col(value).alias("_v"))
    )
    before = Window.partitionBy(*on).orderBy(time, tie, "_side").rowsBetween(Window.unboundedPreceding, -1)
    seen = both.withColumn("last_value", F.last("_v", ignorenulls=True).over(before))
    return seen.where(F.col("_side") == (1 if not strict else 0)).select(*cols, "last_value")


def star_join(fact: DataFrame, dimensions: list[tuple[DataFrame, str, str]]) -> DataFrame:
    """A fact table and dimensions (frame, fact key, dimension key); Spark orders the joins and sizes broadcasts itself."""
    for dim, fk, dk in dimensions:
        fact = fact.join(dim, fact[fk] == dim[dk])
    return fact


def contains_join(texts: DataFrame, passages: DataFrame, text: str, passage: str, block_bytes: int = 32 << 20) -> DataFrame:
    """Pairs of a text and a passage in it: passages go to all executors in blocks of bounded size, cut by hash and measured first."""
    from .joins import measured_bytes

    blocks = max(1, -(-measured_bytes(passages)[1] // block_bytes))
    out = None
    for b in range(blocks):
        some = passages.where(F.pmod(F.xxhash64(*passages.columns), F.lit(blocks)) == b) if blocks > 1 else passages
        found = texts.join(F.broadcast(some), F.col(text).contains(F.col(passage)))
        out = found if out is None else out.unionAll(found)
    return out
