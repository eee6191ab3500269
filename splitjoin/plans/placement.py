"""Placement of a relation over disks, as a column ``disk`` and as physical partitions."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.hashing import hashed


def place_round_robin(df: DataFrame, disks: int, order: str | None = None) -> DataFrame:
    """Tuples in turn. With ``order`` the turn follows that unique key (a global order: for tests and ledgers)."""
    if order is None:
        return df.repartition(disks).withColumn("disk", F.spark_partition_id().cast("long"))
    return df.withColumn("disk", ((F.row_number().over(Window.orderBy(order)) - 1) % disks).cast("long"))


def place_hashed(df: DataFrame, column: str, disks: int, seed: int = 7, kind: str = "mix") -> DataFrame:
    return df.withColumn("disk", F.coalesce(hashed(column, seed, kind) % disks, F.lit(0)).cast("long"))


def place_range_user(df: DataFrame, column: str, bounds: list) -> DataFrame:
    """Disk i holds values above i of the given bounds."""
    above = sum(((F.col(column) >= F.lit(b)).cast("long") for b in sorted(bounds)), F.lit(0).cast("long"))
    return df.withColumn("disk", F.coalesce(above, F.lit(0)).cast("long"))


def uniform_bounds(df: DataFrame, column: str, disks: int, accuracy: int = 10_000) -> list:
    """Bounds that give every disk about as many tuples, from one pass with a sketch."""
    shares = [i / disks for i in range(1, disks)]
    return list(df.agg(F.percentile_approx(column, shares, accuracy)).collect()[0][0] or [])


def place_range_uniform(df: DataFrame, column: str, disks: int, tie: str | None = None, exact: bool = False) -> DataFrame:
    """Ranges of equal counts; ``exact`` ranks all tuples (for tests), else bounds come from a sketch."""
    if exact:
        order = [column] if tie is None or tie == column else [column, tie]
        return df.withColumn("disk", (F.ntile(disks).over(Window.orderBy(*order)) - 1).cast("long"))
    return place_range_user(df, column, uniform_bounds(df, column, disks))


def physically(df: DataFrame, disks: int) -> DataFrame:
    """One partition for each disk number."""
    return df.repartitionById(disks, F.col("disk").cast("int")) if hasattr(df, "repartitionById") else df.repartition(disks, "disk")


def store_result(df: DataFrame, path: str, disks: int) -> None:
    """Store a result round robin over disks."""
    df.repartition(disks).write.mode("overwrite").parquet(path)
