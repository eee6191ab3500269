"""Benchmark relations derived from the given tables.

Exact forms rank a whole table in one window and are meant for tests and small scale; the scale forms select
and place by hash thresholds alone.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions.hashing import P, PLACE_SEED, SELECT_SEED, mix

ROW_BYTES = 208


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    from .sources.tables import scan

    return scan(spark, sf_dir, name)


def skewed(key, n, factor: int = 75):
    """Whole numbers around n/2 with deviation factor/10000 of n: a sum of twelve uniform draws of the key."""
    total = sum((mix(key, i) % 1_000_000 for i in range(12)), F.lit(0))
    return (F.floor(n / 2) + F.floor(((total - 6_000_000) * n * factor).cast("double") / F.lit(1e10))).cast("long")


def bench_relation(spark: SparkSession, sf_dir: str, exact: bool = True) -> DataFrame:
    """All orders as wide tuples: unique joined key, unique placement key, selectivity columns, skew columns, texts."""
    orders = read(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("key_a"))
    n = orders.agg(F.count(F.lit(1)).alias("n"))
    rows = orders.crossJoin(F.broadcast(n))  # one row
    place = (F.row_number().over(Window.orderBy(mix("key_a", PLACE_SEED), "key_a")) - 1).cast("long") if exact else mix("key_a", PLACE_SEED)
    k = F.col("key_a")
    return rows.select(
        "key_a",
        place.alias("key_b"),
        *[(k % m).alias(c) for c, m in (("two", 2), ("four", 4), ("ten", 10), ("twenty", 20), ("pct1", 100), ("pct10", 10), ("pct20", 5), ("pct50", 2))],
        (k * 2 + 1).alias("odd"),
        (k * 2).alias("even"),
        skewed("key_a", F.col("n")).alias("nk"),
        skewed("key_a", F.col("n"), 7).alias("nk_tight"),
        F.lpad(k.cast("string"), 52, "A").alias("text1"),
        F.rpad(k.cast("string"), 52, "B").alias("text2"),
        F.rpad(F.element_at(F.array(F.lit("A"), F.lit("H"), F.lit("O"), F.lit("V")), (k % 4 + 1).cast("int")), 52, "x").alias("text3"),
    )


def bench_inner(a: DataFrame, exact: bool = True) -> DataFrame:
    """A tenth of the relation, spread over the whole key domain."""
    h = mix("key_a", SELECT_SEED)
    if not exact:
        return a.where(h < P // 10)
    ranked = a.withColumn("_nth", F.row_number().over(Window.orderBy(h, "key_a"))).withColumn("_all", F.count(F.lit(1)).over(Window.partitionBy()))
    return ranked.where(F.col("_nth") * 10 <= F.col("_all")).drop("_nth", "_all")


def pair(spark: SparkSession, sf_dir: str, outer_key: str = "key_a", inner_key: str = "key_a") -> tuple[DataFrame, DataFrame]:
    """(inner, outer) with a common column ``k``."""
    a = bench_relation(spark, sf_dir)
    inner = bench_inner(a).select(F.col(inner_key).alias("k"), F.col("key_a").alias("r_a"), F.col("key_b").alias("r_b"))
    return inner, a.select(F.col(outer_key).alias("k"), F.col("key_a").alias("s_a"), F.col("key_b").alias("s_b"), "ten")


def hot_inner(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The inner with three tenths of its tuples on one key."""
    a = bench_inner(bench_relation(spark, sf_dir))
    return a.select(F.when(F.col("ten") < 3, F.lit(7)).otherwise(F.col("key_a")).cast("long").alias("k"), F.col("key_a").alias("r_a"), F.col("key_b").alias("r_b"))
