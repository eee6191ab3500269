"""Which side is built, which method joins, on which sites, and whether inputs already lie together."""

from __future__ import annotations

import uuid
from dataclasses import dataclass
from fractions import Fraction

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.hashing import key_hash
from .budget import site_capacity
from .context import JoinContext

#: An inner is highly skewed when a key that it has at all has so many tuples in the mean.
LONG_CHAIN = 2.0
#: Size estimates that differ by this factor are believed.
FAR_APART = 100
#: Memory is short below this share of the inner.
SHORT = Fraction(1, 2)


def rows_of(df: DataFrame) -> int:
    return df.count()


def pick_inner(named: dict[str, DataFrame]) -> str:
    """The smaller input is built. Spark's size estimates decide where they are far apart; they know little of filters, so else rows are counted."""
    sizes = {n: int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())) for n, df in named.items()}
    near = [n for n, s in sizes.items() if s <= FAR_APART * min(sizes.values())]
    return near[0] if len(near) == 1 else min(near, key=lambda n: (rows_of(named[n]), n))


def pick_inner_report(spark: SparkSession, named: dict[str, DataFrame]) -> DataFrame:
    inner = pick_inner(named)
    (outer,) = (n for n in named if n != inner)
    return spark.createDataFrame([(inner, rows_of(named[inner]), rows_of(named[outer]))], "inner_name string, inner_rows long, outer_rows long")


@dataclass(frozen=True)
class InnerProfile:
    """What hash joins suffer from: tuples that share a key, and the load of the fullest joining site."""

    rows: int
    keys: int
    longest_chain: int
    fullest_site: int

    @property
    def mean_chain(self) -> float:
        return self.rows / self.keys if self.keys else 0.0


def profile_inner(df: DataFrame, on: list[str], ctx: JoinContext) -> InnerProfile:
    """One aggregate by key, summed up by site: a row for each site reaches the driver."""
    site = (key_hash(df.schema, on, ctx.seed, ctx.hash) % ctx.join_sites).alias("site")
    per_key = df.dropna(subset=on).groupBy(*on).agg(F.count(F.lit(1)).alias("n"))
    sites = per_key.groupBy(site).agg(F.sum("n").alias("rows"), F.count(F.lit(1)).alias("keys"), F.max("n").alias("longest")).collect()
    return InnerProfile(sum(x.rows for x in sites), sum(x["keys"] for x in sites), max((x.longest for x in sites), default=0), max((x.rows for x in sites), default=0))


def choose_method(inner: InnerProfile, ctx: JoinContext, filtered: bool = True) -> str:
    """Hybrid, unless the inner is highly skewed and memory is short: then merge.

    Long chains alone cost a hash join less than sorting does; a filter turns that, as a skewed inner sets few bits
    and the merge sorts only what passes. A key that no site can hold leaves the merge in any case. Skew of the
    outer is no reason.
    """
    if inner.longest_chain > site_capacity(inner.rows, ctx):
        return "sorted_merge"
    short = Fraction(ctx.memory) < SHORT
    return "sorted_merge" if short and filtered and inner.mean_chain >= LONG_CHAIN else "hybrid_bucket"


def choice_report(spark: SparkSession, sf_dir: str) -> DataFrame:
    """input, memory, filtered, mean_chain, method on the benchmark's own inner."""
    from ..fixtures import bench_inner, bench_relation

    inner = bench_inner(bench_relation(spark, sf_dir)).select("key_a", "nk")
    ctx = JoinContext()
    profiles = {"uniform": profile_inner(inner, ["key_a"], ctx), "skewed_inner": profile_inner(inner, ["nk"], ctx)}
    profiles["skewed_outer"] = profiles["uniform"]
    rows = [
        (name, memory, filtered, round(p.mean_chain, 4), choose_method(p, ctx.but(memory=Fraction(memory).limit_denominator(100)), filtered))
        for name, p in profiles.items() for memory in (1.0, 0.17) for filtered in (False, True)
    ]
    return spark.createDataFrame(rows, "input string, memory double, filtered boolean, mean_chain double, method string")


def choose_sites(method: str, placement: str, memory: Fraction) -> str:
    """Other sites join only where they take load off the disks: scattered inputs and nearly all of the inner in memory."""
    if method == "sorted_merge" or placement == "colocated" or method == "staged_bucket":
        return "local"
    return "remote" if memory > Fraction(9, 10) else "local"


def bucketed(df: DataFrame, key: str, buckets: int) -> DataFrame:
    """A copy of a relation placed by hash on its key, as a bucketed table: later joins on the key need no exchange."""
    name = f"placed_{uuid.uuid4().hex[:12]}"
    df.write.bucketBy(buckets, key).sortBy(key).mode("overwrite").saveAsTable(name)
    return df.sparkSession.table(name)


def colocated(joined: DataFrame) -> bool:
    """Whether a join's plan redistributes neither side."""
    return "Exchange hashpartitioning" not in joined._jdf.queryExecution().executedPlan().toString()
