"""What a method writes, reads, ships and filters, counted from route columns alone.

Ledgers are counts of the method for given sites, buckets and memory; they do not depend on how Spark runs
anything, and SQL over the same hash gives the same numbers.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import PASS_SEEDS, key_hash, mix
from .context import JoinContext
from .overflow import BANDS, band_of, cutoff_prefix
from .routing import hybrid_table, joining_table, resplit_site, route, staged_table


def _one(df: DataFrame, **values) -> DataFrame:
    return df.select(*[F.lit(v).alias(c) for c, v in values.items()], "*")


def _union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def pages(tuples, ctx: JoinContext):
    per_page = ctx.page_bytes // ctx.row_bytes
    return F.ceil(tuples / F.lit(per_page)).cast("long")


def partition_table(method: str, n: int, ctx: JoinContext):
    if method == "hybrid_bucket":
        return hybrid_table(n, ctx.disks, ctx.join_sites, ctx.first_join_site)
    if method == "staged_bucket":
        return staged_table(n, ctx.disks)
    first = 0 if method == "sorted_merge" else ctx.first_join_site
    return joining_table(ctx.disks if method == "sorted_merge" else ctx.join_sites, first)


def bucket_sizes(df: DataFrame, key: str, method: str, n: int, ctx: JoinContext, side: str) -> DataFrame:
    r = route(df, partition_table(method, n, ctx), key, ctx.seed)
    return _one(r.groupBy("bucket", "site").agg(F.count(F.lit(1)).alias("tuples")), side=side)


def spill_ledger(inner: DataFrame, outer: DataFrame, key: str, method: str, n: int, ctx: JoinContext) -> DataFrame:
    """method, n_buckets, side, tuples_written, tuples_read, pages_written, pages_read: bucket files of the bucket methods, redistributed files of the merge.

    What the looping method writes depends on its cutoffs (:func:`looping_spills`), what the merge's sorts write on memory (:func:`merge_spills`).
    """
    parts = []
    for side, df in (("inner", inner), ("outer", outer)):
        r = route(df, partition_table(method, n, ctx), key, ctx.seed)
        stored = {"hybrid_bucket": F.col("bucket") > 1, "staged_bucket": F.lit(True), "sorted_merge": F.lit(True), "looping_hash": F.lit(False)}[method]
        parts.append(_one(r.agg(F.count_if(stored).alias("tuples_written")), method=method, n_buckets=n, side=side))
    out = _union(parts).withColumn("n_buckets", F.col("n_buckets").cast("long")).withColumn("tuples_read", F.col("tuples_written"))
    return out.withColumns({"pages_written": pages(F.col("tuples_written"), ctx), "pages_read": pages(F.col("tuples_read"), ctx)})


def transfer_ledger(df: DataFrame, key: str, placed_by: str, method: str, n: int, ctx: JoinContext, side: str) -> DataFrame:
    """phase, tuples_local, tuples_shipped: forming (load disk to entry's site), joining (stored bucket to joining site)."""
    table = partition_table(method, n, ctx)
    r = route(df, table, key, ctx.seed).withColumn("source", mix(placed_by, ctx.seed) % ctx.disks)
    r = r.withColumn("to", resplit_site(key, ctx.join_sites, ctx.seed, ctx.first_join_site))
    near = F.col("source") == F.col("site")
    form = r.agg(F.count_if(near).alias("tuples_local"), F.count_if(~near).alias("tuples_shipped"))
    stored = r.where("bucket > 1") if method == "hybrid_bucket" else r if method == "staged_bucket" else r.where("false")
    near = F.col("site") == F.col("to")
    join = stored.agg(F.count_if(near).alias("tuples_local"), F.count_if(~near).alias("tuples_shipped"))
    tag = dict(method=method, config=ctx.config, side=side)
    return _one(form, **tag, phase="form").unionByName(_one(join, **tag, phase="join"))


def local_write_fraction(n: int, disks: int, colocated: bool) -> tuple[int, int]:
    """Share of tuples written to their own disk when other sites join: all of the stored ones, or a disk's part of them."""
    return (n - 1, n) if colocated else (n - 1, disks * n)


#: The same fractions as published, by number of buckets, for comparison; from six buckets on they differ from the rule.
PRINTED_SCATTERED = {1: (0, 1), 2: (1, 16), 3: (2, 24), 4: (3, 32), 5: (4, 40), 6: (5, 56), 7: (6, 64)}


def overflow_ledger(inner: DataFrame, key: str, capacity: int, ctx: JoinContext, passes: int, reseed: bool = True) -> DataFrame:
    """pass, site, capacity, arrived, kept, spilled, cutoff of the first passes of the looping method."""
    parts, r = [], inner
    for turn in range(passes):
        seed = PASS_SEEDS[turn] if reseed else ctx.seed
        rr = route(r, joining_table(ctx.join_sites, ctx.first_join_site), key, seed)
        rr = rr.withColumn("band", band_of(key_hash(r.schema, [key], PASS_SEEDS[turn])))
        cut = cutoff_prefix(rr, capacity)
        parts.append(_one(cut, **{"pass": turn + 1, "capacity": capacity}))
        left = rr.join(F.broadcast(cut.select("site", "cutoff")), "site", "left")  # a row for each site
        r = left.where(F.col("band") >= F.coalesce("cutoff", F.lit(BANDS))).select(*inner.columns)
    out = _union(parts)
    return out.withColumns({"pass": F.col("pass").cast("long"), "capacity": F.col("capacity").cast("long")})


def looping_spills(inner: DataFrame, outer: DataFrame, key: str, capacity: int, ctx: JoinContext, passes: int) -> DataFrame:
    """pass, side, tuples_read, tuples_written of the first passes: a pass reads what the one before wrote.

    The inner's cutoffs, a row for each site, divide the outer too.
    """
    parts, r, s = [], inner, outer
    for turn in range(passes):
        routed = []
        for df in (r, s):
            rr = route(df, joining_table(ctx.join_sites, ctx.first_join_site), key, PASS_SEEDS[turn])
            routed.append(rr.withColumn("band", band_of(key_hash(df.schema, [key], PASS_SEEDS[turn]))))
        cut = F.broadcast(cutoff_prefix(routed[0], capacity).select("site", "cutoff"))
        left = []
        for side, df, rr in (("inner", inner, routed[0]), ("outer", outer, routed[1])):
            goes_on = F.col("band") >= F.coalesce("cutoff", F.lit(BANDS))
            marked = rr.join(cut, "site", "left")
            parts.append(_one(marked.agg(F.count(F.lit(1)).alias("tuples_read"), F.count_if(goes_on).alias("tuples_written")), **{"pass": turn + 1, "side": side}))
            left.append(marked.where(goes_on).select(*df.columns))
        r, s = left
    return _union(parts).withColumn("pass", F.col("pass").cast("long"))


def merge_spills(df: DataFrame, key: str, buffers: int, ctx: JoinContext, side: str) -> DataFrame:
    """side, site, tuples, pages, passes, pages_written: sorted runs of ``buffers`` pages and every merge pass but the last write a site's pages."""
    by = route(df.select(key), joining_table(ctx.disks), key, ctx.seed).groupBy("site").agg(F.count(F.lit(1)).alias("tuples"))
    by = by.withColumn("pages", pages(F.col("tuples"), ctx)).withColumn("runs", F.ceil(F.col("pages") / buffers))
    levels = F.ceil(F.round(F.log(F.col("runs").cast("double")) / F.log(F.lit(float(max(2, buffers - 1)))), 9))
    by = by.withColumn("passes", F.when(F.col("runs") > 1, levels).otherwise(0).cast("long"))
    written = F.when(F.col("runs") > 1, F.col("pages") * F.col("passes")).otherwise(0).cast("long")
    return _one(by.select("site", "tuples", "pages", "passes", written.alias("pages_written")), side=side)


def filter_ledger(inner: DataFrame, outer: DataFrame, key: str, n: int, bits: int, ctx: JoinContext) -> DataFrame:
    """bucket, site, bits, bits_set, outer_in, outer_dropped, joining_passed, false_passed."""
    table = staged_table(n, ctx.disks)
    r = route(inner.select(key), table, key, ctx.seed).withColumn("bit", mix(key, 9) % bits)
    s = route(outer.select(key), table, key, ctx.seed).withColumn("bit", mix(key, 9) % bits)
    at = ["bucket", "site"]
    hits = r.select(*at, "bit").distinct().withColumn("hit", F.lit(True))
    keys = r.select(*at, key).distinct().withColumn("joins", F.lit(True))
    seen = s.join(hits, [*at, "bit"], "left").join(keys, [*at, key], "left")
    by = seen.groupBy(*at).agg(
        F.count(F.lit(1)).alias("outer_in"),
        F.count_if(F.col("hit").isNull()).alias("outer_dropped"),
        F.count_if(F.col("joins").isNotNull()).alias("joining_passed"),
        F.count_if(F.col("hit").isNotNull() & F.col("joins").isNull()).alias("false_passed"),
    )
    sets = hits.groupBy(*at).agg(F.count(F.lit(1)).alias("bits_set"))
    return by.join(sets, at, "left").select(*at, F.lit(bits).cast("long").alias("bits"), F.coalesce("bits_set", F.lit(0)).alias("bits_set"), "outer_in", "outer_dropped", "joining_passed", "false_passed")


def chain_stats(inner: DataFrame, key: str) -> DataFrame:
    """Tuples that share a build key: distinct keys, tuples, longest chain, mean chain as a tuple sees it."""
    per = inner.where(F.col(key).isNotNull()).groupBy(key).agg(F.count(F.lit(1)).alias("n"))
    return per.agg(
        F.count(F.lit(1)).alias("distinct_keys"), F.sum("n").alias("tuples"), F.max("n").alias("max_chain"), F.round(F.sum("n") / F.count(F.lit(1)), 4).alias("mean_chain")
    )


def site_balance(inner: DataFrame, outer: DataFrame, key: str, ctx: JoinContext) -> DataFrame:
    """side, site, tuples, max_over_mean of the side."""
    parts = []
    for side, df in (("inner", inner), ("outer", outer)):
        by = route(df, joining_table(ctx.join_sites), key, ctx.seed).groupBy("site").agg(F.count(F.lit(1)).alias("tuples"))
        worst = by.agg(F.round(F.max("tuples") * ctx.join_sites / F.sum("tuples"), 4).alias("max_over_mean"))
        parts.append(_one(by.crossJoin(F.broadcast(worst)), side=side))  # one row
    return _union(parts)


def merge_read_share(inner: DataFrame, outer: DataFrame, key: str, ctx: JoinContext) -> DataFrame:
    """site, side, tuples_total, tuples_read: a site's merge stops where the other side's largest key is passed."""
    sites = joining_table(ctx.disks)
    r, s = route(inner.select(key), sites, key, ctx.seed), route(outer.select(key), sites, key, ctx.seed)
    parts = []
    for side, mine, other in (("inner", r, s), ("outer", s, r)):
        top = F.broadcast(other.groupBy("site").agg(F.max(key).alias("top")))  # a row for each site
        seen = mine.join(top, "site", "left")
        parts.append(_one(seen.groupBy("site").agg(F.count(F.lit(1)).alias("tuples_total"), F.count_if(F.col(key) <= F.col("top")).alias("tuples_read")), side=side))
    return _union(parts)


def schedule_rows(method: str, n: int, ctx: JoinContext) -> tuple[str, int, int, int]:
    """(method, buckets, operator processes, control messages): three messages start and end each process."""
    d, j = ctx.disks, ctx.join_sites
    processes = {
        "sorted_merge": 2 * d + 2 * d + d + d,  # scans, sorts, merges, stores
        "looping_hash": 2 * d + 2 * j + d,
        "staged_bucket": 2 * d + 2 * d + n * (2 * d + 2 * j) + d,  # scans, forming, and for each bucket readers, build and probe
        "hybrid_bucket": 2 * d + 2 * d * (n > 1) + 2 * j + (n - 1) * (2 * d + 2 * j) + d,
    }[method]
    return method, n, processes, 3 * processes


def improvement(plain: float, filtered: float) -> float:
    """Gain by a filter in percent."""
    return round(100 * (plain - filtered) / plain, 1)
