"""Overflow of joining sites: cutoffs on the hash, spills, and where a site's spill lies."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.hashing import P

BANDS = 64


def band_of(h: Column, bands: int = BANDS) -> Column:
    return F.floor(h * bands / F.lit(P)).cast("long")


def cutoff_prefix(routed: DataFrame, capacity: int, bands: int = BANDS) -> DataFrame:
    """site, arrived, kept, spilled, cutoff: the longest prefix of hash bands that fits.

    ``routed`` has site and band. Only sites x bands counts are shuffled; every site holds the bands below
    its cutoff and spills the others.
    """
    counts = routed.groupBy("site", "band").agg(F.count(F.lit(1)).alias("n"))
    run = Window.partitionBy("site").orderBy("band").rowsBetween(Window.unboundedPreceding, 0)
    summed = counts.withColumn("upto", F.sum("n").over(run))
    return summed.groupBy("site").agg(
        F.sum("n").alias("arrived"),
        F.coalesce(F.max(F.when(F.col("upto") <= capacity, F.col("upto"))), F.lit(0)).cast("long").alias("kept"),
        F.coalesce(F.min(F.when(F.col("upto") > capacity, F.col("band"))), F.lit(bands)).cast("long").alias("cutoff"),
    ).select("site", "arrived", "kept", (F.col("arrived") - F.col("kept")).alias("spilled"), "cutoff")


def augment(cutoffs: dict[int, int], first: int, sites: int, bands: int = BANDS, site: str = "site") -> Column:
    """The cutoff of the tuple's site as an expression: the joining split table carries one number more an entry."""
    values = F.array(*[F.lit(cutoffs.get(s, bands)) for s in range(first, first + sites)])
    return F.element_at(values, (F.col(site) - first + 1).cast("int"))


def spill_disk(site: Column | str, disks: int, mode: str = "site", h: Column | None = None) -> Column:
    """``site``: a site's spill on one disk, neighbours on different ones; ``spread``: over all disks by hash."""
    if mode == "site":
        return (F.col(site) if isinstance(site, str) else site) % disks
    if mode == "spread" and h is not None:
        return h % disks
    raise ValueError("mode is site or spread, and spread needs the hash")


def cutoff_replay(routed: DataFrame, capacity: int, step: float = 0.10, bands: int = BANDS) -> DataFrame:
    """What happens in order of arrival: a full table clears at least ``step`` of its tuples, highest bands first.

    ``routed``: site, band, arrival. One site's fragment is replayed in one task: a trace for fragments of
    the inner, which fit in a site's memory many times over at most, not a path for whole inputs.
    """

    def replay(rows: pd.DataFrame) -> pd.DataFrame:
        held, total, cutoff, events, cleared = [0] * bands, 0, bands, 0, 0
        for band in rows.sort_values("arrival")["band"]:
            if band >= cutoff:
                continue
            held[band] += 1
            total += 1
            if total > capacity:
                events += 1
                goal = total - max(1, -(-int(capacity * step * 1000) // 1000))
                while total > goal and cutoff > 0:
                    cutoff -= 1
                    total -= held[cutoff]
                    cleared += held[cutoff]
                    held[cutoff] = 0
        return pd.DataFrame({"site": [rows["site"].iloc[0]], "arrived": [len(rows)], "kept": [total], "cutoff": [cutoff], "events": [events], "cleared": [cleared]})

    return routed.select("site", "band", "arrival").groupBy("site").applyInPandas(
        replay, "site long, arrived long, kept long, cutoff long, events long, cleared long"
    )
