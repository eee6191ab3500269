"""Connected components of links held in a DataFrame.

First every task ties the nodes of its own links to the smallest node they reach there, in chunks of bounded
size, so that links which many tasks have in common become equal and fall together. Then two steps take turns
until nothing changes: every node ties its larger neighbours to its smallest one, and every node ties its
smaller neighbours to the smallest. Each step is a minimum by key, a join and a distinct, so a node with very
many links is summed before it is shuffled and its join can be split. Links are written to the shared folder
after each round; the driver sees two numbers a round.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import drop_written, release, ship_code, written

#: Links that a task contracts at once.
CHUNK = 1 << 18


def star(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(node, smallest node it reaches) of every node of the links a-b that is not the smallest itself."""
    nodes, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    left, right, low = at[: len(a)], at[len(a) :], np.arange(len(nodes))
    while True:
        x, y = low[left], low[right]
        apart = x != y
        if not apart.any():
            break
        x, y = x[apart], y[apart]
        np.minimum.at(low, np.maximum(x, y), np.minimum(x, y))
        while (low != low[low]).any():
            low = low[low]
    tied = np.flatnonzero(low != np.arange(len(nodes)))
    return nodes[tied], nodes[low[tied]]


def _contracted(links: DataFrame) -> DataFrame:
    """(u, v), u larger: the links of each task as stars."""
    ship_code(links.sparkSession)

    def run(batches):
        held: list[pa.RecordBatch] = []

        def out():
            a, b = (np.concatenate([x.column(c).to_numpy() for x in held]) for c in (0, 1))
            u, v = star(a, b)
            held.clear()
            return pa.RecordBatch.from_arrays([pa.array(u), pa.array(v)], names=["u", "v"])

        n = 0
        for batch in batches:
            held.append(batch)
            n += batch.num_rows
            if n >= CHUNK:
                yield out()
                n = 0
        if n:
            yield out()

    return links.mapInArrow(run, "u long, v long")


def _tie(links: DataFrame, smallest: DataFrame) -> DataFrame:
    """links (u, v) with each u's smallest neighbour m."""
    return links.join(smallest.withColumnRenamed("u", "of"), F.col("u") == F.col("of"), "inner")


def _round(links: DataFrame) -> DataFrame:
    both = links.select("u", "v").unionByName(links.select(F.col("v").alias("u"), F.col("u").alias("v")))
    low = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
    large = _tie(both, low).where("v > u").select(F.col("v").alias("a"), F.col("m").alias("b"))
    large = large.where("a <> b").distinct().select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v"))
    low2 = large.groupBy("u").agg(F.min("v").alias("m"))
    tied = _tie(large, low2)
    small = tied.select(F.col("v").alias("a"), F.col("m").alias("b")).unionByName(low2.select(F.col("u").alias("a"), F.col("m").alias("b")))
    return small.where("a <> b").distinct().select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v"))


def _mark(links: DataFrame) -> tuple:
    row = links.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64("u", "v")), F.max(F.col("n"))).collect()[0]
    return row[0], row[1], row[2] or 0


def components(links: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(id, component) for every id with a link to another; component is the smallest id that can be reached."""
    now = _contracted(links.where(F.col(a) != F.col(b)).select(F.col(a).cast("long"), F.col(b).cast("long"))).distinct()
    now = written(now.withColumn("n", F.lit(0)), "links")
    mark = _mark(now)
    while mark[0]:
        after = written(_round(now).withColumn("n", F.lit(0)), "links")
        mark, old = _mark(after), mark
        drop_written(now)
        release(links.sparkSession)
        now = after
        if mark == old:
            break
    stars = now.select(F.col("u").alias("id"), F.col("v").alias("component"))
    return stars.unionByName(now.select(F.col("v").alias("id"), F.col("v").alias("component")).distinct())
