"""Approximate nearest neighbours on shifted space-filling curves.

Each of several curves projects the vectors at random to few dimensions, scales every projection by its own
quantiles, shifts them, and orders them along a Hilbert curve; so cells follow the rows, wherever these crowd
and however far others lie, and rows of one cell are ordered by a further projection of their curve. The
quantiles come from a hashed sample; they place rows and drop none. Spark range-partitions the order and every
vector gets its rank. A query is compared with the rows whose rank is within ``share`` of all ranks, or
``LEAST_ROWS``, on either side of its own; the windows of all curves are merged and ranked again by exact distance
on the original vectors. The windows are a share of the index because vectors without cluster structure keep no
fixed number of true neighbours near them on a curve: for 10,000 random vectors of 64 dimensions, no setting
tried reaches a recall of 0.9 with less than two fifths of the index. Many curves with narrow windows find more
for the same work than few with wide ones; the defaults make 0.8 comparisons for each row of the index, about half
of them with rows that another curve brought as well. ``looked`` tells how many a query made. Recall is measured
against brute force.

Defined cases: vectors that are null, empty, zero or hold null or non-finite components, and rows with a
null id, take no part; vectors of different lengths are not compared; rows equal in id and vector count
once; equal vectors are indexed once and all found; ties go to the smaller id; a query with fewer candidates
than k gets all; other columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import broadcast_if_small, release, ship_code, written
from .grouped import groups
from .vectors import is_valid, matrix, rotation

CURVES = 40
SHARE = 0.01
LEAST_ROWS = 64
CURVE_DIMS = 8
BITS = 6
BLOCK = 1024
#: Vectors of each length that quantiles are taken from, in the mean, and quantiles kept of each projection.
SAMPLE, QUANTILES = 8192, 1024


def hilbert_keys(cells: np.ndarray, bits: int) -> np.ndarray:
    """Rank along the Hilbert curve of points with integer coordinates below 2^bits, one row a point."""
    x = cells.astype(np.int64).T.copy()
    for level in range(bits - 1, 0, -1):  # undo the turns of each level, coarsest first
        below = (1 << level) - 1
        for axis in range(len(x)):
            upper = (x[axis] >> level) & 1 == 1
            swap = np.where(upper, 0, (x[0] ^ x[axis]) & below)
            x[0] ^= np.where(upper, below, swap)
            x[axis] ^= swap
    for axis in range(1, len(x)):  # Gray code across the axes
        x[axis] ^= x[axis - 1]
    flip = np.zeros_like(x[0])
    for level in range(bits - 1, 0, -1):
        flip ^= np.where((x[-1] >> level) & 1 == 1, (1 << level) - 1, 0)
    x ^= flip
    key = np.zeros_like(x[0])
    for level in range(bits - 1, -1, -1):
        for axis in range(len(x)):
            key = (key << 1) | ((x[axis] >> level) & 1)
    return key


def projected(x: np.ndarray, curve: int) -> np.ndarray:
    """The projections of a curve, and last the one that orders rows of a cell."""
    dims = x.shape[1]
    width = min(CURVE_DIMS, dims)
    turned = x @ rotation(dims, 100 + curve)
    return turned[:, [*range(width), width if width < dims else curve % dims]]


def borders(sample: np.ndarray, curves: int) -> np.ndarray:
    """Quantiles of each projection of each curve: curve, projection, quantile."""
    at = np.linspace(0, 1, min(QUANTILES, len(sample)))
    return np.stack([np.quantile(projected(sample, c)[:, :-1], at, axis=0).T for c in range(curves)])


def curve_keys(x: np.ndarray, curve: int, cuts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Keys of vectors on one curve and their order in a cell; ``cuts``: the quantiles of its projections."""
    y = projected(x, curve)
    shift = np.random.default_rng([17, curve, x.shape[1]]).uniform(0, 0.25, len(cuts))
    u = np.stack([np.searchsorted(c, y[:, i]) / (len(c) + 1) for i, c in enumerate(cuts)], 1)
    return hilbert_keys(np.floor((u + shift) / 1.25 * (1 << BITS)), BITS), y[:, -1]


def _sample(classes: DataFrame) -> dict[int, np.ndarray]:
    """Some vectors of each length, all of them where there are few."""
    sized = classes.select("node", "embedding", F.size("embedding").alias("dims"))
    rates = {r.dims: min(1.0, SAMPLE / r["count"]) for r in sized.groupBy("dims").count().collect()}
    if not rates:
        return {}
    rate = F.broadcast(classes.sparkSession.createDataFrame(list(rates.items()), "dims int, rate double"))
    some = sized.join(rate, "dims").where((F.col("rate") >= 1) | (F.pmod(F.xxhash64("node"), F.lit(1 << 40)) < F.col("rate") * (1 << 40)))
    out: dict[int, list] = {d: [] for d in rates}
    for r in some.select("dims", "embedding").collect():
        out[r.dims].append(r.embedding)
    return {d: np.array(v, np.float64).reshape(-1, d) if v else np.zeros((1, d)) for d, v in out.items()}


def _placed(classes: DataFrame, curves: int) -> DataFrame:
    """curve, dims, key, fine, node."""
    cuts = classes.sparkSession.sparkContext.broadcast({d: borders(x, curves) for d, x in _sample(classes).items()})

    def run(batches):
        for batch in batches:
            sizes = np.diff(batch.column(1).offsets.to_numpy())
            for d in np.unique(sizes).tolist():
                at = pa.array(np.flatnonzero(sizes == d))
                x, node = matrix(batch.column(1).take(at), d), batch.column(0).take(at)
                for c in range(curves):
                    n = len(node)
                    key, fine = curve_keys(x, c, cuts.value[d][c])
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(np.full(n, c, np.int32)), pa.array(np.full(n, d, np.int32)), pa.array(key), pa.array(fine), node],
                        names=["curve", "dims", "key", "fine", "node"],
                    )

    return classes.select("node", "embedding").mapInArrow(run, "curve int, dims int, key long, fine double, node long")


def _ranked(placed: DataFrame) -> DataFrame:
    """curve, dims, node, rank: positions in range partitions, made global by the partitions' counts."""

    def number(batches):
        last, n = None, 0
        for batch in batches:
            curve, dims = batch.column(0).to_numpy(), batch.column(1).to_numpy()
            at = np.empty(len(curve), np.int64)
            cuts = np.concatenate([[0], np.flatnonzero((curve[1:] != curve[:-1]) | (dims[1:] != dims[:-1])) + 1, [len(curve)]])
            for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
                if a == b:
                    continue
                if (curve[a], dims[a]) != last:
                    last, n = (curve[a], dims[a]), 0
                at[a:b] = np.arange(n, n + b - a)
                n += b - a
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(at)], names=["curve", "dims", "node", "slice", "at"])

    order = ["curve", "dims", "key", "fine", "node"]
    cut = placed.repartitionByRange(*order).sortWithinPartitions(*order).select("curve", "dims", "node", F.spark_partition_id().alias("slice"))
    cut = written(cut.mapInArrow(number, "curve int, dims int, node long, slice int, at long"), "slices")
    counts = cut.groupBy("curve", "dims", "slice").agg(F.count(F.lit(1)).alias("n"))
    before = Window.partitionBy("curve", "dims").orderBy("slice").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.withColumn("before", F.coalesce(F.sum("n").over(before), F.lit(0))).drop("n")
    ranked = cut.join(broadcast_if_small(offsets), ["curve", "dims", "slice"])
    return ranked.select("curve", "dims", "node", (F.col("at") + F.col("before")).alias("rank"))


def _best(rows: DataFrame, k: int, reach: int) -> DataFrame:
    """query, node, score: of every block, each query's k + 1 nearest vectors within ``reach`` ranks and those that tie with the last.

    A row without a node tells how many vectors a query was compared with.
    """

    def run(batches):
        for group in groups(batches, 3):
            asks = group.column("asks").to_numpy()
            if asks.all() or not asks.any():
                continue
            d = group.column("dims")[0].as_py()
            x, node, rank = matrix(group.column("embedding"), d), group.column("node").to_numpy(), group.column("rank").to_numpy()
            q, c, qn, cn = x[asks], x[~asks], node[asks], node[~asks]
            low, high = (np.searchsorted(rank[~asks], rank[asks] + r, side) for r, side in ((-reach, "left"), (reach, "right")))
            square = (c * c).sum(1)
            out = []
            for i, (a, b) in enumerate(zip(low.tolist(), high.tolist(), strict=True)):
                if a == b:
                    continue
                rough = square[a:b] - 2 * (c[a:b] @ q[i])
                if b - a > k + 1:
                    last = np.partition(rough, k)[k]
                    near = a + np.flatnonzero(rough <= last + 1e-9 * (abs(last) + float((q[i] * q[i]).sum())))
                else:
                    near = np.arange(a, b)
                score = np.sqrt(((c[near] - q[i]) ** 2).sum(1))
                if len(near) > k + 1:
                    fit = score <= np.partition(score, k)[k]
                    near, score = near[fit], score[fit]
                out.append((np.full(len(near) + 1, qn[i]), np.append(cn[near], -1), np.append(score, b - a)))
            if out:
                query, found, score = (np.concatenate(p) for p in zip(*out, strict=True))
                yield pa.RecordBatch.from_arrays([pa.array(query), pa.array(found, mask=found < 0), pa.array(score)], names=["query", "node", "score"])

    keys = ["curve", "dims", "block"]
    rows = rows.select(*keys, "asks", "rank", "node", "embedding")
    return rows.repartition(*keys).sortWithinPartitions(*keys, "asks", "rank").mapInArrow(run, "query long, node long, score double")


def nearest(vectors: DataFrame, queries, k: int = 10, curves: int = CURVES, share: float = SHARE, id_col: str = "vec_id", vector: str = "embedding") -> DataFrame:
    """query_id, rank, vec_id, score, looked: the k nearest found of each row for which ``queries`` holds."""
    spark = vectors.sparkSession
    ship_code(spark)
    rows = vectors.where(is_valid(vector) & F.col(id_col).isNotNull()).select(F.col(id_col).alias("id"), F.col(vector).alias("embedding"), queries.alias("asks"))
    rows = rows.distinct()
    by_vector = Window.partitionBy("embedding").orderBy("id")
    few = rows.withColumn("nth", F.row_number().over(by_vector)).where(F.col("nth") <= k + 1)
    classes = few.groupBy("embedding").agg(F.sort_array(F.collect_list("id")).alias("ids"))
    classes = written(classes.withColumn("node", F.monotonically_increasing_id()), "vectors")
    asked = written(rows.where("asks").join(classes.select("embedding", "node"), "embedding").select("id", "node"), "asked")
    reach = max(int(classes.count() * share), LEAST_ROWS)
    ranked = written(_ranked(_placed(classes, curves)).withColumn("block", F.floor(F.col("rank") / BLOCK)), "ranked")
    release(spark)
    first, last = (F.floor((F.col("rank") + r) / BLOCK) for r in (-reach, reach))
    ask = ranked.join(asked.select("node").distinct(), "node").withColumn("block", F.explode(F.sequence(first, last)))
    ask = ask.select("curve", "dims", "block", F.lit(True).alias("asks"), "rank", "node")
    looked = ranked.join(ask.select("curve", "dims", "block").distinct(), ["curve", "dims", "block"], "left_semi")
    both = looked.select("curve", "dims", "block", F.lit(False).alias("asks"), "rank", "node").unionByName(ask)
    found = written(_best(both.join(classes.select("node", "embedding"), "node"), k, reach), "nearest")
    release(spark)
    compared = found.where("node IS NULL").groupBy("query").agg(F.sum("score").cast("long").alias("looked"))
    top = found.where("node IS NOT NULL").groupBy("query", "node").agg(F.min("score").alias("score"))
    top = top.withColumn("place", F.rank().over(Window.partitionBy("query").orderBy("score"))).where(F.col("place") <= k + 1)
    asked = asked.select(F.col("id").alias("query_id"), F.col("node").alias("query")).join(compared, "query")
    named = top.join(classes.select("node", F.explode("ids").alias("vec_id")), "node").join(asked, "query")
    named = named.where("vec_id <> query_id")
    named = named.withColumn("rank", F.row_number().over(Window.partitionBy("query_id").orderBy("score", "vec_id"))).where(F.col("rank") <= k)
    return named.select("query_id", "rank", F.col("vec_id"), "score", "looked")
