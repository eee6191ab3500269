"""Embedding near-dedup: a subspace pigeonhole join, verified exactly.

Vectors of length 1 with cosine c lie at squared distance 2 - 2c. Rotated vectors are split into blocks of
few dimensions and the squared distance is shared out over the blocks by their dimensions: a pair within the
whole budget is within its share in at least one block. Each block is a range join of its own: a grid over
the block's first coordinates, with cells wider than the block's radius, brings pairs within the radius
together. At first only the block's own coordinates are dealt out, and a tile sends back which of its rows have a
partner within the share; only these rows are dealt out again, with their whole vectors. There a pair counts in
the first block whose share it keeps, so no pair is counted twice and pairs need not be gathered; it is verified
by its cosine on the original vectors.

Equal vectors of one label are one class from the start. Crowded cells are cut into tiles. A tile sends
back sums of links and a star for each of its trees, never all pairs. How many coordinates the grid has follows
the largest label; it decides how rows are dealt out, never which pairs link.

Defined cases: vectors that are null, empty, zero or hold null or non-finite components, and rows with a
null label or id, link with nothing and are their own component; vectors of different lengths do not link;
rows of one id are rows of their own but share the id as label; other columns are ignored; an empty table
gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import broadcast_if_small, drop_written, release, ship_code, written
from .components import components, star
from .grouped import groups, tiled
from .vectors import is_valid, matrix, rotation, units

BLOCK_DIMS = 8
TILE = 1024
#: Vectors of a label for which a cell of the grid is meant; more vectors make a grid of more dimensions.
CELL = 512
SLACK = 1e-9
#: Slack of the first look, which has coordinates in single precision.
ROUGH = 1e-5
#: Width of a cell in radii.
WIDTH = 3
#: Pairs whose distances are held at once.
PAIRS = 16_384


def block_limits(dims: int, least: float) -> tuple[np.ndarray, np.ndarray]:
    """(first coordinates of the blocks, each block's share of the squared distance)."""
    starts = np.arange(0, dims, BLOCK_DIMS)
    sizes = np.diff(np.append(starts, dims))
    return starts, (2 - 2 * least + SLACK) * sizes / dims


def _rotated(classes: DataFrame) -> DataFrame:
    def run(batches):
        for batch in batches:
            dims = np.diff(batch.column(1).offsets.to_numpy())
            out = [None] * batch.num_rows
            for d in np.unique(dims).tolist():
                at = np.flatnonzero(dims == d)
                y = units(matrix(batch.column(1).take(pa.array(at)), d)) @ rotation(d, 3)
                for i, row in zip(at.tolist(), y, strict=True):
                    out[i] = row
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(out, pa.list_(pa.float64()))], names=["node", "y"])

    return classes.select("node", "embedding").mapInArrow(run, "node long, y array<double>")


def _cells(rotated: DataFrame, least: float, grid: int) -> DataFrame:
    """node, dims, block, cell, home, at: each vector at home in one cell of every block and a guest of those ahead that its radius reaches.

    ``at``: the block's coordinates in single precision.
    """

    def run(batches):
        for batch in batches:
            sizes = np.diff(batch.column(1).offsets.to_numpy())
            node = batch.column(0).to_numpy()
            for d in np.unique(sizes).tolist():
                own = np.flatnonzero(sizes == d)
                y = matrix(batch.column(1).take(pa.array(own)), d)
                starts, shares = block_limits(d, least)
                for b, (s, share) in enumerate(zip(starts.tolist(), shares.tolist(), strict=True)):
                    radius = np.sqrt(share) * (1 + SLACK)
                    width = max(WIDTH * radius, 1e-6)
                    most = int(1 / width) + 2
                    radix = 2 * most + 1
                    g = max(1, min(grid, d - s, BLOCK_DIMS, int(62 / np.log2(radix))))
                    cell = np.floor(y[:, s : s + g] / width).astype(np.int64)
                    place = y[:, s : s + g] - cell * width
                    at = pa.array([x.tobytes() for x in y[:, s : s + BLOCK_DIMS].astype(np.float32)], pa.binary())
                    front: list[tuple[np.ndarray, np.ndarray, bool]] = [(np.arange(len(y)), cell, False)]
                    for k in range(g):  # one coordinate after the other: stay, or step over a border within reach
                        grown = []
                        for rows, cells, moved in front:
                            grown.append((rows, cells, moved))
                            for step, near in ((1, place[rows, k] >= width - radius), (-1, place[rows, k] <= radius)):
                                if step == 1 or moved:  # the first step leads ahead, so of two neighbours one is the guest
                                    to = cells[near].copy()
                                    to[:, k] += step
                                    grown.append((rows[near], to, True))
                        front = grown
                    for rows, cells, moved in front:
                        n = len(rows)
                        if n:
                            code = ((cells + most) * radix ** np.arange(g)).sum(1)
                            yield pa.RecordBatch.from_arrays(
                                [
                                    pa.array(node[own[rows]]), pa.array(np.full(n, d, np.int32)), pa.array(np.full(n, b, np.int32)), pa.array(code),
                                    pa.array(np.full(n, not moved)), at.take(pa.array(rows)),
                                ],
                                names=["node", "dims", "block", "cell", "home", "at"],
                            )

    return rotated.mapInArrow(run, "node long, dims int, block int, cell long, home boolean, at binary")


_KEYS = ["label", "dims", "block", "cell", "tile"]


def _meets(group: pa.Table, i0: int, i1: int) -> np.ndarray:
    """Which of the rows i0 to i1 of a tile (left) meet which of its rows here and nowhere else."""
    home, node, part = (group.column(c).to_numpy() for c in ("home", "node", "part"))
    low, high = divmod(group.column("tile")[0].as_py(), group.column("tiles")[0].as_py())
    ok = (home[i0:i1, None] & home[None] & (node[i0:i1, None] < node[None])) | (home[i0:i1, None] & ~home[None])
    return ok & (part[i0:i1, None] != part[None]) if low != high else ok


def _dealt(rows: DataFrame) -> DataFrame:
    return rows.repartition(*_KEYS).sortWithinPartitions(*_KEYS, "node")


def _active(rows: DataFrame, least: float) -> DataFrame:
    """The rows (label, dims, block, cell, tile, tiles, part, node, home) with a partner within their block's share."""
    columns = [*_KEYS, "tiles", "part", "node", "home"]

    def run(batches):
        for group in groups(batches, len(_KEYS)):
            n = group.num_rows
            if n < 2 or not group.column("home").to_numpy().any():
                continue
            share = block_limits(group.column("dims")[0].as_py(), least)[1][group.column("block")[0].as_py()]
            y = np.frombuffer(b"".join(group.column("at").to_pylist()), np.float32).reshape(n, -1)
            square, some = (y * y).sum(1), np.zeros(n, bool)
            for i0 in range(0, n, 256):
                i1 = min(i0 + 256, n)
                near = square[i0:i1, None] + square[None] - 2 * (y[i0:i1] @ y.T) <= share + ROUGH
                near &= _meets(group, i0, i1)
                some[i0:i1] |= near.any(1)
                some |= near.any(0)
            if some.any():
                yield from group.select(columns).filter(pa.array(some)).combine_chunks().to_batches()

    dealt = _dealt(rows.select(*columns, "at"))
    return dealt.mapInArrow(run, dealt.select(*columns).schema)


def _linked(rows: DataFrame, least: float) -> DataFrame:
    """Per tile: (a, null, n): n more links of node a; (a, b, null): a link of the stars of the tile's trees."""

    def run(batches):
        for group in groups(batches, len(_KEYS)):
            if group.num_rows < 2 or not group.column("home").to_numpy().any():
                continue
            d, block = group.column("dims")[0].as_py(), group.column("block")[0].as_py()
            node, copies = (group.column(c).to_numpy() for c in ("node", "copies"))
            starts, shares = block_limits(d, least)
            x, y = matrix(group.column("embedding"), d), matrix(group.column("y"), d)
            yb = np.ascontiguousarray(y[:, starts[block] : min(starts[block] + BLOCK_DIMS, d)])
            square = (yb * yb).sum(1)
            x = x / np.abs(x).max(1, keepdims=True)
            length = np.sqrt((x * x).sum(1))
            links, left, right = np.zeros(len(node), np.int64), [], []
            for i0 in range(0, len(node), 256):
                i1 = min(i0 + 256, len(node))
                close = square[i0:i1, None] + square[None] - 2 * (yb[i0:i1] @ yb.T) <= shares[block] + SLACK
                every = np.nonzero(close & _meets(group, i0, i1))
                for at in range(0, len(every[0]), PAIRS):
                    i, j = every[0][at : at + PAIRS] + i0, every[1][at : at + PAIRS]
                    apart = np.add.reduceat((y[i] - y[j]) ** 2, starts, axis=1) <= shares
                    ok = apart[:, block] & ~apart[:, :block].any(1)
                    i, j = i[ok], j[ok]
                    ok = np.einsum("ij,ij->i", x[i], x[j]) / (length[i] * length[j]) >= least
                    i, j = i[ok], j[ok]
                    np.add.at(links, i, copies[j])
                    np.add.at(links, j, copies[i])
                    u, v = star(np.concatenate([*left, node[i]]), np.concatenate([*right, node[j]]))
                    left, right = [u], [v]
            some = np.flatnonzero(links)
            if len(some):
                a = np.concatenate([node[some], *left])
                b = pa.array([None] * len(some) + right[0].tolist(), pa.int64())
                n = pa.array(links[some].tolist() + [None] * len(right[0]), pa.int64())
                yield pa.RecordBatch.from_arrays([pa.array(a), b, n], names=["a", "b", "n"])

    return _dealt(rows.select(*_KEYS, "tiles", "part", "node", "home", "copies", "embedding", "y")).mapInArrow(run, "a long, b long, n long")


def near_duplicates(vectors: DataFrame, least: float = 0.98, id_col: str = "vec_id", vector: str = "embedding", label: str = "label") -> DataFrame:
    """id, n_links, component_id and kept for every row; rows link when labels are equal and cosine >= ``least``."""
    spark = vectors.sparkSession
    ship_code(spark)
    rows = vectors.select(F.col(id_col).alias("id"), F.col(vector).alias("embedding"), F.col(label).alias("label"))
    usable = is_valid("embedding") & F.col("label").isNotNull() & F.col("id").isNotNull()
    classes = rows.where(usable).groupBy("label", "embedding").agg(F.min("id").alias("rep"), F.count(F.lit(1)).alias("copies"))
    classes = written(classes.withColumn("node", F.monotonically_increasing_id()), "classes")
    most = classes.groupBy("label").count().agg(F.max("count")).collect()[0][0] or 0
    grid = 1
    while grid < BLOCK_DIMS and most > CELL * 4**grid:
        grid += 1
    rotated = written(_rotated(classes), "rotated")
    light = written(_cells(rotated, least, grid).join(classes.select("node", "label"), "node"), "cells")
    release(spark)
    where = ["label", "dims", "block", "cell"]
    crowded = light.groupBy(*where).agg(F.count(F.lit(1)).alias("held")).where(F.col("held") > TILE)
    crowded = broadcast_if_small(written(crowded, "crowded"))
    met = tiled(light.join(crowded, where, "left"), F.coalesce(F.ceil(F.col("held") / TILE), F.lit(1)))
    active = written(_active(met, least), "active")
    drop_written(light)
    release(spark)
    found = written(_linked(active.join(classes.select("node", "copies", "embedding"), "node").join(rotated, "node"), least), "found")
    drop_written(active)
    release(spark)
    n_links = found.where("n IS NOT NULL").groupBy(F.col("a").alias("node")).agg(F.sum("n").alias("n"))
    parts = components(found.where("b IS NOT NULL").select("a", "b")).withColumnRenamed("id", "node")
    lowest = parts.join(classes, "node").groupBy("component").agg(F.min("rep").alias("lowest"))
    named = classes.join(n_links, "node", "left").join(parts.join(lowest, "component").select("node", "lowest"), "node", "left")
    named = named.select(
        "label", "embedding", (F.col("copies") - 1 + F.coalesce("n", F.lit(0))).alias("n_links"), F.coalesce("lowest", "rep").alias("component_id")
    )
    good = rows.where(usable).join(named, ["label", "embedding"], "inner").select("id", "n_links", "component_id")
    bad = rows.where(~usable).select("id", F.lit(0).cast("long").alias("n_links"), F.col("id").alias("component_id"))
    kept = F.coalesce(F.col("id") == F.col("component_id"), F.lit(True))
    return good.unionByName(bad).select(F.col("id").alias(id_col), "n_links", "component_id", kept.alias("kept"))
