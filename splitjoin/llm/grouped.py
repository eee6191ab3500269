"""Groups from sorted Arrow batches, and groups cut into tiles of bounded size."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def tiled(rows: DataFrame, tiles, node: str = "node") -> DataFrame:
    """Rows of a group that is cut into ``tiles`` parts, each row sent to every pair of parts with its own.

    Adds ``part`` and ``tile``; two rows meet in the tile of their parts, in one tile only if the parts differ.
    """
    rows = rows.withColumn("tiles", tiles.cast("int")).withColumn("part", F.pmod(F.xxhash64(node), F.col("tiles")).cast("int"))
    rows = rows.withColumn("other", F.explode(F.expr("sequence(0, tiles - 1)")))
    return rows.withColumn("tile", F.least("part", "other") * F.col("tiles") + F.greatest("part", "other")).drop("other")


#: Bytes of text and rows that a step in Python works on at once.
SLICE_BYTES, SLICE_ROWS = 4 << 20, 2048


def slices(batches, column: int, size: int = SLICE_BYTES, rows: int = SLICE_ROWS) -> Iterator[pa.RecordBatch]:
    """Cuts of batches with at most ``size`` bytes in a text column and ``rows`` rows; a longer text is a cut of its own."""
    for batch in batches:
        ends = np.cumsum(pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False), dtype=np.int64)
        at, before = 0, 0
        while at < batch.num_rows:
            stop = max(at + 1, min(at + rows, int(np.searchsorted(ends, before + size, side="right"))))
            yield batch.slice(at, stop - at)
            at, before = stop, int(ends[stop - 1])


def groups(batches, keys: int) -> Iterator[pa.Table]:
    """Consecutive rows with equal first ``keys`` columns, from sorted batches."""
    held: list[pa.RecordBatch] = []
    last = None
    for batch in batches:
        if not batch.num_rows:
            continue
        cols = [batch.column(i).to_numpy(zero_copy_only=False) for i in range(keys)]
        new = np.zeros(batch.num_rows, bool)
        for c in cols:
            new[1:] |= c[1:] != c[:-1]
        new[0] = last is None or any(c[0] != v for c, v in zip(cols, last, strict=True))
        cuts = np.append(np.flatnonzero(new), batch.num_rows)
        if cuts[0] > 0:
            held.append(batch.slice(0, int(cuts[0])))
        for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
            if held:
                yield pa.Table.from_batches(held)
            held = [batch.slice(a, b - a)]
        last = [c[-1] for c in cols]
    if held:
        yield pa.Table.from_batches(held)
