"""What the operators share: the cluster's shared folder, written tables, and code paths for workers."""

from __future__ import annotations

import atexit
import ctypes
import gc
import os
import tempfile
import uuid
from pathlib import Path

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DataType, StructField, StructType

#: Rows of a side that may be broadcast once they are counted: at some 100 bytes a row, about 10 MB.
BROADCAST_ROWS = 100_000

_OWN_ROOTS: dict[str, str] = {}
_WRITTEN: dict[str, list[str]] = {}
_HELD: dict = {}


def shared_root(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir``, or one of our own in local mode."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    app = spark.sparkContext.applicationId
    if app not in _OWN_ROOTS:
        _OWN_ROOTS[app] = tempfile.mkdtemp(prefix="splitjoin-")
        atexit.register(__import__("shutil").rmtree, _OWN_ROOTS[app], True)
    return "file://" + _OWN_ROOTS[app]


def new_path(spark: SparkSession, tag: str) -> str:
    path = f"{shared_root(spark)}/splitjoin-{tag}-{uuid.uuid4().hex[:12]}"
    _WRITTEN.setdefault(spark.sparkContext.applicationId, []).append(path)
    return path


def written(df: DataFrame, tag: str, path: str | None = None) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: lineage is cut, columns stay prunable."""
    spark = df.sparkSession
    path = path or new_path(spark, tag)
    df.write.mode("overwrite").option("compression", "zstd").parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._splitjoin_path = path
    return out


def drop_written(*frames: DataFrame) -> None:
    """Delete tables of :func:`written` that nothing reads any more."""
    for df in frames:
        path = getattr(df, "_splitjoin_path", None)
        if path:
            jvm, spark = df.sparkSession._jvm, df.sparkSession
            at = jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


def release(spark: SparkSession) -> None:
    """Let Spark delete the shuffle files of steps whose results are written.

    The scheduler holds on to its last job until the next one, so a job of one row comes before the JVM's collection.
    """
    gc.collect()
    spark.range(1).count()
    spark._jvm.System.gc()


def ship_code(spark: SparkSession) -> None:
    """Let workers import this package from where the driver did."""
    root = str(Path(__file__).resolve().parents[2])
    env = spark.sparkContext.environment
    have = [p for p in env.get("PYTHONPATH", "").split(os.pathsep) if p]
    if root not in have:
        env["PYTHONPATH"] = os.pathsep.join([root, *have])


def held(name: str, key, make):
    """A worker's one large memo: what another name or key held goes first."""
    if _HELD.get("of") != (name, key):
        let_go()
        _HELD.update(of=(name, key), memo=make())
    return _HELD["memo"]


def let_go() -> None:
    """Give a worker's memo and spare memory back to the system, as workers serve one operator after another.

    A memo may refer to itself, as a codec's tables do, so that only a collection frees it.
    """
    held_any = bool(_HELD)
    _HELD.clear()
    if held_any:
        gc.collect()
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if held_any and trim:
        trim(0)


def with_text(docs: DataFrame, keep: list[str]) -> tuple[DataFrame, int]:
    """The columns ``keep`` and, unless it is one of them, the text; and the text's place. No text goes to a worker twice."""
    if "text" in keep:
        return docs.select(*[F.col(c) for c in keep]), keep.index("text")
    return docs.select(*[F.col(c) for c in keep], F.col("text")), len(keep)


def broadcast_if_small(df: DataFrame, rows: int | None = None) -> DataFrame:
    """Hint a broadcast only when the counted rows allow it; else the join is a shuffle that AQE may split."""
    n = df.count() if rows is None else rows
    return F.broadcast(df) if n <= BROADCAST_ROWS else df


def added(df: DataFrame, keep: list[str], **new: DataType) -> StructType:
    """Schema of the columns ``keep`` of ``df`` followed by new ones."""
    return StructType([df.schema[c] for c in keep] + [StructField(name, kind) for name, kind in new.items()])


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
