"""Streams over files of events, and joins fed by streams. Each runs to the end of what is there and stops."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from fractions import Fraction

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators.joins import hybrid_bucket, sorted_merge
from ..plans.context import JoinContext
from ..plans.filters import apply_filter, build_filter
from ..plans.scratch import scratch_path


def as_files(events: DataFrame, parts: int = 2) -> str:
    """Events as a folder of files in order of time, one file to a micro-batch."""
    path = scratch_path(events.sparkSession, "stream-in")
    typed = events.withColumn("ts", F.col("ts").cast("timestamp"))
    bounds = typed.agg(F.percentile_approx(F.col("ts").cast("double"), [i / parts for i in range(1, parts)], 1000)).collect()[0][0] if parts > 1 else []
    for i in range(parts):
        part = typed
        if i > 0:
            part = part.where(F.col("ts").cast("double") >= bounds[i - 1])
        if i < parts - 1:
            part = part.where(F.col("ts").cast("double") < bounds[i])
        part.coalesce(1).write.mode("append").parquet(path)
    return path


def stream_of(spark: SparkSession, path: str, schema, per_batch: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", per_batch).parquet(path)


def finished(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over everything available, into files (append) or a table in memory (complete, update)."""
    spark = stream.sparkSession
    check, out = scratch_path(spark, "stream-state"), scratch_path(spark, "stream-out")
    if mode == "append":
        stream.writeStream.format("parquet").option("path", out).option("checkpointLocation", check).outputMode("append").trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(out)
    parts: list[str] = []

    def keep(df: DataFrame, batch: int) -> None:
        parts.append(f"{out}/{batch}")
        df.write.mode("overwrite").parquet(parts[-1])

    stream.writeStream.foreachBatch(keep).option("checkpointLocation", check).outputMode(mode).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(parts[-1] if mode == "complete" else f"{out}/*")


def each_batch(stream: DataFrame, work: Callable[[DataFrame, int], DataFrame], schema) -> DataFrame:
    """Results of a batch function, written under the batch's number: a batch that runs again replaces itself."""
    spark = stream.sparkSession
    check, out = scratch_path(spark, "stream-state"), scratch_path(spark, "stream-out")

    def run(df: DataFrame, batch: int) -> None:
        work(df, batch).write.mode("overwrite").parquet(f"{out}/batch={batch}")

    stream.writeStream.foreachBatch(run).option("checkpointLocation", check).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(schema).parquet(f"{out}/batch=*")


def filtered_probe(stream: DataFrame, inner: DataFrame, on: list[str], bits: int) -> DataFrame:
    """A stream joined with a finished inner; the inner's bit filter drops tuples before they are joined."""
    rows = build_filter(inner, on, bits, ())
    return apply_filter(stream, rows, on, bits, (), most=bits).join(inner, on)


def joined_batches(stream: DataFrame, inner: DataFrame, on: list[str], schema, memory: Fraction = Fraction(1, 2)) -> DataFrame:
    """Each micro-batch probes by the hybrid method."""
    return each_batch(stream, lambda df, _: hybrid_bucket(inner, df, on, "inner", JoinContext(memory=memory)), schema)


def spilling_batches(stream: DataFrame, inner: DataFrame, on: list[str], keep: Callable, schema) -> DataFrame:
    """Micro-batches join the part of the inner that fits; other tuples are spilled and joined in a closing batch."""
    spark = stream.sparkSession
    spilled = scratch_path(spark, "stream-spill")
    held = inner.where(keep(inner))

    def work(df: DataFrame, batch: int) -> DataFrame:
        df.where(~keep(df)).write.mode("overwrite").parquet(f"{spilled}/batch={batch}")
        return hybrid_bucket(held, df.where(keep(df)), on)

    now = each_batch(stream, work, schema)
    rest = spark.read.schema(stream.schema).parquet(f"{spilled}/batch=*")
    return now.unionByName(sorted_merge(inner.where(~keep(inner)), rest, on))


def running_totals(stream: DataFrame) -> DataFrame:
    """Per user and micro-batch: events and value so far, kept as state; it expires a month of event time after a user's last event."""

    def update(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        n, total = state.get if state.exists else (0, 0.0)
        last = state.getCurrentWatermarkMs()
        for f in frames:
            n, total, last = n + len(f), total + float(f["value"].sum()), max(last, int(f["ts"].max().timestamp() * 1000))
        state.update((n, total))
        state.setTimeoutTimestamp(last + 30 * 86_400_000)
        yield pd.DataFrame({"user_id": [key[0]], "n": [n], "total": [total]})

    return stream.withWatermark("ts", "1 day").groupBy("user_id").applyInPandasWithState(
        update, "user_id long, n long, total double", "n long, total double", "update", GroupStateTimeout.EventTimeTimeout
    )
