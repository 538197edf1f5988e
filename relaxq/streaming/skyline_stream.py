"""Incremental skylines over a stream of rows with amount columns.

Rows only arrive, so what a skyline has dropped never comes back, and the state is the skyline so far. Windows and
watermarks are Spark's; rows later than the watermark are dropped by it.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming.query import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from relaxq.session import shared_dir, ship
from relaxq.storage import cut

from ..operators.grouped import grouped_skyline, undominated_in_groups
from ..operators.skyline import Window, local_skyline, merge, witnesses

#: Cells of time up to which their sessions are broadcast to the rows.
SPANS_BROADCAST = 500_000


def tumbling(ts: str, width: str, slide: str | None = None) -> Column:
    return F.window(ts, width, slide) if slide else F.window(ts, width)


def window_skyline(df: DataFrame, window: Column, dims: list[str]) -> DataFrame:
    """Batch form, and the definition of the streaming one: (start, end, dims) of each tumbling or sliding window's distinct skyline vectors.

    Windows are groups like any other, hot ones included.
    """
    rows = df.select(window.alias("w"), *dims).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), *dims)
    return grouped_skyline(rows, ["start", "end"], dims)


def session_skyline(df: DataFrame, ts: str, gap: str, dims: list[str]) -> DataFrame:
    """(start, end, dims) of each session's distinct skyline vectors; a row that comes `gap` or more after all before it opens a session.

    Rows of one cell of time as wide as the gap are in one session, so sessions are found from the first and last row of each cell: one
    ordered pass over as many rows as the time has cells. A session is then a group like any other, hot ones included; rows are first
    reduced by session where they are read.
    """
    zero = "timestamp_ntz'1970-01-01'" if dict(df.dtypes)[ts] == "timestamp_ntz" else "timestamp'1970-01-01'"
    step = F.expr(f"interval {gap}")
    width = df.sparkSession.range(1).select(F.expr(f"timestampdiff(microsecond, {zero}, {zero} + interval {gap})")).first()[0]
    at = F.expr(f"timestampdiff(microsecond, {zero}, {ts})")
    rows = df.where(F.col(ts).isNotNull()).select((at - F.pmod(at, F.lit(width))).alias("_cell"), F.col(ts).alias("_ts"), *dims)
    cells = rows.groupBy("_cell").agg(F.min("_ts").alias("_first"), F.max("_ts").alias("_last"))
    order = W.orderBy("_cell")
    opens = F.when(F.col("_first") < F.lag("_last").over(order) + step, 0).otherwise(1)
    numbered = cells.withColumn("_opens", opens).withColumn("_session", F.sum("_opens").over(order))
    whole = W.partitionBy("_session")
    spans = cut(numbered.select("_cell", F.min("_first").over(whole).alias("start"), (F.max("_last").over(whole) + step).alias("end")))
    n = spans.count()
    found = rows.join(F.broadcast(spans) if n <= SPANS_BROADCAST else spans, "_cell").select("start", "end", *dims).dropna(subset=dims)
    return grouped_skyline(_combined(found, ["start", "end"], dims), ["start", "end"], dims)


def _combined(df: DataFrame, keys: list[str], dims: list[str]) -> DataFrame:
    """Rows that no row of the same key in their own Arrow batch dominates: a hot key shrinks before it is shuffled."""
    ship(df.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                t = pa.Table.from_batches([batch]).sort_by([(k, "ascending") for k in keys])
                codes = [t[k].combine_chunks().dictionary_encode(null_encoding="encode").indices.to_numpy(zero_copy_only=False) for k in keys]
                group = np.concatenate([[0], np.cumsum(np.any([c[1:] != c[:-1] for c in codes], axis=0))])
                keep = undominated_in_groups(group, np.column_stack([t[d].to_numpy() for d in dims]))
                yield from t.filter(pa.array(keep)).combine_chunks().to_batches()

    return df.select(*keys, *dims).mapInArrow(run, df.select(*keys, *dims).schema)


def _state_step(width: int, out: list[str], until: Callable[[tuple], int] | None):
    """One group's turn: its skyline so far is the state, and all of it is emitted whenever rows came."""

    def step(group: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        window = Window(width)
        window.rows = np.array(state.get[0] if state.exists else [], dtype=float).reshape(-1, width)
        window.front = witnesses(window.rows)
        for pdf in parts:
            window.update(pdf[out[-width:]].to_numpy(dtype=float))
        state.update((window.rows.ravel().tolist(),))
        if until is not None:
            state.setTimeoutTimestamp(max(until(group), state.getCurrentWatermarkMs() + 1))
        yield pd.DataFrame([(*group, *r) for r in map(tuple, window.rows)], columns=out)

    return step


def running_skyline(stream: DataFrame, key: str, dims: list[str]) -> DataFrame:
    """Per key, the skyline of all rows so far as managed state, for the update mode: a batch that brings rows of a key gives the
    key's whole skyline anew, in place of what earlier batches gave. Rows are first reduced by key where they arrive."""
    slim = stream.select(F.col(key).alias("key"), *dims).dropna(subset=dims)
    out = T.StructType([slim.schema["key"], *(T.StructField(d, T.DoubleType()) for d in dims)])
    return _combined(slim, ["key"], dims).groupBy("key").applyInPandasWithState(_state_step(len(dims), out.names, None), out, "kept array<double>", "update", GroupStateTimeout.NoTimeout)


def running_windows(stream: DataFrame, ts: str, width: str, late: str, dims: list[str], slide: str | None = None) -> DataFrame:
    """Per window (start, end), its skyline so far, for the update mode. State is the skyline, not the window's rows, and goes once the
    watermark has passed the window's end; rows that are later than `late` are dropped."""
    rows = stream.withWatermark(ts, late).select(ts, tumbling(ts, width, slide).alias("w"), *dims).dropna(subset=dims)
    rows = rows.select(ts, F.col("w.start").alias("start"), F.col("w.end").alias("end"), *dims)  # ts carries the watermark
    out = T.StructType([T.StructField("start", T.TimestampType()), T.StructField("end", T.TimestampType()), *(T.StructField(d, T.DoubleType()) for d in dims)])

    def closes(group: tuple) -> int:
        return int(pd.Timestamp(group[1]).timestamp() * 1000)

    return rows.groupBy("start", "end").applyInPandasWithState(_state_step(len(dims), out.names, closes), out, "kept array<double>", "update", GroupStateTimeout.EventTimeTimeout)


def fold_batches(stream: DataFrame, dims: list[str], path: str) -> Callable[[], StreamingQuery]:
    """One skyline over the whole stream, kept as Parquet: each micro-batch is reduced, merged with the last state and written anew.

    State folders are named by batch, so a batch that is run again after a failure gives the same state.
    """

    def each(batch: DataFrame, epoch: int) -> None:
        now = local_skyline(batch, dims)
        before = f"{path}/state-{epoch - 1}"
        spark = batch.sparkSession
        if epoch > 0:
            now = now.unionByName(spark.read.parquet(before))
        merge(now, dims).write.mode("overwrite").parquet(f"{path}/state-{epoch}")

    return lambda: stream.writeStream.foreachBatch(each).option("checkpointLocation", f"{path}/checkpoint").start()


def drain(df: DataFrame) -> DataFrame:
    """Run a bounded stream to its end, however long it takes, into Parquet files of the shared folder; a failed stream raises."""
    path = f"{shared_dir(df.sparkSession)}/drain-{uuid.uuid4().hex}"
    q = df.writeStream.format("parquet").option("path", f"{path}/rows").option("checkpointLocation", f"{path}/checkpoint").outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination()
    return df.sparkSession.read.schema(df.schema).parquet(f"{path}/rows")


def drain_latest(df: DataFrame, keys: list[str]) -> DataFrame:
    """Run a bounded stream of updates to its end; each key's rows of the last micro-batch that brought any.

    Groups that the watermark hasn't closed when the stream ends are there too. A batch that is run again overwrites its folder.
    """
    spark, schema = df.sparkSession, df.schema
    path = f"{shared_dir(spark)}/drain-{uuid.uuid4().hex}"
    spark.createDataFrame([], schema).write.parquet(f"{path}/rows/epoch=-1")  # for a stream without rows

    def each(batch: DataFrame, epoch: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/rows/epoch={epoch}")

    q = df.writeStream.foreachBatch(each).option("checkpointLocation", f"{path}/checkpoint").outputMode("update").trigger(availableNow=True).start()
    q.awaitTermination()
    rows = spark.read.schema(T.StructType([*schema.fields, T.StructField("epoch", T.LongType())])).parquet(f"{path}/rows")
    last = rows.groupBy(*keys).agg(F.max("epoch").alias("epoch"))
    return rows.join(last, [*keys, "epoch"], "left_semi").select(*schema.names)


def with_static(stream: DataFrame, static: DataFrame, on: Column) -> DataFrame:
    """Stream rows joined with a table that is read anew for every batch; keeps no state."""
    return stream.join(static, on)


def interval_join(left: DataFrame, right: DataFrame, on: list[tuple[str, str]], left_ts: str, right_ts: str, within: str, late: str) -> DataFrame:
    """Stream-stream join of rows of equal keys where the right one is at most `within` before the left one.

    Both sides carry a watermark and the condition bounds the difference, so old state is let go.
    """
    lft, rgt = left.withWatermark(left_ts, late), right.withWatermark(right_ts, late)
    cond = F.expr(f"{right_ts} >= {left_ts} - interval {within} and {right_ts} <= {left_ts}")
    for a, b in on:
        cond = cond & (F.col(a) == F.col(b))
    return lft.join(rgt, cond)
