"""Streams: putting late events back in order, and the usual windowed operators around it.

``stream_reorder`` is the sorter's window on a stream: for each group it holds up to ``window`` rows in state and lets the
smallest out, and rows older than the group's newest by the delay; a row below what was let out before goes to the same
output, marked late (the stream's set of late rows).  No row is dropped: Spark's watermark, which would drop old rows
before the window sees them, isn't used.  A stream that ends, or a group that gets no more rows, leaves its newest rows in
the state: ``held_rows`` reads them from the checkpoint, numbered on, so that the stream's output and these are all rows,
each once.
"""

from __future__ import annotations

import io
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout


STATE = T.StructType([T.StructField("held", T.BinaryType()), T.StructField("last", T.BinaryType()), T.StructField("seq", T.LongType())])


def _pack(df: pd.DataFrame) -> bytes | None:
    if not len(df):
        return None
    buffer = io.BytesIO()
    df.to_parquet(buffer, index=False)
    return buffer.getvalue()


def _unpack(raw: bytes | None, names: list[str]) -> pd.DataFrame:
    return pd.read_parquet(io.BytesIO(raw)) if raw else pd.DataFrame(columns=names)


def _below(rows: pd.DataFrame, mark: pd.DataFrame, order: list[str]) -> pd.Series:
    """Which rows come before the first row of ``mark``; nulls come last, as in sort_values."""
    out, equal = pd.Series(False, rows.index), pd.Series(True, rows.index)
    for c in order:
        m = mark[c].iloc[0]
        out |= equal & (rows[c].notna() if pd.isna(m) else (rows[c] < m).fillna(False))
        equal &= rows[c].isna() if pd.isna(m) else (rows[c] == m).fillna(False)
    return out


def _numbered(rows: pd.DataFrame, seq: int, names: list[str]) -> pd.DataFrame:
    return rows.assign(seq=range(seq, seq + len(rows)), late=False)[[*names, "seq", "late"]]


def _reordered(schema: T.StructType) -> T.StructType:
    return T.StructType([*schema.fields, T.StructField("seq", T.LongType()), T.StructField("late", T.BooleanType())])


def stream_reorder(stream: DataFrame, by: list[str], order: list[str], event_time: str, window: int, delay: str) -> DataFrame:
    """``stream`` with ``seq`` (place in its group's output; -1 if late) and ``late``.  Rows are ordered by ``order``."""
    names, wait = stream.columns, pd.Timedelta(delay)

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        held_raw, last_raw, seq = state.get if state.exists else (None, None, 0)
        held = _unpack(held_raw, names)
        got = pd.concat(list(batches), ignore_index=True)
        if last_raw:
            is_late = _below(got, _unpack(last_raw, names), order)
            late, got = got[is_late], got[~is_late]
            if len(late):
                yield late.assign(seq=-1, late=True)[[*names, "seq", "late"]]
        pool = (pd.concat([held, got], ignore_index=True) if len(held) else got).sort_values(order, kind="stable")
        times = pd.to_datetime(pool[event_time])
        young = (times > times.max() - wait).to_numpy()
        cut = max(0, len(pool) - window, int(young.argmax()) if young.any() else 0)
        ready, held = pool.iloc[:cut], pool.iloc[cut:]
        if len(ready):
            yield _numbered(ready, seq, names)
        state.update((_pack(held), _pack(ready.iloc[-1:]) or last_raw, seq + len(ready)))

    return stream.groupBy(*by).applyInPandasWithState(step, _reordered(stream.schema), STATE, "append", GroupStateTimeout.NoTimeout)


def held_rows(spark: SparkSession, checkpoint: str, schema: T.StructType, order: list[str]) -> DataFrame:
    """What a ``stream_reorder`` that has ended (or stopped) still holds, in the same columns as its output."""
    names = schema.names

    def rows(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            for raw, seq in zip(b["held"], b["seq"], strict=True):
                if raw:
                    yield _numbered(_unpack(bytes(raw), names).sort_values(order, kind="stable"), int(seq), names)

    state = spark.read.format("statestore").load(checkpoint).select("value.groupState.*").select("held", "seq")
    return state.mapInPandas(rows, _reordered(schema))


def event_stream(spark, path: str, schema: T.StructType, files_per_batch: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(path)


def windowed_counts(stream: DataFrame, event_time: str, keys: list[str], width: str, slide: str | None = None, delay: str = "10 minutes") -> DataFrame:
    """Counts and sums by tumbling or sliding windows; rows beyond the watermark are dropped."""
    w = F.window(event_time, width, slide) if slide else F.window(event_time, width)
    return stream.withWatermark(event_time, delay).groupBy(w.alias("w"), *keys).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), *keys, "n")


def session_counts(stream: DataFrame, event_time: str, keys: list[str], gap: str, delay: str = "10 minutes") -> DataFrame:
    w = F.session_window(event_time, gap)
    return stream.withWatermark(event_time, delay).groupBy(w.alias("w"), *keys).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), *keys, "n")


def deduplicated(stream: DataFrame, event_time: str, keys: list[str], delay: str = "10 minutes") -> DataFrame:
    return stream.withWatermark(event_time, delay).dropDuplicatesWithinWatermark(keys)


def interval_join(left: DataFrame, right: DataFrame, on: str, left_time: str, right_time: str, within: str, delay: str = "10 minutes") -> DataFrame:
    """Rows of two streams with equal ``on`` whose times are at most ``within`` apart, the right one after the left."""
    a, b = left.withWatermark(left_time, delay).alias("a"), right.withWatermark(right_time, delay).alias("b")
    near = F.expr(f"a.{on} = b.{on} AND b.{right_time} >= a.{left_time} AND b.{right_time} <= a.{left_time} + INTERVAL {within}")
    return a.join(b, near)


def order_counter(batches: list[tuple[int, int, int]], key: str, pos: str):
    """A foreachBatch sink that appends (batch, rows, descents) for each micro-batch to ``batches``."""
    from pyspark.sql import Window

    def sink(df: DataFrame, batch: int) -> None:
        rows = df.withColumn("__block", F.floor(F.col(pos) / 65536))
        w = Window.partitionBy("__block").orderBy(pos)
        inner = rows.withColumn("__bad", (F.lag(key).over(w) > F.col(key)).cast("long"))
        ends = inner.groupBy("__block").agg(F.count("*").alias("n"), F.sum("__bad").alias("bad"), F.min_by(key, pos).alias("first"), F.max_by(key, pos).alias("last"))
        edge = (F.lag("last").over(Window.orderBy("__block")) > F.col("first")).cast("long")  # a row for each block
        n, bad = ends.select("n", (F.coalesce("bad", F.lit(0)) + F.coalesce(edge, F.lit(0))).alias("bad")).agg(F.sum("n"), F.sum("bad")).first()
        batches.append((batch, n or 0, bad or 0))

    return sink
