"""Small helpers that the training-data operators share."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from nearorder.sources.positioned import durable, shared_folder  # noqa: F401

#: The white space of all word definitions here: space and U+0009 to U+000D.
SPACE_CHARS = " \t\n\x0b\x0c\r"
SPACE_RUN = r"[\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """One of the given tables; only the named columns reach the scan."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def words(text: Column) -> Column:
    """Maximal runs of non-space characters; a null or blank text has none."""
    return F.filter(F.split(F.coalesce(text, F.lit("")), SPACE_RUN), lambda w: w != "")


def bounded(df: DataFrame, max_rows: int) -> DataFrame:
    """``df`` with a broadcast hint if a count proves that it has ``max_rows`` rows at most; else unhinted."""
    return F.broadcast(df) if df.limit(max_rows + 1).count() <= max_rows else df


def doubles(values: list[float] | object, digits: int = 4) -> Column:
    """A long array of doubles as one foldable expression (one parse at planning, no row-wise cost)."""
    return F.split(F.lit(",".join(f"{v:.{digits}f}" for v in values)), ",").cast("array<double>")


def slices(batches: Iterator[pa.RecordBatch], column: int, size: int = 2 << 20, rows: int = 4096) -> Iterator[pa.RecordBatch]:
    """The batches in pieces of about ``size`` bytes of a string column (a longer text is a piece of its own)."""
    for b in batches:
        ends = np.cumsum(np.nan_to_num(np.array(pa.compute.binary_length(b.column(column)).to_numpy(zero_copy_only=False), float))).astype(np.int64)
        at = 0
        while at < b.num_rows:
            before = ends[at - 1] if at else 0
            to = min(at + rows, max(at + 1, int(np.searchsorted(ends, before + size, "right"))))
            yield b.slice(at, to - at)
            at = to


Query = Callable[[SparkSession, str], DataFrame]
