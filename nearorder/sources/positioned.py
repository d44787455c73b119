"""Relations whose rows have positions.

A DataFrame has no order, so the position is a column, ``__pos``, and never implied.  The partitions of a positioned
relation hold their rows in ascending position.  A segment is a stretch of rows that a task reads in sequence: a whole
partition, or, for files whose splits Spark packs together, a run of consecutive positions.
"""

from __future__ import annotations

import os
import tempfile
import uuid
from collections.abc import Sequence
from dataclasses import dataclass, replace
from typing import TYPE_CHECKING

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

if TYPE_CHECKING:
    from nearorder.sources.layout import Layout

POS = "__pos"


def shared_folder(spark: SparkSession) -> str:
    """Where intermediate data goes: the folder named by ``spark.checkpoint.dir``, which all executors share.  Only where
    driver and executors are one process may it be unset; then it's a temporary one."""
    context, named = spark.sparkContext, spark.conf.get("spark.checkpoint.dir", None)
    if not context.getCheckpointDir():
        if not named and not context.master.startswith("local["):
            raise ValueError("spark.checkpoint.dir isn't set: a cluster needs a folder that driver and executors share")
        context.setCheckpointDir(named or tempfile.mkdtemp(prefix="checkpoints-"))
    return named or context.getCheckpointDir()


def durable(df: DataFrame) -> DataFrame:
    """``df`` without its lineage, kept where a lost executor doesn't take it along.  Order within partitions stays."""
    shared_folder(df.sparkSession)
    return df.checkpoint()


def read_table(spark: SparkSession, folder: str, name: str, columns: Sequence[str] | None = None, schema=None, fmt: str = "parquet") -> DataFrame:
    """A stored table in any of Spark's file formats, only the named columns."""
    reader = spark.read.format(fmt)
    if schema is not None:
        reader = reader.schema(schema)
    if fmt == "csv":
        reader = reader.option("header", True)
    df = reader.load(f"{folder}/{name}.{fmt}" if not name.endswith(f".{fmt}") else f"{folder}/{name}")
    return df.select(*columns) if columns else df


@dataclass(frozen=True)
class PositionedRelation:
    df: DataFrame
    #: Whether a gap in positions ends a segment (files), or only a partition's end does.
    gaps_split: bool = False
    #: The keys that the rows are known to be ordered by, if any.
    ordering: tuple[str, ...] = ()
    #: Where the rows lie in files (see layout.py), if the relation is stored in files of its own.
    layout: Layout | None = None

    @property
    def columns(self) -> list[str]:
        return [c for c in self.df.columns if c != POS]

    def select(self, *columns: str) -> PositionedRelation:
        """Fewer columns; the scan reads no others."""
        return replace(self, df=self.df.select(*columns, POS))

    def count(self) -> int:
        return self.df.count()

    @classmethod
    def from_parquet(cls, spark: SparkSession, paths: Sequence[str], columns: Sequence[str] | None = None) -> PositionedRelation:
        """Stored order: files in the order of ``paths``, rows in file order.  No shuffle; offsets come from file counts."""
        df = spark.read.parquet(*paths)
        columns = list(columns or df.columns)
        rows = df.select("*", F.col("_metadata.file_path").alias("__file"), F.col("_metadata.row_index").alias("__row"))
        sizes = {r[0]: r[1] for r in rows.groupBy("__file").count().collect()}  # a row for each file, which the driver lists anyway
        if len(sizes) <= 1:
            return cls(rows.select(*columns, F.col("__row").alias(POS)), True)
        rank = {f: k for k, p in enumerate(paths) for f in sizes if p.rstrip("/") in f}
        offsets, total = [], 0
        for f in sorted(sizes, key=lambda f: (rank.get(f, 0), f)):
            offsets.append((f, total))
            total += sizes[f]
        where = F.broadcast(spark.createDataFrame(offsets, "__file string, __offset long"))
        return cls(rows.join(where, "__file").select(*columns, (F.col("__row") + F.col("__offset")).alias(POS)), True)

    @classmethod
    def from_column(cls, df: DataFrame, pos: str, segments: int = 1, verify: bool = False) -> PositionedRelation:
        """Positions given by a column: rows are laid out in ``segments`` partitions of consecutive positions."""
        df = df.withColumnRenamed(pos, POS) if pos != POS else df
        if verify:
            n, distinct, low, high = df.agg(F.count("*"), F.countDistinct(POS), F.min(POS), F.max(POS)).first()
            if n and (distinct != n or low != 0 or high != n - 1):
                raise ValueError(f"{pos} isn't 0 to n - 1 without gaps: {n} rows, {distinct} values from {low} to {high}")
        if segments == 1:
            return cls(df.coalesce(1).sortWithinPartitions(POS))
        # cut by position and not by sampled ranges, so that every pass over the plan meets the same segments
        size = -(-((df.agg(F.max(POS)).first()[0] or 0) + 1) // segments)
        return cls(df.repartitionById(segments, F.floor(F.col(POS) / size).cast("int")).sortWithinPartitions(POS))

    @classmethod
    def from_dataframe(cls, df: DataFrame) -> PositionedRelation:
        """The order that the partitions have just now, numbered in two steps: counts by partition, then offsets."""
        rows = durable(df).withColumn("__part", F.spark_partition_id()).withColumn("__at", F.monotonically_increasing_id().bitwiseAND((1 << 33) - 1))
        before = Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)
        counts = rows.groupBy("__part").count().select("__part", F.coalesce(F.sum("count").over(before), F.lit(0)).alias("__offset"))
        return cls(rows.join(F.broadcast(counts), "__part").select(*df.columns, (F.col("__at") + F.col("__offset")).alias(POS)))

    def where(self, predicate: str, densify: bool = True) -> PositionedRelation:
        """Some of the rows in the same relative order.  Numbered anew, fewer rows never need more removals; else the
        positions keep their gaps, as a sparse file has them."""
        kept = replace(self, df=self.df.filter(predicate), layout=None)
        if not densify:
            return replace(kept, gaps_split=False)
        return PositionedRelation.from_column(dense(kept.df), POS, max(1, self.df.rdd.getNumPartitions()))


def dense(df: DataFrame) -> DataFrame:
    """Positions 0 to n - 1 in the order of ``__pos``, by prefix sums over blocks of positions; no global window.

    A block is a range of positions; its rows are numbered within, and blocks are offset by the counts before them.
    """
    size = 1 << 16
    blocks = df.withColumn("__block", F.floor(F.col(POS) / size))
    before = Window.orderBy("__block").rowsBetween(Window.unboundedPreceding, -1)
    offsets = blocks.groupBy("__block").count().select("__block", F.coalesce(F.sum("count").over(before), F.lit(0)).alias("__offset"))
    inner = F.row_number().over(Window.partitionBy("__block").orderBy(POS)) - 1
    out = blocks.withColumn("__inner", inner).join(offsets, "__block")
    return out.select(*[c for c in df.columns if c != POS], (F.col("__inner") + F.col("__offset")).cast("long").alias(POS))


def write_positioned(relation: PositionedRelation, path: str, rows_per_group: int = 1 << 16, ordered: bool = False) -> None:
    """Rows in position order, a file for each partition, in row groups of a bounded number of rows.  ``ordered``: they are
    known to be in that order."""
    (relation.df if ordered else relation.df.sortWithinPartitions(POS)).write.option("parquet.block.row.count.limit", rows_per_group).mode("errorifexists").parquet(path)


def write_sorted(df: DataFrame, path: str, fmt: str = "parquet") -> None:
    """Ordered output (partitions in order, rows in order within): part files are named in that order."""
    df.write.mode("errorifexists").format(fmt).save(path)


def write_bucketed(df: DataFrame, table: str, by: str, buckets: int, order: list[str]) -> None:
    """A table in hash buckets, sorted within: later joins on ``by`` with an equal bucketing need no exchange."""
    df.write.bucketBy(buckets, by).sortBy(*order).mode("overwrite").saveAsTable(table)


def write_slotted(relation: PositionedRelation, path: str, slots_per_block: int) -> None:
    """A sparse file: each row with the block and slot of its position."""
    block, slot = F.floor(F.col(POS) / slots_per_block).cast("long"), (F.col(POS) % slots_per_block).cast("int")
    relation.df.withColumn("block", block).withColumn("slot", slot).write.mode("errorifexists").parquet(path)


def temporary(spark: SparkSession, name: str) -> str:
    return os.path.join(shared_folder(spark), f"{name}-{uuid.uuid4().hex}")
