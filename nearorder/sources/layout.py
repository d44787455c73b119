"""Stored positioned relations: which rows lie in which row group, read by exact ranges of positions.

A layout is read from the files' footers: a line for each row group with its first position, its rows and the ranges of its
columns.  Readers open only the row groups that a range, or a set of positions, touches, and only the columns asked for.
Nothing here goes through Spark's scan, which can't be told row ranges.
"""

from __future__ import annotations

from bisect import bisect_left, bisect_right
from collections.abc import Iterator, Sequence
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq
from pyarrow import fs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

from nearorder.sources.positioned import POS, PositionedRelation, temporary, write_positioned

GROUP_ROWS = 1 << 16


def open_input(path: str) -> pa.NativeFile:
    """A file of any file system that Arrow knows, by the URI that Spark gives."""
    if path.startswith("file:"):
        return fs.LocalFileSystem().open_input_file("/" + path.removeprefix("file:").lstrip("/"))
    if "://" not in path:
        return fs.LocalFileSystem().open_input_file(path)
    system, name = fs.FileSystem.from_uri(path.replace("s3a://", "s3://", 1))
    return system.open_input_file(name)


def open_parquet(path: str) -> pq.ParquetFile:
    return pq.ParquetFile(open_input(path), coerce_int96_timestamp_unit="us")


def list_files(spark: SparkSession, path: str) -> list[str]:
    """The data files of a folder, by Spark's own file system layer."""
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    found = where.getFileSystem(spark._jsc.hadoopConfiguration()).listStatus(where)
    names = [s.getPath().toString() for s in found if not s.getPath().getName().startswith(("_", "."))]
    return sorted(names)


@dataclass(frozen=True)
class Group:
    """A row group: its file, number, first position, rows, and bytes by column."""

    path: str
    number: int
    first: int
    rows: int
    sizes: tuple[tuple[str, int], ...]

    def bytes(self, columns: Sequence[str]) -> int:
        own = dict(self.sizes)
        return sum(own.get(c, 0) for c in columns)


@dataclass(frozen=True)
class Layout:
    groups: tuple[Group, ...]  # by first position
    schema: T.StructType
    #: Ranges of the rows that a task reads in sequence.
    segments: tuple[tuple[int, int], ...]

    @property
    def rows(self) -> int:
        return sum(g.rows for g in self.groups)

    @property
    def last(self) -> int:
        """One more than the last position."""
        return max((g.first + g.rows for g in self.groups), default=0)

    @property
    def starts(self) -> list[int]:
        return [g.first for g in self.groups]

    def bytes(self, columns: Sequence[str]) -> int:
        return sum(g.bytes(columns) for g in self.groups)

    def read(self, lo: int, hi: int, columns: Sequence[str], batch: int = 1 << 14) -> Iterator[pa.RecordBatch]:
        """Rows of positions lo to hi - 1 in order, as batches of the columns and ``__pos``."""
        names, starts, file = [*dict.fromkeys([*columns, POS])], self.starts, (None, None)
        target = arrow_schema(self.schema, names)
        for g in self.groups[max(0, bisect_right(starts, lo) - 1) : bisect_left(starts, hi)]:
            if g.first + g.rows <= lo:
                continue
            if file[0] != g.path:
                file = g.path, open_parquet(g.path)
            table = file[1].read_row_group(g.number, columns=names).select(names).cast(target)
            table = table.slice(max(0, lo - g.first), min(hi, g.first + g.rows) - max(lo, g.first))
            yield from table.combine_chunks().to_batches(max_chunksize=batch)

    def fetch(self, spark: SparkSession, positions: DataFrame, columns: Sequence[str]) -> tuple[DataFrame, DataFrame]:
        """(rows at the positions (pos), the groups that were touched): one task reads each touched group, once."""
        names = [*dict.fromkeys([*columns, POS])]
        shared = spark.sparkContext.broadcast(self)  # a line for each row group, as the driver has it
        starts = np.array(self.starts, np.int64)

        def number(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                at = b.column(0).to_numpy()
                yield pa.RecordBatch.from_arrays([pa.array(np.searchsorted(starts, at, "right") - 1, pa.int64()), b.column(0)], ["g", "pos"])

        schema = T.StructType([self.schema[c] for c in names])

        def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            layout, target = shared.value, arrow_schema(schema, names)
            wait, last = [], None

            def give() -> Iterator[pa.RecordBatch]:
                if last is None:
                    return
                g = layout.groups[last]
                at = np.unique(np.concatenate(wait)) - g.first
                at = at[at < g.rows]
                table = open_parquet(g.path).read_row_group(g.number, columns=names).select(names).cast(target)
                yield from table.take(pa.array(at)).combine_chunks().to_batches(max_chunksize=1 << 14)

            for b in batches:  # in order of groups
                group, pos = b.column(0).to_numpy(), b.column(1).to_numpy()
                cuts = [0, *(np.flatnonzero(np.diff(group)) + 1).tolist(), len(group)]
                for a, z in zip(cuts, cuts[1:], strict=False):
                    if a == z:
                        continue
                    if last is not None and group[a] != last:
                        yield from give()
                        wait = []
                    last = int(group[a])
                    wait.append(pos[a:z])
            yield from give()

        numbered = positions.select("pos").distinct().mapInArrow(number, "g long, pos long")
        got = numbered.repartition("g").sortWithinPartitions("g", "pos").mapInArrow(rows, schema)
        return got, numbered.groupBy("g").count()


def arrow_schema(schema: T.StructType, names: Sequence[str]) -> pa.Schema:
    return to_arrow_schema(T.StructType([schema[c] for c in names]))


def read_layout(spark: SparkSession, path: str, schema: T.StructType) -> Layout:
    """From the footers of the files of a positioned sink; no data page is read."""
    files = list_files(spark, path)

    def footers(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for name in b.column(0).to_pylist():
                meta, out = open_parquet(name).metadata, []
                for k in range(meta.num_row_groups):
                    g = meta.row_group(k)
                    columns = [g.column(c) for c in range(g.num_columns)]
                    first = next(c.statistics.min for c in columns if c.path_in_schema == POS)
                    sizes: dict[str, int] = {}
                    for c in columns:
                        top = c.path_in_schema.split(".")[0]
                        sizes[top] = sizes.get(top, 0) + c.total_compressed_size
                    out.append((name, k, first, g.num_rows, list(sizes), list(sizes.values())))
                if out:
                    yield pa.RecordBatch.from_arrays([pa.array(x) for x in zip(*out, strict=True)], ["path", "number", "first", "rows", "names", "sizes"])

    lines = spark.createDataFrame([(f,) for f in files], "path string").repartition(min(len(files), 1000) or 1)
    found = lines.mapInArrow(footers, "path string, number long, first long, rows long, names array<string>, sizes array<long>").collect()
    groups = tuple(Group(r.path, r.number, r.first, r.rows, tuple(zip(r.names, r.sizes, strict=True))) for r in sorted(found, key=lambda r: (r["first"], r.path, r.number)) if r["rows"])
    segments: list[list] = []
    for g in groups:
        if segments and segments[-1][0] == g.path and segments[-1][2] == g.first:
            segments[-1][2] += g.rows
        else:
            segments.append([g.path, g.first, g.first + g.rows])
    return Layout(groups, schema, tuple((a, z) for _, a, z in segments))


def in_order(spark: SparkSession, layout: Layout) -> bool:
    """Whether the files, by their first positions, and the row groups in them hold their rows in ascending position."""
    files: dict[str, list[int]] = {}
    for g in layout.groups:
        files.setdefault(g.path, []).append(g.number)
    if any(numbers != sorted(numbers) for numbers in files.values()):
        return False

    def ends(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for path in b.column(0).to_pylist():
                found, last, fine = open_parquet(path), None, True
                first = None
                for g in range(found.metadata.num_row_groups):
                    column = found.read_row_group(g, columns=[POS]).column(POS)
                    pos = column.fill_null(-1).to_numpy()
                    if len(pos):
                        fine &= bool(pos[0] >= 0) and bool((np.diff(pos) > 0).all()) and (last is None or bool(pos[0] > last))
                        first, last = int(pos[0]) if first is None else first, int(pos[-1])
                if last is not None:
                    yield pa.RecordBatch.from_arrays([pa.array([x]) for x in (first, last, fine)], ["first", "last", "fine"])

    if not files:
        return True
    lines = spark.createDataFrame([(f,) for f in files], "path string").repartition(min(len(files), 1000))
    found = sorted(lines.mapInArrow(ends, "first long, last long, fine boolean").collect(), key=lambda r: r["first"])
    return all(r.fine for r in found) and all(a["last"] < z["first"] for a, z in zip(found, found[1:], strict=False))


def stored(relation: PositionedRelation, path: str | None = None, rows_per_group: int = GROUP_ROWS, ordered: bool = False) -> PositionedRelation:
    """The relation in files of its own, a file for each segment, with its layout; as it is if it has one already.
    ``ordered``: its partitions are known to hold their rows in order."""
    if relation.layout is not None:
        return relation
    spark = relation.df.sparkSession
    path = path or temporary(spark, "stored")
    write_positioned(relation, path, rows_per_group, ordered)
    df = spark.read.schema(relation.df.schema).parquet(path).select(*relation.columns, POS)
    return PositionedRelation(df, True, relation.ordering, read_layout(spark, path, relation.df.schema))


def footer_overlaps(spark: SparkSession, layout: Layout, column: str) -> list[tuple[int, object, object]]:
    """(first position, least, greatest value) of each row group, from the footers alone; None where there are none."""
    names = sorted({g.path for g in layout.groups})

    def ranges(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for name in b.column(0).to_pylist():
                meta = open_parquet(name).metadata
                for k in range(meta.num_row_groups):
                    g = meta.row_group(k)
                    stats = next((g.column(c).statistics for c in range(g.num_columns) if g.column(c).path_in_schema == column), None)
                    first = next(g.column(c).statistics.min for c in range(g.num_columns) if g.column(c).path_in_schema == POS)
                    low, high = (stats.min, stats.max) if stats is not None and stats.has_min_max else (None, None)
                    yield pa.RecordBatch.from_arrays([pa.array([first], pa.int64()), pa.array([low], pa.float64()), pa.array([high], pa.float64())], ["first", "low", "high"])

    got = spark.createDataFrame([(n,) for n in names], "path string").mapInArrow(ranges, "first long, low double, high double").collect()
    return sorted((r["first"], r.low, r.high) for r in got)
