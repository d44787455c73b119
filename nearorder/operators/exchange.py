"""The exchange of withheld rows between segments, without the driver.

Random splitters, drawn among the withheld rows and corrected by counts, cut the withheld rows into as many ranges as there
are segments; a task orders each range, deals its rows to the segments between whose cuts they lie (binary search over the
cuts), and writes them to the shared folder by segment.  A segment's task reads its own slice and the positions that it
leaves out.  What moves is the withheld rows, once.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from nearorder.functions.keys import SortKey
from nearorder.operators.sorter import Plan, _key_codes, _plain, _Slice, choose_splitters, first_ranks, order_of
from nearorder.sources.layout import arrow_schema, list_files, open_parquet
from nearorder.sources.positioned import POS, PositionedRelation, durable, temporary

TOP = np.iinfo(np.int64).max


@dataclass
class Slices:
    """For each segment the files with the rows that it takes, those with the positions that it skips, its first rank."""

    schema: T.StructType
    key: SortKey
    rows: dict[int, list[str]]
    skips: dict[int, list[str]]
    base: dict[int, int]
    #: Rows of each range of the exchange, for its balance.
    balance: list[int] = field(default_factory=list)

    def of(self, seg: int) -> _Slice:
        skip = [open_parquet(f).read(columns=["pos"]).column("pos").to_numpy() for f in self.skips.get(seg, ())]
        skip = np.sort(np.concatenate([np.zeros(0, np.int64), *skip]))
        target = arrow_schema(self.schema, self.schema.names)
        parts = [open_parquet(f).read(columns=self.schema.names).select(self.schema.names).cast(target) for f in self.rows.get(seg, ())]
        if not parts:
            return _Slice(target.empty_table(), np.zeros(0, np.int64), {}, self.base, skip)
        table = pa.concat_tables(parts).combine_chunks()
        code = _key_codes(table, self.key)
        order = order_of(code, table.column(POS).to_numpy())
        return _Slice(table.take(order), code[order], {seg: (0, len(code))}, self.base, skip)


def below(codes: np.ndarray, pos: np.ndarray, cuts: list[tuple]) -> np.ndarray:
    """How many of the ordered (code, position) cuts lie below each row, by bisection."""
    low, high = np.zeros(len(codes), np.int64), np.full(len(codes), len(cuts), np.int64)
    if not cuts:
        return low
    marks = np.empty(len(cuts), object if isinstance(cuts[0][0], bytes) else np.int64)
    marks[:] = [c for c, _ in cuts]
    places = np.array([p for _, p in cuts], np.int64)
    while (open_ := low < high).any():
        mid = np.minimum((low + high) // 2, len(cuts) - 1)
        over = (codes > marks[mid]) | ((codes == marks[mid]) & (pos > places[mid]))
        low, high = np.where(open_ & over, mid + 1, low), np.where(open_ & ~over, mid, high)
    return low


def splitters(withheld: DataFrame, m: int, d: int) -> list[tuple]:
    """Balanced cuts of the withheld rows (pos, code), from samples by a hash of the position, and counts between them."""
    spark = withheld.sparkSession

    def sample(t: int, turn: int) -> list[tuple]:
        drawn = withheld.orderBy(F.xxhash64("pos", F.lit(turn))).limit(t).collect()  # t is d log d
        return sorted((_plain(r.code), r.pos) for r in drawn)

    def counts(cuts: list[tuple]) -> list[int]:
        shared = spark.sparkContext.broadcast(cuts)

        def number(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                code = b.column(1).to_numpy(zero_copy_only=False)
                yield pa.RecordBatch.from_arrays([pa.array(below(code, b.column(0).to_numpy(), shared.value), pa.int64())], ["gap"])

        got = {r.gap: r["count"] for r in withheld.select("pos", "code").mapInArrow(number, "gap long").groupBy("gap").count().collect()}
        return [got.get(g, 0) for g in range(len(cuts) + 1)]

    return choose_splitters(counts, m, d, sample)


def exchanged(relation: PositionedRelation, key: SortKey, plan: Plan, rows: DataFrame | None) -> Slices:
    """The withheld rows (with payload) on the shared folder, by the segment that takes them."""
    schema, spark = relation.df.schema, relation.df.sparkSession
    targets = plan.cored or plan.segs[:1]
    if rows is None:
        return Slices(schema, key, {}, {}, first_ranks(plan, {}, {}))
    withheld = durable(plan.withheld)
    d = max(1, len(targets))
    ranges = splitters(withheld, plan.report.withheld, d)
    shared = spark.sparkContext.broadcast((ranges, plan.cuts, np.array(targets, np.int64), np.array(plan.segs, np.int64)))

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cuts, borders, takers, homes = shared.value
        for b in batches:
            code, pos = _key_codes(b, key), b.column(b.schema.get_field_index(POS)).to_numpy()
            home = homes[np.searchsorted(homes, pos, "right") - 1]
            extra = [pa.array(below(code, pos, cuts).astype(np.int32)), pa.array(takers[below(code, pos, borders)]), pa.array(home)]
            yield pa.RecordBatch.from_arrays([*b.columns, *extra], [*b.schema.names, "__range", "__seg", "__home"])

    numbered = rows.mapInArrow(deal, T.StructType([*schema.fields, T.StructField("__range", T.IntegerType()), T.StructField("__seg", T.LongType()), T.StructField("__home", T.LongType())]))
    moved = durable(numbered.repartitionById(d, F.col("__range")).sortWithinPartitions("__seg", *key.order(), POS))
    folder = temporary(spark, "exchange")
    moved.select(*schema.names, "__seg").write.partitionBy("__seg").parquet(f"{folder}/rows")
    skips = moved.select(F.col(POS).alias("pos"), "__home").repartition("__home").sortWithinPartitions("__home", "pos")
    skips.write.partitionBy("__home").parquet(f"{folder}/skips")
    # a line for each segment
    lines = moved.groupBy("__seg", "__home", "__range").count().groupBy("__seg", "__home", "__range").agg(F.sum("count").alias("n")).collect()
    taken, gone, size = defaultdict(int), defaultdict(int), defaultdict(int)
    for r in lines:
        taken[r["__seg"]] += r.n
        gone[r["__home"]] += r.n
        size[r["__range"]] += r.n
    return Slices(schema, key, _by_folder(spark, f"{folder}/rows", taken), _by_folder(spark, f"{folder}/skips", gone), first_ranks(plan, gone, taken), [size.get(k, 0) for k in range(d)])


def _by_folder(spark, folder: str, segs) -> dict[int, list[str]]:
    name = "__seg" if folder.endswith("rows") else "__home"
    return {s: list_files(spark, f"{folder}/{name}={s}") for s in segs}
