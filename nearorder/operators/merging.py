"""Operators that take nearly sorted inputs in order: distinct, grouping, windows, top rows, set operations and joins.

One-input operators run on the ordered partitions of near_sort and move only what lies at partition edges.  Two-input
operators (cursors.py) read both inputs twice in their own segments; each task merges the streams of a range of keys, and
no kept row is shuffled.  Inputs that aren't stored in files of their own are written once, for that.  If an input turns out
not to be near, the conventional twin runs instead.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from nearorder.functions.keys import SortKey
from nearorder.operators import baselines
from nearorder.operators.cursors import Cursor, Side, Task, aligned, collapsed, prepare_both, run_tasks, tasks_of
from nearorder.operators.sorter import RANK, near_sort, plan_near_sort
from nearorder.operators.window_pass import NearSortFailed
from nearorder.sources.layout import arrow_schema
from nearorder.sources.positioned import POS, PositionedRelation, durable

#: Rows of one key that a join holds at once.
GROUP_ROWS = 1 << 20
COMBINE = {"count": "sum", "sum": "sum", "min": "min", "max": "max"}


def ordered(relation: PositionedRelation, key: SortKey, k: int, ell: int, on_fail: str = "spark") -> DataFrame:
    return near_sort(relation, key, k, ell, on_fail)[0]


# one input


def near_group(relation: PositionedRelation, keys: list[str], aggs: dict[str, tuple[str, str]], k: int, ell: int) -> DataFrame:
    """Groups of ``keys`` with ``aggs`` (name -> (count, sum, avg, min or max; column)).  A group ends where the key changes,
    so a task holds one state; only groups at a partition's edges are joined with those of its neighbours."""
    if means := {n: c for n, (f, c) in aggs.items() if f == "avg"}:
        parts = {n: a for n, a in aggs.items() if n not in means} | {f"__sum_{n}": ("sum", c) for n, c in means.items()} | {f"__count_{n}": ("count", c) for n, c in means.items()}
        out = near_group(relation, keys, parts, k, ell)
        return out.select(*keys, *((F.col(f"__sum_{n}") / F.nullif(F.col(f"__count_{n}"), F.lit(0))).alias(n) if n in means else n for n in aggs))
    rows = ordered(relation.select(*dict.fromkeys([*keys, *(c for _, c in aggs.values() if c != "*")])), SortKey.of(*keys), k, ell)
    rows = rows.select(*keys, *((F.lit(1).cast("long") if f == "count" and c == "*" else F.col(c).isNotNull().cast("long") if f == "count" else F.col(c)).alias(n) for n, (f, c) in aggs.items()))
    kinds = {n: COMBINE[f] for n, (f, _) in aggs.items()}
    types = {n: T.LongType() if f == "count" else (T.DoubleType() if f == "sum" and isinstance(rows.schema[n].dataType, (T.DoubleType, T.FloatType)) else T.LongType() if f == "sum" else rows.schema[n].dataType) for n, (f, _) in aggs.items()}
    schema = T.StructType([*(rows.schema[c] for c in keys), *(T.StructField(n, types[n]) for n in aggs), T.StructField("__edge", T.BooleanType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names, carry, first = [*keys, *aggs], None, True

        def fold(table: pa.Table) -> pa.Table:
            if not aggs:
                return table.group_by(keys, use_threads=False).aggregate([])
            out = table.group_by(keys, use_threads=False).aggregate([(n, kinds[n]) for n in aggs])
            return out.rename_columns([c.removesuffix(f"_{kinds[c.rsplit('_', 1)[0]]}") if c not in keys and c.rsplit("_", 1)[0] in kinds else c for c in out.column_names]).select(names)

        def lines(table: pa.Table, edge: list[bool]) -> Iterator[pa.RecordBatch]:
            if table.num_rows:
                yield from table.append_column("__edge", pa.array(edge)).combine_chunks().to_batches()

        for b in batches:
            if not b.num_rows:
                continue
            part = fold(pa.Table.from_batches([b]))
            part = part if carry is None else fold(pa.concat_tables([carry.cast(part.schema), part]))
            whole, carry = part.slice(0, part.num_rows - 1), part.slice(part.num_rows - 1)
            yield from lines(whole, [first] + [False] * (whole.num_rows - 1) if whole.num_rows else [])
            first = first and not whole.num_rows
        if carry is not None:
            yield from lines(carry, [True])

    out = durable(rows.mapInArrow(run, schema))
    edge = out.filter("__edge").groupBy(*keys).agg(*(getattr(F, c)(n).alias(n) for n, c in kinds.items())) if aggs else out.filter("__edge").select(*keys).distinct()
    return out.filter("not __edge").select(*keys, *aggs).unionByName(edge)


def near_distinct(relation: PositionedRelation, keys: list[str], k: int, ell: int) -> DataFrame:
    return near_group(relation, keys, {}, k, ell)


def near_window(relation: PositionedRelation, key: SortKey, value: str, k: int, ell: int) -> DataFrame:
    """Rows in order with their number, the value before (lag) and the running sum of an integer column: one pass over each
    partition with a carry from those before, so no row moves and no window spans everything."""
    rows = durable(ordered(relation, key, k, ell))
    ends = rows.withColumn("__part", F.spark_partition_id()).groupBy("__part").agg(F.sum(value).alias("total"), F.max_by(value, RANK).alias("last"), F.min(RANK).alias("first"))
    carry, before, prev = {}, 0, None
    for r in sorted(ends.collect(), key=lambda r: r["first"]):  # a row for each partition
        carry[r["first"]] = before, prev
        before, prev = before + (r["total"] or 0), r["last"]
    shared = relation.df.sparkSession.sparkContext.broadcast(carry)
    names = [*relation.columns, POS]
    schema = T.StructType([*(rows.schema[c] for c in names), T.StructField("row_number", T.LongType()), T.StructField("lag", rows.schema[value].dataType), T.StructField("running", T.LongType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = last = None
        for b in batches:
            if not b.num_rows:
                continue
            column, rank = b.column(b.schema.get_field_index(value)), b.column(b.schema.get_field_index(RANK)).to_numpy()
            if total is None:
                total, last = shared.value[int(rank[0])]
            sums = total + np.cumsum(column.fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64))
            lag = pa.concat_arrays([pa.array([last], column.type), column.slice(0, b.num_rows - 1)])
            total, last = int(sums[-1]), column[b.num_rows - 1].as_py()
            yield pa.RecordBatch.from_arrays([*(b.column(b.schema.get_field_index(c)) for c in names), pa.array(rank + 1), lag, pa.array(sums)], schema.names)

    return rows.mapInArrow(run, schema)


def near_top(relation: PositionedRelation, key: SortKey, m: int, k: int, ell: int) -> DataFrame:
    """The first m rows.  On a (k, ell)-near input they lie in the first m + k + ell positions, or among the late rows, so
    only those are read with their payload.  On others Spark's top rows are taken of all."""
    try:
        plan = plan_near_sort(relation, key, k, ell, "edges")
    except NearSortFailed:
        return relation.df.orderBy(*key.order(), POS).limit(m)
    late = plan.withheld.select(F.col("pos").alias(POS))
    head = relation.df.filter(F.col(POS) < m + k + ell)
    rest = relation.df.filter(F.col(POS) >= m + k + ell).join(late.filter(F.col(POS) >= m + k + ell), POS, "left_semi").select(*head.columns)
    return head.unionByName(rest).orderBy(*key.order(), POS).limit(m)


# two inputs


JOINS = ("inner", "left", "right", "full", "semi", "anti")
TWIN = {"semi": "left_semi", "anti": "left_anti"}


def _null_keys(table: pa.Table, names: list[str]) -> np.ndarray:
    out = np.zeros(table.num_rows, bool)
    for n in names:
        out |= np.asarray(table.column(n).combine_chunks().is_null())
    return out


class _Join:
    """What a task does with pieces of both sides."""

    def __init__(self, how: str, on: list[str], own: list[str], rest: list[str], schema: T.StructType, group_rows: int) -> None:
        self.how, self.on, self.own, self.rest, self.group_rows = how, on, own, rest, group_rows
        self.schema = schema

    def keyed(self, pieces: Iterator, lone: list[pa.Table], keep: bool) -> Iterator:
        """The pieces without rows whose key is null, which match nothing; those go to ``lone`` if they are kept."""
        for code, table in pieces:
            null = _null_keys(table, self.on)
            if null.any():
                if keep:
                    lone.append(table.filter(pa.array(null)))
                code, table = code[~null], table.filter(pa.array(~null))
            yield code, table

    def rows(self, left: pa.Table | None, right: pa.Table | None) -> pa.Table:
        """Rows side by side; a side that is None has nulls."""
        n, cols = (left if left is not None else right).num_rows, {}
        target = arrow_schema(self.schema, self.schema.names)
        for c in self.own:
            source = left if left is not None else right if c in self.on else None
            cols[c] = source.column(c).cast(target.field(c).type) if source is not None else pa.nulls(n, target.field(c).type)
        for c in () if self.how in ("semi", "anti") else self.rest:
            cols[c] = right.column(c) if right is not None else pa.nulls(n, target.field(c).type)
        return pa.table(cols)

    def pairs(self, left, right) -> Iterator[pa.Table]:
        """The output of a pair of pieces, in blocks of bounded size."""
        how = self.how
        if left is None or right is None:
            if left is not None and how in ("left", "full", "anti"):
                yield self.rows(left[1], None)
            if right is not None and how in ("right", "full"):
                yield self.rows(None, right[1])
            return
        (lc, l), (rc, r) = left, right
        lo, hi = np.searchsorted(rc, lc, "left"), np.searchsorted(rc, lc, "right")
        n = hi - lo
        if how in ("semi", "anti"):
            yield self.rows(l.filter(pa.array((n > 0) == (how == "semi"))), None)
            return
        ends = np.cumsum(n)
        at = 0
        while at < len(lc):  # so many left rows as make a block of output
            to = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + (1 << 17), "right")))
            for a in range(0, int(n[at]) if to == at + 1 else 1, 1 << 17):
                reps = np.minimum(n[at:to] - a, 1 << 17) if to == at + 1 else n[at:to]
                li = np.repeat(np.arange(at, to), reps)
                step = np.arange(len(li)) - np.repeat(np.cumsum(reps) - reps, reps)
                yield self.rows(l.take(pa.array(li)), r.take(pa.array(np.repeat(lo[at:to], reps) + step + a)))
            at = to
        if how in ("left", "full") and (n == 0).any():
            yield self.rows(l.filter(pa.array(n == 0)), None)
        if how in ("right", "full"):
            gone = np.searchsorted(lc, rc, "left") == np.searchsorted(lc, rc, "right")
            if gone.any():
                yield self.rows(None, r.filter(pa.array(gone)))

    def __call__(self, a: Side, b: Side, task: Task) -> Iterator[pa.Table]:
        if task.hot is not None:
            yield from self.grid(a, b, task)
            return
        keep = self.how in ("left", "full", "anti"), self.how in ("right", "full")
        lone: tuple[list, list] = ([], [])
        streams = [self.keyed(side.stream(task.lo, task.hi, below=task.below), lone[i], keep[i]) for i, side in enumerate((a, b))]
        if self.how in TWIN:  # whether there is a partner is all that counts, so a group of the right is one row
            streams[1] = collapsed(streams[1])
        l, r = map(Cursor, streams)  # noqa: E741

        def hot(code) -> Iterator:
            for block in _blocks(a.stream(code, code, True), self.group_rows):
                for piece in b.stream(code, code, True):
                    yield block, piece

        for left, right in aligned(l, r, self.group_rows, hot):
            yield from self.pairs(left, right)
            for i in (0, 1):
                while lone[i]:
                    t = lone[i].pop()
                    yield self.rows(t, None) if i == 0 else self.rows(None, t)
        for i in (0, 1):
            for t in lone[i]:
                yield self.rows(t, None) if i == 0 else self.rows(None, t)

    def grid(self, a: Side, b: Side, task: Task) -> Iterator[pa.Table]:
        """The rows of one code in one segment of either side."""
        parts = lambda side, only=None: side.stream(task.hot, task.hot, True, only)
        one = next(parts(a), None), next(parts(b), None)
        met = one[0] is not None and one[1] is not None and not _null_keys(one[0][1].slice(0, 1), self.on)[0]
        if met and self.how not in ("semi", "anti"):
            for block in _blocks(parts(a, [task.left]), self.group_rows):
                for piece in parts(b, [task.right]):
                    yield from self.pairs(block, piece)
            return
        if task.first[0] and (self.how in ("left", "full", "anti") if not met else self.how == "semi"):
            for _, table in parts(a, [task.left]):
                yield self.rows(table, None)
        if task.first[1] and not met and self.how in ("right", "full"):
            for _, table in parts(b, [task.right]):
                yield self.rows(None, table)


def _blocks(pieces: Iterator, rows: int) -> Iterator:
    """The pieces gathered to blocks of about ``rows`` rows."""
    got, n = [], 0
    for code, table in pieces:
        got.append((code, table))
        n += len(code)
        if n >= rows:
            yield np.concatenate([c for c, _ in got]), pa.concat_tables([t for _, t in got]).combine_chunks()
            got, n = [], 0
    if got:
        yield np.concatenate([c for c, _ in got]), pa.concat_tables([t for _, t in got]).combine_chunks()


def _both_near(left: PositionedRelation, right: PositionedRelation, keys: tuple[SortKey, SortKey], k: tuple[int, int], ell: tuple[int, int]) -> tuple[Side, Side] | None:
    try:
        return prepare_both(left, right, keys, k, ell)
    except NearSortFailed:
        return None


def near_join(left: PositionedRelation, right: PositionedRelation, on: list[str], k: tuple[int, int], ell: tuple[int, int], how: str = "inner", group_rows: int = GROUP_ROWS) -> DataFrame:
    """Equi-join on columns of the same names and types; common columns come once.  The output is in key order.

    Memory of a task: both windows and slices, a few batches, and of the smaller one of two key groups up to
    ``group_rows`` rows; of a greater group blocks of that size are held, and the other side's group is read again for
    each.  If either input isn't near, Spark joins them.
    """
    if how not in JOINS:
        raise ValueError(how)
    if any(left.df.schema[c].dataType != right.df.schema[c].dataType for c in on):
        raise ValueError("the keys differ in type: cast them")
    own, rest = left.columns, [c for c in right.columns if c not in on]
    sides = _both_near(left, right, (SortKey.of(*on), SortKey.of(*on)), k, ell)
    lone = how in TWIN
    fields = [left.df.schema[c] for c in own] + ([] if lone else [right.df.schema[c] for c in rest])
    schema = T.StructType([T.StructField(f.name, f.dataType) for f in fields])
    if sides is None:
        return left.df.drop(POS).join(right.df.drop(POS), on, TWIN.get(how, how)).select(*schema.names)
    return run_tasks(left.df.sparkSession, *sides, tasks_of(*sides, split_hot=True), schema, _Join(how, on, own, rest, schema, group_rows))


TIMES = {
    "intersect": lambda a, b: ((a > 0) & (b > 0)).astype(np.int64),
    "intersect_all": np.minimum,
    "except": lambda a, b: ((a > 0) & (b == 0)).astype(np.int64),
    "except_all": lambda a, b: np.maximum(0, a - b),
    "union": lambda a, b: np.ones(len(a), np.int64),
    "union_all": lambda a, b: a + b,
}


class _SetOperation:
    def __init__(self, operation: str, own: list[str], schema: T.StructType) -> None:
        self.operation, self.own, self.schema = operation, own, schema

    def __call__(self, a: Side, b: Side, task: Task) -> Iterator[pa.Table]:
        l, r = (Cursor(collapsed(side.stream(task.lo, task.hi, below=task.below))) for side in (a, b))  # noqa: E741
        target = arrow_schema(self.schema, self.own)
        for pair in aligned(l, r, 1 << 30, lambda code: iter(())):
            got = [(c, t, i) for i, p in enumerate(pair) if p is not None for c, t in [p]]
            if not got:
                continue
            codes = np.concatenate([c for c, _, _ in got])
            table = pa.concat_tables([t.select(self.own).cast(target) for _, t, _ in got])
            n = np.concatenate([t.column("__n").to_numpy() for _, t, _ in got])
            side = np.repeat([i for _, _, i in got], [len(c) for c, _, _ in got])
            order = np.argsort(codes, kind="stable")
            codes, n, side = codes[order], n[order], side[order]
            heads = np.flatnonzero(np.r_[True, codes[1:] != codes[:-1]])
            counts = np.add.reduceat(np.stack([n * (side == 0), n * (side == 1)]), heads, axis=1)
            times, rows = TIMES[self.operation](counts[0], counts[1]), order[heads]
            for at in range(0, len(rows), 1 << 12):
                reps = times[at : at + (1 << 12)]
                if reps.sum() > 1 << 18:  # a row that stands very often comes in blocks
                    for i, m in zip(rows[at : at + (1 << 12)].tolist(), reps.tolist(), strict=True):
                        for z in range(0, m, 1 << 16):
                            yield table.take(pa.array([i] * min(1 << 16, m - z)))
                else:
                    yield table.take(pa.array(np.repeat(rows[at : at + (1 << 12)], reps)))


def near_set(left: PositionedRelation, right: PositionedRelation, operation: str, k: tuple[int, int], ell: tuple[int, int], sorted_output: bool = True) -> DataFrame:
    """intersect, except or union, or one of these with '_all', over the whole schema, in order; nulls are equal.

    A task merges the two streams of a range, each row once with a count; memory is that of two windows, whatever the
    counts.  union_all without ``sorted_output`` reads each input once, in no order.  If either input isn't near, Spark's
    own operators run.
    """
    if left.columns != right.columns:
        raise ValueError("set operations need the same columns")
    a, b = left.df.select(*left.columns), right.df.select(*left.columns)
    if operation == "union_all" and not sorted_output:
        return a.unionByName(b)
    if operation not in TIMES:
        raise ValueError(operation)
    same = [f.dataType for f in a.schema] == [f.dataType for f in b.schema]
    sides = _both_near(left, right, (SortKey.all(left.df), SortKey.all(right.df)), k, ell) if same else None
    if sides is None:
        return baselines.hash_set(a, b, operation)
    schema = T.StructType([T.StructField(f.name, f.dataType) for f in a.schema.fields])
    return run_tasks(left.df.sparkSession, *sides, tasks_of(*sides, split_hot=False), schema, _SetOperation(operation, left.columns, schema))
