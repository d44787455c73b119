"""Merging two stored, nearly sorted relations: each is read twice, in its own segments, and no kept row is shuffled.

Pass one runs on both sides.  Its cuts give the borders of key ranges; a task for each range reads, on either side, the
segments that reach into it, replays their windows with their slices of the withheld rows, and so has two streams in key
order, which it merges batch by batch.  What crosses the network is the withheld rows.  A key that fills whole segments
is seen from equal cuts; it gets a grid of tasks of its own, one for each pair of segments that hold it.
"""

from __future__ import annotations

from bisect import bisect_left, bisect_right
from collections.abc import Callable, Iterator
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from nearorder.functions.keys import SortKey
from nearorder.operators.exchange import exchanged
from nearorder.operators.sorter import Plan, SecondPass, SortReport, _dealt, _key_codes, block_rows, blocks, plan_near_sort, small, withheld_rows
from nearorder.sources.layout import Layout, stored
from nearorder.sources.positioned import POS, PositionedRelation

Piece = tuple[np.ndarray, pa.Table]


@dataclass
class Side:
    """One input, after pass one: what a task needs to read its rows in key order."""

    layout: Layout
    key: SortKey
    k: int
    ell: int
    columns: list[str]
    segs: list[int]
    sizes: list[int]
    cuts: list  # the key codes at which one segment's range ends and the next one's begins
    slices: object
    report: SortReport

    def span(self, i: int) -> tuple:
        """The codes between which segment i's rows lie, ends included; None is open."""
        return (self.cuts[i - 1] if i else None), (self.cuts[i] if i < len(self.cuts) else None)

    def holding(self, lo, hi, closed: bool) -> list[int]:
        """The segments that may hold codes over ``lo`` (or equal to it, if closed) and up to ``hi``."""
        out = []
        for i in range(len(self.segs)):
            a, z = self.span(i)
            if (lo is None or z is None or z > lo or (closed and z == lo)) and (hi is None or a is None or a <= hi):
                out.append(i)
        return out

    def stream(self, lo, hi, closed: bool = False, only: list[int] | None = None, below: bool = False) -> Iterator[Piece]:
        """(codes, rows) in key order: codes over ``lo`` (from it on, if closed) up to ``hi`` (under it, with ``below``)."""
        for i in self.holding(lo, hi, closed) if only is None else only:
            seg = self.segs[i]
            state = SecondPass(self.slices.of(seg), seg, self.key, self.k, self.ell)
            for b in self._batches(state, seg, seg + self.sizes[i]):
                code = _key_codes(b, self.key)
                start = 0 if lo is None else _count(code, lo, closed)
                stop = len(code) if hi is None else _count(code, hi, below)
                if stop > start:
                    yield code[start:stop], pa.Table.from_batches([b.slice(start, stop - start)]).select([*self.columns, POS])
                if hi is not None and len(code) and code[-1] > hi:
                    break

    def _batches(self, state: SecondPass, lo: int, hi: int) -> Iterator[pa.RecordBatch]:
        for _, table in blocks(self.layout.read(lo, hi, self.columns), True, block_rows(self.k, self.ell)):
            yield from state.feed(table)
        yield from state.close()


def prepare(relation: PositionedRelation, key: SortKey, k: int, ell: int) -> Side:
    """Pass one, and the withheld rows where a task finds them."""
    relation = stored(relation)
    plan: Plan = plan_near_sort(relation, key, k, ell)
    rows = withheld_rows(relation, plan)
    slices = _dealt(key, plan, rows.toArrow() if rows is not None else None) if small(rows, plan) else exchanged(relation, key, plan, rows)
    targets, size = plan.cored or plan.segs[:1], dict(zip(plan.segs, plan.sizes, strict=True))
    return Side(relation.layout, key, k, ell, relation.columns, targets, [size[s] for s in targets], [c for c, _ in plan.cuts], slices, plan.report)


def prepare_both(left: PositionedRelation, right: PositionedRelation, keys: tuple[SortKey, SortKey], k: tuple[int, int], ell: tuple[int, int]) -> tuple[Side, Side]:
    """Both first passes at once."""
    with ThreadPoolExecutor(2) as pool:
        jobs = [pool.submit(prepare, r, key, a, b) for r, key, a, b in zip((left, right), keys, k, ell, strict=True)]
        return jobs[0].result(), jobs[1].result()


@dataclass(frozen=True)
class Task:
    """Codes over ``lo`` up to ``hi`` (under it, with ``below``); or the one code ``hot``, of a segment of either side."""

    lo: object = None
    hi: object = None
    below: bool = False
    hot: object = None
    left: int = -1
    right: int = -1
    #: Of the tasks of a hot code, whether this one answers for the left (right) segment's rows if the other side has none.
    first: tuple[bool, bool] = (True, True)


def tasks_of(a: Side, b: Side, split_hot: bool) -> list[Task]:
    """Ranges between the cuts of the side with more segments, and grids for codes that fill segments."""
    repeated = {c for side in (a, b) for c, d in zip(side.cuts, side.cuts[1:], strict=False) if c == d} if split_hot else set()
    marks = sorted({*max(a.cuts, b.cuts, key=len), *repeated})
    out, lo = [], None
    for c in marks:
        if c in repeated:
            out.append(Task(lo, c, True))
            ls, rs = (side.holding(c, c, True) for side in (a, b))
            out += [Task(hot=c, left=i, right=j, first=(j == rs[0], i == ls[0])) for i in ls for j in rs]
        else:
            out.append(Task(lo, c))
        lo = c
    return [*out, Task(lo, None)]


def run_tasks(spark: SparkSession, a: Side, b: Side, tasks: list[Task], schema: T.StructType, merge: Callable[[Side, Side, Task], Iterator[pa.Table]]) -> DataFrame:
    """A task for each entry; partitions follow the keys' order."""
    shared = spark.sparkContext.broadcast((a, b, tasks))  # lines for segments and row groups, and the bounded slices
    names = schema.names

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        a, b, tasks = shared.value
        for batch in batches:
            for i in batch.column(0).to_pylist():
                for table in merge(a, b, tasks[i]):
                    if table.num_rows:
                        yield from table.select(names).combine_chunks().to_batches(max_chunksize=1 << 14)

    lines = spark.createDataFrame([(i,) for i in range(len(tasks))], "i int")
    return lines.repartitionById(len(tasks), F.col("i")).mapInArrow(run, schema)


class Cursor:
    """A stream of pieces with a buffer: rows up to a code are taken from the front."""

    def __init__(self, pieces: Iterator[Piece]) -> None:
        self.pieces, self.parts, self.done = pieces, [], False

    def fill(self) -> None:
        got = next(self.pieces, None)
        if got is None:
            self.done = True
        elif len(got[0]):
            self.parts.append(got)

    @property
    def rows(self) -> int:
        return sum(len(c) for c, _ in self.parts)

    @property
    def last(self):
        return self.parts[-1][0][-1] if self.parts else None

    @property
    def head(self):
        return self.parts[0][0][0] if self.parts else None

    def whole(self, code) -> bool:
        """Whether no further row can have a code up to this one."""
        return self.done or (bool(self.parts) and self.last > code)

    def take(self, code, strict: bool) -> Piece | None:
        """The rows under ``code`` (up to it, unless strict; all, if None)."""
        out, rest = [], []
        for c, t in self.parts:
            n = len(c) if code is None else _count(c, code, strict)
            if n:
                out.append((c[:n], t.slice(0, n)))
            if n < len(c):
                rest.append((c[n:], t.slice(n)))
        self.parts = rest
        if not out:
            return None
        return np.concatenate([c for c, _ in out]), pa.concat_tables([t for _, t in out]).combine_chunks()


def _count(codes: np.ndarray, code, strict: bool) -> int:
    """How many of the ordered codes lie under ``code`` (or are equal to it, unless strict)."""
    if codes.dtype != object:
        return int(np.searchsorted(codes, code, "left" if strict else "right"))
    return (bisect_left if strict else bisect_right)(codes, code)  # numpy would cut trailing zero bytes


def aligned(a: Cursor, b: Cursor, group_rows: int, hot: Callable[[object], Iterator]) -> Iterator:
    """Pairs of pieces (left, right) in order of the keys; each pair of rows with equal codes meets in exactly one of them.

    A key's rows are in one pair, but for these: rows that only one side has come as they are read; if one side's group
    is there as a whole, the other's rows meet it as they are read; a group that outgrows ``group_rows`` on both sides is
    handed to ``hot``, which reads it anew, and passed over.  (None, None) is given while a side reads on.
    """
    while True:
        for c in (a, b):
            if not c.parts and not c.done:
                c.fill()
        if any(not c.parts and not c.done for c in (a, b)):
            yield None, None
            continue
        if not a.parts and not b.parts:
            return
        ends = [c.last for c in (a, b) if not c.done]
        safe = min(ends) if ends else None
        left, right = (c.take(safe, True) for c in (a, b))
        if left is not None or right is not None:
            yield left, right
            continue
        mine = [c for c in (a, b) if c.parts and c.head == safe]
        if len(mine) == 1:
            got = mine[0].take(safe, False)
            yield (got, None) if mine[0] is a else (None, got)
            continue
        full = [c for c in (a, b) if c.whole(safe)]
        if full:
            held, other = full[0].take(safe, False), b if full[0] is a else a
            while not (other.done and not other.parts):
                got = other.take(safe, False)
                if got is not None:
                    yield (held, got) if other is b else (got, held)
                if other.parts or other.done:
                    break
                other.fill()
        elif min(a.rows, b.rows) > group_rows:
            yield from hot(safe)
            for c in (a, b):
                while not c.parts or c.head == safe:
                    c.take(safe, False)
                    if c.parts or c.done:
                        break
                    c.fill()
        else:
            min(a, b, key=lambda c: c.rows).fill()


def collapsed(pieces: Iterator[Piece]) -> Iterator[Piece]:
    """Each code once, with its first row and, as a last column __n, how often it stands."""
    held: Piece | None = None
    for code, table in pieces:
        if not len(code):
            yield code, table
            continue
        heads = np.flatnonzero(np.r_[True, code[1:] != code[:-1]])
        n = np.diff(np.r_[heads, len(code)])
        code, table = code[heads], table.take(pa.array(heads))
        if held is not None:
            if held[0][-1] == code[0]:
                n[0] += held[1].column("__n")[0].as_py()
            else:
                yield held
        table = table.append_column("__n", pa.array(n, pa.int64()))
        if len(code) > 1:
            yield code[:-1], table.slice(0, len(code) - 1)
        held = code[-1:], table.slice(len(code) - 1)
    if held is not None:
        yield held
