"""Near-sort over segments: kept rows never leave their task; only late and overlapping rows cross the network.

Pass one reads keys and positions only.  In each segment a look-ahead window (window_pass) lets rows out in order and
sets late ones aside.  What a task hands on are the late rows, the first and last ``k + ell`` rows that the window lets
out, and the range of the rest, the core.  The driver sees two lines for each segment, and checks that the cores follow
each other.  With ``withhold='edges'`` all first and last rows are withheld; with ``'overlap'`` a cut is chosen between
each two cores so that as few of them as possible lie on the wrong side, and only those are withheld.

The withheld rows are fetched with their payload, put in order, and dealt to the segments into whose range they fall.
Pass two reads whole rows, leaves out the withheld ones, replays the window and interleaves the segment's slice.  The
result is lazy and in order within partitions; ``__rank`` is the global place.

Withheld rows up to ``MAX_WITHHELD`` and ``MAX_WITHHELD_BYTES`` are ordered on the driver and broadcast.  Beyond it they are
exchanged (exchange.py): random splitters cut them into ranges, a task orders each, and segments read their slices from
the shared folder.  If a window fails, the fall-back is Spark's full sort.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass
from typing import NamedTuple

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from nearorder.functions.keys import FIXED, FLOATS, SortKey, codes
from nearorder.operators.window_pass import ChunkedWindow, NearSortFailed
from nearorder.sources.positioned import POS, PositionedRelation, durable

RANK = "__rank"
MAX_WITHHELD = 1_000_000
MAX_WITHHELD_BYTES = 256 << 20


@dataclass
class SortReport:
    """What a sort did: segments, rows, late rows, withheld rows, the largest window, and which way was taken."""

    segments: int = 0
    rows: int = 0
    late: int = 0
    withheld: int = 0
    peak: int = 0
    failed_at: int | None = None
    engine: str = "near"


def _segments(batches: Iterator[pa.RecordBatch], gaps: bool) -> Iterator[tuple[bool, pa.RecordBatch]]:
    """(starts a new segment, batch), cut where positions jump."""
    after = None
    for b in batches:
        if not b.num_rows:
            continue
        pos = b.column(b.schema.get_field_index(POS)).to_numpy()
        jumps = np.flatnonzero(np.diff(pos) != 1) + 1 if gaps else np.zeros(0, np.int64)
        cuts = [0, *jumps.tolist(), b.num_rows]
        for a, z in zip(cuts, cuts[1:], strict=False):
            fresh = after is None or (gaps and pos[a] != after)
            yield fresh, b.slice(a, z - a)
            after = pos[z - 1] + 1


def block_rows(k: int, ell: int) -> int:
    """How many positions a block spans."""
    return max(2048, min(k + ell + 1, 1 << 16))


def blocks(batches: Iterator[pa.RecordBatch], gaps: bool, size: int) -> Iterator[tuple[bool, pa.Table]]:
    """(starts a new segment, block), cut by the distance from the segment's first position alone.

    Windows take in blocks, and what is late depends on them; so both passes must see the same, however the rows arrive.
    """
    held: list[pa.RecordBatch] = []
    start = number = None
    new = False
    for fresh, b in _segments(batches, gaps):
        pos = b.column(b.schema.get_field_index(POS)).to_numpy()
        if fresh:
            if held:
                yield new, pa.Table.from_batches(held).combine_chunks()
            held, start, new = [], pos[0], True
        ids = (pos - start) // size
        cuts = [0, *(np.flatnonzero(np.diff(ids)) + 1).tolist(), len(ids)]
        for a, z in zip(cuts, cuts[1:], strict=False):
            if held and ids[a] != number:
                yield new, pa.Table.from_batches(held).combine_chunks()
                held, new = [], False
            number = ids[a]
            held.append(b.slice(a, z - a))
    if held:
        yield new, pa.Table.from_batches(held).combine_chunks()


def _key_codes(b: pa.RecordBatch | pa.Table, key: SortKey) -> np.ndarray:
    arrays = [b.column(b.schema.get_field_index(n)) for n in key.names]
    arrays = [a.combine_chunks() if isinstance(a, pa.ChunkedArray) else a for a in arrays]
    return codes(arrays, [up for _, up in key.columns])


def _summary_schema(df: DataFrame, key: SortKey) -> T.StructType:
    fixed = [T.StructField("kind", T.StringType()), T.StructField("seg", T.LongType()), T.StructField("pos", T.LongType()), T.StructField("n", T.LongType()), T.StructField("peak", T.LongType())]
    return T.StructType([*fixed, T.StructField("code", T.LongType() if _numeric(df, key) else T.BinaryType())])


def _numeric(df: DataFrame, key: SortKey) -> bool:
    """Whether codes are longs (see keys.codes)."""
    return len(key.columns) == 1 and isinstance(df.schema[key.names[0]].dataType, (*FIXED, *FLOATS))


def _lines(kind: str, seg: int, rows: pa.Table, key: SortKey, n: int = 0, peak: int = 0) -> pa.RecordBatch:
    size, code = rows.num_rows, _key_codes(rows, key)
    cols = [pa.array([kind] * size), pa.array([seg] * size, pa.int64()), rows.column(POS).combine_chunks().cast(pa.int64()), pa.array([n] * size, pa.int64()), pa.array([peak] * size, pa.int64())]
    return pa.RecordBatch.from_arrays([*cols, pa.array(code, pa.binary() if code.dtype == object else pa.int64())], ["kind", "seg", "pos", "n", "peak", "code"])


def first_pass(relation: PositionedRelation, key: SortKey, k: int, ell: int, strict: bool = True) -> DataFrame:
    """One line for the first and last kept row of each segment, one for each withheld row, one for a failure."""
    df = relation.df.select(*key.names, POS)
    schema, gaps = _summary_schema(df, key), relation.gaps_split

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        state = None

        def close() -> Iterator[pa.RecordBatch]:
            if state is not None:
                yield from state.close()

        for fresh, b in blocks(batches, gaps, block_rows(k, ell)):
            if fresh:
                yield from close()
                state = _FirstPass(b, key, k, ell, strict)
            yield from state.feed(b)
        yield from close()

    return df.mapInArrow(run, schema)


class _FirstPass:
    """Pass one over a segment.  Of the kept rows it holds the window, and the first and last ``k + ell``."""

    def __init__(self, b: pa.Table, key: SortKey, k: int, ell: int, strict: bool) -> None:
        self.seg = b.column(POS)[0].as_py()
        self.key, self.edge, self.window = key, k + ell, ChunkedWindow(k, ell, strict)
        self.held = self.head = self.tail = self.first = self.last = None
        self.n = self.late = 0
        self.failed = False

    def feed(self, table: pa.Table) -> Iterator[pa.RecordBatch]:
        if self.failed:
            return
        pool = table if self.held is None else pa.concat_tables([self.held, table])
        try:
            out, late = self.window.feed(_key_codes(table, self.key), int(table.column(POS)[0].as_py()))
        except NearSortFailed as e:
            self.failed = True
            yield _lines("failed", self.seg, table.slice(0, 1), self.key, n=e.late)
            return
        if len(late):
            self.late += len(late)
            yield _lines("late", self.seg, pool.take(late), self.key)
        self.held = pool.take(self.window.kept_index).combine_chunks()
        self._emit(pool.take(out))

    def _emit(self, rows: pa.Table) -> None:
        """Take note of the rows that are let out: edges are held, of the core only the ends."""
        self.n += rows.num_rows
        if (self.head is None or self.head.num_rows < self.edge):
            room = self.edge - (self.head.num_rows if self.head is not None else 0)
            part, rows = rows.slice(0, room), rows.slice(room)
            self.head = part if self.head is None else pa.concat_tables([self.head, part])
        if not rows.num_rows:
            return
        rows = rows if self.tail is None else pa.concat_tables([self.tail, rows])
        inner = rows.slice(0, max(0, rows.num_rows - self.edge))
        self.tail = rows.slice(inner.num_rows)
        if inner.num_rows:
            self.first = self.first if self.first is not None else inner.slice(0, 1)
            self.last = inner.slice(inner.num_rows - 1)

    def close(self) -> Iterator[pa.RecordBatch]:
        if self.failed:
            return
        if self.held is not None:
            self._emit(self.held)
        for kind, rows in (("head", self.head), ("tail", self.tail)):
            if rows is not None and rows.num_rows:
                yield _lines(kind, self.seg, rows, self.key)
        n = self.n + self.late
        if self.first is not None:
            yield _lines("first", self.seg, self.first, self.key, n, self.window.peak)
            yield _lines("last", self.seg, self.last, self.key, n, self.window.peak)
        elif self.head is not None and self.head.num_rows:  # too short for a core
            yield _lines("bare", self.seg, self.head.slice(0, 1), self.key, n, self.window.peak)


@dataclass
class Plan:
    """The driver's view: segments in position order with their sizes; those with a core, and the cuts between them, as
    (code, position): segment i of these holds what lies over cut i - 1 and up to cut i."""

    segs: list[int]
    sizes: list[int]
    cored: list[int]
    cuts: list[tuple]
    withheld: DataFrame
    report: SortReport


def plan_near_sort(relation: PositionedRelation, key: SortKey, k: int, ell: int, withhold: str = "overlap", strict: bool = True) -> Plan:
    """Pass one and the checks.  Raises NearSortFailed if a window overflowed or the cores don't follow each other."""
    lines = durable(first_pass(relation, key, k, ell, strict))
    at_once = lines.count() <= MAX_WITHHELD
    # edges come to the driver only if they are few; the marks are two lines for each segment
    table = lines.toArrow() if at_once else None
    ends_of = F.col("kind").isin("first", "last", "bare", "failed")
    marks = [Mark(*r) for r in (zip(*(table.column(c).to_pylist() for c in Mark._fields), strict=True) if at_once else lines.filter(ends_of).select(*Mark._fields).collect()) if r[0] not in ("head", "tail", "late")]
    if failed := sorted(m for m in marks if m.kind == "failed"):
        raise NearSortFailed(failed[0].pos, failed[0].n)
    segs, size = sorted({m.seg for m in marks}), {m.seg: m.n for m in marks}
    ends = {kind: {m.seg: (_plain(m.code), m.pos) for m in marks if m.kind == kind} for kind in ("first", "last")}
    cored = sorted(ends["first"])
    if any(ends["last"][a] > ends["first"][b] for a, b in zip(cored, cored[1:], strict=False)):
        raise NearSortFailed(cored[0], 0)
    report = SortReport(len(segs), sum(size.values()), 0, 0, max((m.peak for m in marks), default=0))
    if at_once:
        cuts, out = _cuts_at_once(table, cored, ends, withhold)
        report.late, report.withheld = pc.sum(pc.equal(table.column("kind"), "late")).as_py() or 0, out.num_rows
        out = lines.sparkSession.createDataFrame(out) if out.num_rows else lines.filter("false").select("pos", "code")
    else:
        cuts, out = _cuts(lines, cored, ends, withhold)
        report.late, report.withheld = lines.filter("kind = 'late'").count(), out.count()
    return Plan(segs, [size[s] for s in segs], cored, cuts, out, report)


class Mark(NamedTuple):
    kind: str
    seg: int
    pos: int
    n: int
    peak: int
    code: object


def _cuts_at_once(lines: pa.Table, cored: list[int], ends: dict, withhold: str) -> tuple[list[tuple], pa.Table]:
    """What ``_cuts`` does, on the driver."""
    kind, seg = np.array(lines.column("kind").to_pylist(), object), lines.column("seg").to_numpy()
    pos, code = lines.column("pos").to_numpy(), lines.column("code").to_numpy(zero_copy_only=False) if len(lines) else np.zeros(0, np.int64)
    edge, gone, cuts = (kind == "head") | (kind == "tail"), kind == "late", []
    gone = gone | (edge & ~np.isin(seg, cored))
    order = np.argsort(seg, kind="stable")
    low, high = np.searchsorted(seg[order], cored, "left"), np.searchsorted(seg[order], cored, "right")
    rows = {s: order[a:z] for s, a, z in zip(cored, low.tolist(), high.tolist(), strict=True)}
    for a, b in zip(cored, cored[1:], strict=False):
        tails, heads = rows[a][kind[rows[a]] == "tail"], rows[b][kind[rows[b]] == "head"]
        if withhold == "edges":
            cuts.append(ends["last"][a])
            gone[tails] = gone[heads] = True
            continue
        both = np.concatenate([tails, heads])
        both = both[order_of(code[both], pos[both])]
        is_tail = kind[both] == "tail"
        cost = np.cumsum(~is_tail) + is_tail.sum() - np.cumsum(is_tail)
        inside = [i for i, r in enumerate(both.tolist()) if ends["last"][a] <= (_plain(code[r]), pos[r]) < ends["first"][b]] if isinstance(ends["last"][a][0], bytes) else np.flatnonzero(_inside(code[both], pos[both], ends["last"][a], ends["first"][b]))
        cut = ends["last"][a]
        if len(inside):
            best = both[inside[int(cost[inside].argmin())]]
            cut = (code[best] if isinstance(code[best], bytes) else int(code[best])), int(pos[best])
        cuts.append(cut)
        upto = _upper(code[both], pos[both], cut)
        gone[both[upto:][is_tail[upto:]]] = True
        gone[both[:upto][~is_tail[:upto]]] = True
    return cuts, lines.filter(pa.array(gone.astype(bool))).select(["pos", "code"])


def _inside(code: np.ndarray, pos: np.ndarray, low: tuple, high: tuple) -> np.ndarray:
    return ((code > low[0]) | ((code == low[0]) & (pos >= low[1]))) & ((code < high[0]) | ((code == high[0]) & (pos < high[1])))


def _plain(code):
    return bytes(code) if isinstance(code, bytearray) else code


def _cuts(lines: DataFrame, cored: list[int], ends: dict, withhold: str) -> tuple[list[tuple], DataFrame]:
    """The cut after each cored segment but the last, and the positions to withhold."""
    spark = lines.sparkSession
    late = lines.filter("kind = 'late'").select("pos", "code")
    bare = lines.filter(F.col("kind").isin("head", "tail")).join(F.broadcast(spark.createDataFrame([(c,) for c in cored], "seg long")), "seg", "left_anti").select("pos", "code")
    if not cored:  # a file too short for any core: the first segment takes all that is withheld
        return [], late.unionAll(bare)
    code_type = lines.schema["code"].dataType.simpleString()
    rows = [(k, a, b, *ends["last"][a], *ends["first"][b]) for k, (a, b) in enumerate(zip(cored, cored[1:], strict=False))]
    border = F.broadcast(spark.createDataFrame(rows, f"border int, left long, right long, hi_code {code_type}, hi_pos long, lo_code {code_type}, lo_pos long"))  # a row for each segment
    edge = lines.filter(F.col("kind").isin("head", "tail")).join(border, ((F.col("kind") == "tail") & (F.col("seg") == F.col("left"))) | ((F.col("kind") == "head") & (F.col("seg") == F.col("right"))))
    me, hi, lo = (F.struct(F.col(c).alias("code"), F.col(p).alias("pos")) for c, p in (("code", "pos"), ("hi_code", "hi_pos"), ("lo_code", "lo_pos")))
    edge = edge.select("border", "kind", me.alias("me"), hi.alias("hi"), lo.alias("lo"))
    if withhold == "edges":
        return [ends["last"][s] for s in cored[:-1]], late.unionAll(bare).unionAll(edge.select("me.pos", "me.code"))
    edge = durable(edge)
    # cost of a cut: first rows of the right segment up to it, and last rows of the left one over it
    up_to = Window.partitionBy("border").orderBy("me")
    whole = Window.partitionBy("border")
    tail = (F.col("kind") == "tail").cast("int")
    priced = edge.withColumn("cost", F.sum(1 - tail).over(up_to) + F.sum(tail).over(whole) - F.sum(tail).over(up_to))
    best = priced.filter("me >= hi and me < lo").groupBy("border").agg(F.min(F.struct("cost", "me"))["me"].alias("cut"))
    chosen = border.join(best, "border", "left").select("border", F.coalesce("cut", hi).alias("cut"))
    wrong = edge.join(F.broadcast(chosen), "border").filter(((F.col("kind") == "tail") & (F.col("me") > F.col("cut"))) | ((F.col("kind") == "head") & (F.col("me") <= F.col("cut"))))
    cuts = [(_plain(r.cut.code), r.cut.pos) for r in chosen.orderBy("border").collect()]
    return cuts, late.unionAll(bare).unionAll(wrong.select("me.pos", "me.code"))


def _not_in(values: np.ndarray, sorted_skip: np.ndarray) -> np.ndarray:
    if not len(sorted_skip):
        return np.ones(len(values), bool)
    at = np.minimum(np.searchsorted(sorted_skip, values), len(sorted_skip) - 1)
    return sorted_skip[at] != values


@dataclass
class _Slice:
    """Withheld rows, in order, and for each segment which of them it takes, where its ranks begin, and whom it skips."""

    rows: pa.Table
    codes: np.ndarray
    take: dict[int, tuple[int, int]]
    base: dict[int, int]
    skip: np.ndarray

    def of(self, seg: int) -> _Slice:
        return self


def near_sort(relation: PositionedRelation, key: SortKey, k: int, ell: int, on_fail: str = "spark", withhold: str = "overlap", strict: bool = True, exchange: str = "auto", capacity: str = "total") -> tuple[DataFrame, SortReport]:
    """(rows in order, report).  The DataFrame is ordered within partitions and by ``__rank`` over all.

    ``exchange``: 'auto' broadcasts the withheld rows if they are few, 'files' never does.  ``capacity``: k and ell bound
    the whole input's disorder ('total'), or are meant for the whole but spread evenly, so that each segment gets its share
    of k ('per_segment'); the checks find out if that was wrong.
    """
    try:
        if capacity == "per_segment":
            k = max(1, -(-k // max(1, relation.df.rdd.getNumPartitions())))
        plan = plan_near_sort(relation, key, k, ell, withhold, strict)
    except NearSortFailed as e:
        if on_fail == "raise":
            raise
        return full_sort(relation, key), SortReport(engine="spark", failed_at=e.position, late=e.late)
    rows = withheld_rows(relation, plan)
    if exchange == "auto" and small(rows, plan):
        slices = _dealt(key, plan, rows.toArrow() if rows is not None else None)
    else:
        from nearorder.operators.exchange import exchanged

        slices = exchanged(relation, key, plan, rows)
    return _second_pass(relation, key, k, ell, slices), plan.report


def withheld_rows(relation: PositionedRelation, plan: Plan) -> DataFrame | None:
    """The withheld rows with their payload; of a stored relation only the row groups that hold some are read."""
    if not plan.report.withheld:
        return None
    if relation.layout is not None:
        return durable(relation.layout.fetch(relation.df.sparkSession, plan.withheld, relation.df.columns)[0].select(*relation.df.columns))
    places = plan.withheld.select(F.col("pos").alias(POS))
    places = F.broadcast(places) if plan.report.withheld <= MAX_WITHHELD else places
    return durable(relation.df.join(places, POS, "left_semi").select(*relation.df.columns))


def small(rows: DataFrame | None, plan: Plan) -> bool:
    """Whether withheld rows may be broadcast, by their number and by their size."""
    if rows is None:
        return True
    return plan.report.withheld <= MAX_WITHHELD and (rows.agg(F.sum(F.length(F.to_json(F.struct(*rows.columns))))).first()[0] or 0) <= MAX_WITHHELD_BYTES


def full_sort(relation: PositionedRelation, key: SortKey) -> DataFrame:
    """The conventional way: range exchange and sort of all rows; ranks from counts by partition."""
    rows = relation.df.orderBy(*key.order(), F.col(POS).asc())
    return ranked(rows)


def ranked(rows: DataFrame) -> DataFrame:
    """``rows``, in order within and across partitions, with ``__rank``; no single-task window."""
    got = durable(rows).withColumn("__part", F.spark_partition_id())
    sizes = {r[0]: r[1] for r in got.groupBy("__part").count().collect()}
    base, total = [], 0
    for p in sorted(sizes):
        base.append((p, total))
        total += sizes[p]
    where = F.broadcast(got.sparkSession.createDataFrame(base or [(0, 0)], "__part int, __base long"))
    at = F.monotonically_increasing_id().bitwiseAND((1 << 33) - 1)
    return got.withColumn("__at", at).join(where, "__part").select(*rows.columns, (F.col("__at") + F.col("__base")).alias(RANK))


def _upper(code: np.ndarray, pos: np.ndarray, cut: tuple) -> int:
    """How many of the rows, in order, lie at or below the cut."""
    low, high = 0, len(code)
    while low < high:
        mid = (low + high) // 2
        if (code[mid], pos[mid]) <= cut:
            low = mid + 1
        else:
            high = mid
    return low


def order_of(code: np.ndarray, pos: np.ndarray) -> np.ndarray:
    """The order by code, then position."""
    by_pos = np.argsort(pos, kind="stable")
    return by_pos[np.argsort(code[by_pos], kind="stable")]


def _dealt(key: SortKey, plan: Plan, rows: pa.Table | None) -> _Slice:
    """Each withheld row goes to the segment between whose cuts it lies."""
    skip = np.sort(rows.column(POS).to_numpy()) if rows is not None else np.zeros(0, np.int64)
    code, pos = np.zeros(0, np.int64), np.zeros(0, np.int64)
    if rows is not None:
        code, pos = _key_codes(rows, key), rows.column(POS).to_numpy()
        order = order_of(code, pos)
        rows, code, pos = rows.take(order), code[order], pos[order]
    places = [0, *(_upper(code, pos, c) for c in plan.cuts), len(code)]
    targets = plan.cored or plan.segs[:1]
    take = {s: (a, z) for s, a, z in zip(targets, places, places[1:], strict=False)}
    starts = np.array(plan.segs, np.int64)
    gone = np.bincount(np.searchsorted(starts, skip, "right") - 1, minlength=len(starts)) if len(starts) else np.zeros(0, np.int64)
    return _Slice(rows, code, take, first_ranks(plan, dict(zip(plan.segs, gone.tolist(), strict=True)), {s: z - a for s, (a, z) in take.items()}), skip)


def first_ranks(plan: Plan, gone: dict[int, int], taken: dict[int, int]) -> dict[int, int]:
    """Where each segment's ranks begin, if it loses ``gone`` and takes ``taken`` rows."""
    base, total, size = {}, 0, dict(zip(plan.segs, plan.sizes, strict=True))
    targets = plan.cored or plan.segs[:1]
    for s in [*targets, *(s for s in plan.segs if s not in set(targets))]:
        base[s] = total
        total += size[s] - gone.get(s, 0) + taken.get(s, 0)
    return base


def _second_pass(relation: PositionedRelation, key: SortKey, k: int, ell: int, slices) -> DataFrame:
    df, gaps, spark = relation.df, relation.gaps_split, relation.df.sparkSession
    shared = spark.sparkContext.broadcast(slices)
    schema = T.StructType([*df.schema.fields, T.StructField(RANK, T.LongType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        state = None
        for fresh, b in blocks(batches, gaps, block_rows(k, ell)):
            if fresh:
                if state is not None:
                    yield from state.close()
                seg = b.column(POS)[0].as_py()
                state = SecondPass(shared.value.of(seg), seg, key, k, ell)
            yield from state.feed(b)
        if state is not None:
            yield from state.close()

    return df.mapInArrow(run, schema)


class SecondPass:
    """Replay of a segment's window, with its slice of the withheld rows interleaved."""

    def __init__(self, s: _Slice, seg: int, key: SortKey, k: int, ell: int) -> None:
        self.s, self.key, self.window = s, key, ChunkedWindow(k, ell, strict=False)
        self.at, self.end = s.take.get(seg, (0, 0))
        self.rank, self.held = s.base.get(seg, 0), None

    def feed(self, table: pa.Table) -> Iterator[pa.RecordBatch]:
        pos = table.column(POS).to_numpy()
        table = table.filter(pa.array(_not_in(pos, self.s.skip)))
        if not table.num_rows:
            return
        pool = table if self.held is None else pa.concat_tables([self.held, table])
        out, late = self.window.feed(_key_codes(table, self.key), int(pos[0]))
        if len(late):
            raise RuntimeError(f"{len(late)} rows at position {pos[0]} came late in the second pass: the input has changed")
        self.held = pool.take(self.window.kept_index).combine_chunks()
        yield from self._emit(pool.take(out), False)

    def close(self) -> Iterator[pa.RecordBatch]:
        rows = self.held if self.held is not None else (self.s.rows.slice(0, 0) if self.s.rows is not None else None)
        if rows is not None:
            yield from self._emit(rows, True)

    def _emit(self, rows: pa.Table, final: bool) -> Iterator[pa.RecordBatch]:
        if not rows.num_rows and not final:
            return
        code, pos = _key_codes(rows, self.key), rows.column(POS).to_numpy()
        to = self.end
        if not final:  # withheld rows up to the last row that is let out; of equal keys those at earlier positions
            lo, hi = (self.at + int(np.searchsorted(self.s.codes[self.at : self.end], code[-1], side)) for side in ("left", "right"))
            to = lo + int(np.searchsorted(self.s.rows.column(POS).slice(lo, hi - lo).to_numpy(), pos[-1], "left")) if hi > lo else lo
        if to > self.at:
            mine = self.s.rows.slice(self.at, to - self.at)
            both = pa.concat_tables([rows, mine.select(rows.schema.names).cast(rows.schema) if rows.num_rows else mine])
            code, pos = np.concatenate([code, self.s.codes[self.at : to]]), np.concatenate([pos, mine.column(POS).to_numpy()])
            rows, self.at = both.take(order_of(code, pos)), to
        if rows.num_rows:
            ranks = pa.array(np.arange(self.rank, self.rank + rows.num_rows))
            self.rank += rows.num_rows
            yield from rows.append_column(RANK, ranks).combine_chunks().to_batches(max_chunksize=1 << 14)


def near_sort_tungsten(relation: PositionedRelation, key: SortKey, k: int, ell: int) -> tuple[DataFrame, SortReport]:
    """The same result with Spark's own sorts, which may spill where the Arrow window can't: every row moves once, to the
    task of its range, and the JVM sorts each range.  For windows that don't fit a task's memory."""
    try:
        plan = plan_near_sort(relation, key, k, ell)
    except NearSortFailed as e:
        return full_sort(relation, key), SortReport(engine="spark", failed_at=e.position, late=e.late)
    skip = plan.withheld.select(F.col("pos").alias(POS))
    skip = F.broadcast(skip) if plan.report.withheld <= MAX_WITHHELD else skip
    kept = relation.df.join(skip, POS, "left_anti").select(*relation.df.columns)
    moved = relation.df.join(skip, POS, "left_semi").select(*relation.df.columns)
    spark = relation.df.sparkSession
    # the segment of a row's range: cuts are one line for each segment
    number = code_number(relation.df, key, [c for c, _ in plan.cuts], [p for _, p in plan.cuts])
    both = number(kept).withColumn("__kept", F.lit(True)).unionByName(number(moved).withColumn("__kept", F.lit(False)))
    both = durable(both)
    sizes = {r["__range"]: r["count"] for r in both.groupBy("__range").count().collect()}
    base, total = [], 0
    for r in sorted(sizes):
        base.append((r, total))
        total += sizes[r]
    where = F.broadcast(spark.createDataFrame(base or [(0, 0)], "__range int, __base long"))
    place = F.row_number().over(Window.partitionBy("__range").orderBy(*key.order(), POS))
    out = both.withColumn("__place", place).join(where, "__range").select(*relation.df.columns, (F.col("__place") - 1 + F.col("__base")).alias(RANK))
    plan.report.engine = "tungsten"
    return out, plan.report


def code_number(df: DataFrame, key: SortKey, cut_codes: list, cut_pos: list):
    """A function that adds __range to a DataFrame: how many (code, position) cuts lie below each row."""
    shared = df.sparkSession.sparkContext.broadcast(list(zip(cut_codes, cut_pos, strict=True)))

    def add(rows: DataFrame) -> DataFrame:
        schema = T.StructType([*rows.schema.fields, T.StructField("__range", T.IntegerType())])

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                code, pos = _key_codes(b, key), b.column(b.schema.get_field_index(POS)).to_numpy()
                at = np.zeros(b.num_rows, np.int32)
                for c, p in shared.value:
                    at += ((code > c) | ((code == c) & (pos > p))).astype(np.int32)
                yield pa.RecordBatch.from_arrays([*b.columns, pa.array(at)], [*b.schema.names, "__range"])

        return rows.mapInArrow(run, schema)

    return add


def choose_splitters(counts_of, m: int, d: int, sample_keys, slack: float = 2.0, tries: int = 8) -> list:
    """Splitters that cut m withheld rows into d ranges of at most ``slack`` m / d rows.

    ``sample_keys(t, turn)`` gives t sorted random keys, ``counts_of(keys)`` how many rows lie in each gap between them.
    Neighbouring gaps are joined greedily; if a range comes out too large, the sample is drawn anew.
    """
    if d <= 1 or m == 0:
        return []
    t = max(d, math.ceil(8 * d * math.log(d + 1)))
    for turn in range(tries):
        keys = sample_keys(t, turn)
        gaps, goal = counts_of(keys), m / d
        cuts, filled, sizes = [], 0, []
        for key, n in zip(keys, gaps[:-1], strict=True):
            filled += n
            if filled >= goal and len(cuts) < d - 1:
                cuts.append(key)
                sizes.append(filled)
                filled = 0
        sizes.append(filled + gaps[-1])
        if max(sizes) <= slack * goal + 1:
            return cuts
    raise RuntimeError(f"no balanced splitters in {tries} draws; a key may hold most rows")
