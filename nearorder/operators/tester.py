"""Tolerant tests of near-sortedness from few probes, and profiles over many roughnesses at once.

All probes are drawn beforehand as functions of (seed, trial, anchor, width, draw), so they depend on no partitioning and
can be fetched in file order.  An anchor row is active if, at some width, over 2/7 of the probed rows on one side stand in
the wrong order with it.  The share of active anchors separates (k, ell)-near inputs (at most 5 k active rows) from those
that aren't even (6 k, 6 ell)-near (at least 6 k).  Rows beyond the ends count as in order.

Probes are a DataFrame.  Of a stored relation (layout.py) only the row groups that hold probed positions are read, each
once and only the key column; of others the key column is scanned.  Up to ``LOOKUP`` probed keys are looked up from a
broadcast; beyond it, where there are more probes than rows, tasks hold the keys of stored relations, and else two equi-joins by
position compare them.  A gate (strategy.py) compares the row groups that would be
touched with all of them: where most would be, pass one of the sort, which is its own certificate, is the better test.

The practical constants don't give a proven error: 40 draws can't always tell a share of 1/4 from 2/7.  What they do on
given inputs over 30 seeds is what ``test_curve`` measures.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from nearorder.functions.keys import SortKey, codes, dense_codes
from nearorder.sources.layout import Layout
from nearorder.sources.positioned import POS, PositionedRelation, durable

CUT, NEAR_SHARE, FAR_SHARE = 2 / 7, 1 / 4, 1 / 3
ACCEPT = 5.5
#: The most keys that are looked up from a broadcast, and the most positions that Spark broadcasts; a driver of 1 GB has room.
LOOKUP = 1 << 18
#: The most anchors whose keys are broadcast beyond that, and the keys that a task compares at a time.
ANCHORS, CHUNK = 1 << 20, 1 << 22
#: The most rows whose keys a task holds, with 4 to 8 bytes a row.
HELD = 1 << 26


class DensityTooLow(Exception):
    """Too few of the drawn anchors exist."""


@dataclass(frozen=True)
class Constants:
    """``anchors`` rows; for each, widths that grow by ``growth`` and ``draws`` probes a width and side."""

    anchors: int
    draws: int
    growth: float

    @classmethod
    def practical(cls, n: int, k: int, error: float = 1 / 3) -> Constants:
        return cls(max(1, math.ceil(20 * n / max(1, k) * max(1.0, math.log(1 / error) / math.log(3)))), 40, 2.0)

    @classmethod
    def rigorous(cls, n: int, k: int, error: float = 1 / 3, growth: float = 1.01) -> Constants:
        """From Chernoff bounds: 0.1 over a mean of 5 k, 1/12 under a mean of 6 k, and every anchor right with 1 - 1/6."""
        if not 1 < growth < 7 / 6:
            raise ValueError("the widths may grow by less than a sixth")
        anchors = math.ceil(60 * math.log(2 / error) * n / max(1, k))
        widths = math.ceil(math.log(max(2, n)) / math.log(growth)) + 1
        gap = min(CUT - NEAR_SHARE, FAR_SHARE / growth - CUT)
        draws = math.ceil(math.log(2 * widths * 6 * anchors) / (2 * gap * gap))
        return cls(anchors, draws, growth)

    def widths(self, ell: int, n: int) -> list[int]:
        out, w = [], max(2, ell + 1)
        while w < n * self.growth:
            out.append(min(math.ceil(w), n))
            w = max(w * self.growth, w + 1)
        return sorted(set(out)) or [max(1, n)]

    def probes(self, ell: int, n: int) -> int:
        return self.anchors * len(self.widths(ell, n)) * self.draws * 2


@dataclass(frozen=True)
class TestReport:
    verdict: str
    active: int
    anchors: int
    share: float
    limit: float
    probes: int
    distinct: int
    #: Row groups that hold probed positions, all of them, and the key column's bytes in the former; -1 if not stored.
    touched: int = -1
    groups: int = -1
    read_bytes: int = -1


def _draw(salt: Column | int, *parts: Column, below: Column) -> Column:
    return F.pmod(F.xxhash64(F.lit(salt) if isinstance(salt, int) else salt, *parts), below)


def _mixed(*parts, x: np.ndarray | np.uint64 = np.uint64(0)) -> np.ndarray:
    """A 64-bit hash of whole numbers, elementwise; ``x``: the hash of parts that come before."""
    with np.errstate(over="ignore"):
        for p in parts:
            x = (x ^ np.asarray(p).astype(np.uint64)) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(0x632BE59BD9B4E019)
            x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
            x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
            x = x ^ (x >> np.uint64(31))
        return x


@dataclass(frozen=True)
class Draws:
    """The probes of anchors, as functions of the seed and the anchor's number alone."""

    n: int
    c: Constants
    ell: int
    seed: int
    ladder: bool
    eligible: bool

    @property
    def shape(self) -> tuple[int, list[int], int]:
        """(least offset, widths, draws a width and side)."""
        return (1 if self.ladder or not self.eligible else self.ell), self.c.widths(0 if self.ladder else self.ell, self.n), self.c.draws * (2 if self.ladder else 1)

    def places(self, ids: np.ndarray) -> np.ndarray:
        """The positions of anchors."""
        return (_mixed(self.seed, 1, ids // self.c.anchors, ids % self.c.anchors) % np.uint64(self.n)).astype(np.int64)

    def offsets(self, ids: np.ndarray, widths: list[int]) -> np.ndarray:
        """The distances of the anchors' probes at some of the widths: by anchor, width and draw."""
        low, _, draws = self.shape
        w = np.array(widths, np.int64)[:, None]
        own = _mixed(w[:, 0], x=_mixed(self.seed, 2, ids // self.c.anchors, ids % self.c.anchors)[:, None])
        return low + (_mixed(np.arange(draws), x=own[:, :, None]) % np.maximum(w - low + 1, 1).astype(np.uint64)).astype(np.int64)

    def reach(self, apos: np.ndarray, lo: int, hi: int, width: int, side: int) -> slice:
        """Which anchors, of those at the ordered places ``apos``, may have probes of a width and side among lo to hi."""
        low = self.shape[0]
        near = (lo - width, hi - low) if side == 1 else (lo + low, hi + width)
        return slice(int(np.searchsorted(apos, near[0])), int(np.searchsorted(apos, near[1], "right")))

    def of(self, ids: np.ndarray) -> dict[str, np.ndarray]:
        """Columns trial, anchor, apos, width, side, off, pos; one row a probe."""
        _, widths, draws = self.shape
        trial, anchor = ids // self.c.anchors, ids % self.c.anchors
        apos = self.places(ids)
        i, w, _ = (x.reshape(-1) for x in np.meshgrid(np.arange(len(ids)), np.array(widths, np.int64), np.arange(draws), indexing="ij"))
        off = self.offsets(ids, widths).reshape(-1)
        side = np.repeat(np.array([1, -1], np.int64), len(i))
        cols = {"trial": trial[i], "anchor": anchor[i], "apos": apos[i], "width": w}
        cols = {c: np.tile(x, 2) for c, x in cols.items()} | {"side": side, "off": np.tile(off, 2)}
        return cols | {"pos": cols["apos"] + side * cols["off"]}

    def anchors_a_batch(self) -> int:
        _, widths, draws = self.shape
        return max(1, (1 << 18) // (len(widths) * draws))

    def batches(self, ids: np.ndarray) -> Iterator[dict[str, np.ndarray]]:
        step = self.anchors_a_batch()
        for a in range(0, len(ids), step):
            yield self.of(ids[a : a + step])


PROBE = "trial long, anchor long, apos long, width long, side long, off long, pos long"


def plan_probes(spark: SparkSession, n: int, c: Constants, ell: int, seed: int, trials: int = 1, ladder: bool = False, eligible: bool = True, ids: DataFrame | None = None) -> DataFrame:
    """(trial, anchor, apos, width, side, off, pos): one row a probe; of the anchors ``ids`` (anchor) only, if given."""
    draws = Draws(n, c, ell, seed, ladder, eligible)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for cols in draws.batches(b.column(0).to_numpy()):
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in cols.values()], list(cols))

    return (spark.range(trials * c.anchors) if ids is None else ids).mapInArrow(run, PROBE)


def _value(key: SortKey) -> Column:
    return F.col(key.names[0]) if len(key.names) == 1 else F.struct(*key.names)


@dataclass
class Source:
    """Where probed keys come from: (pos, value), and the relation's layout if it has one."""

    values: DataFrame
    rows: int
    layout: Layout | None = None
    key: SortKey | None = None
    touched: int = -1
    read_bytes: int = -1

    @classmethod
    def of(cls, relation: PositionedRelation, key: SortKey, n: int) -> Source:
        return cls(relation.df.select(F.col(POS).alias("pos"), _value(key).alias("value")), n, relation.layout, key)

    def held(self, most: int, n: int) -> bool:
        """Whether tasks hold all keys: there are more probes than rows, and these are no more than ``HELD`` and without gaps."""
        return self.layout is not None and len(self.key.names) == 1 and most >= self.rows == n == self.layout.rows == self.layout.last <= HELD

    def probed(self, positions: DataFrame, most: int) -> DataFrame:
        """(pos, value) of the positions (pos), of which there are ``most`` at the most."""
        if self.layout is None:
            return self.values if most >= self.rows else self.values.join(F.broadcast(positions) if most <= LOOKUP else positions.hint("merge"), "pos", "left_semi")
        spark, groups = self.values.sparkSession, self.layout.groups
        if most >= self.rows:  # more probes than rows: the key column is read as it lies
            self.touched, self.read_bytes = len(groups), self.layout.bytes([*self.key.names, POS])
            return self.values
        got, touched = self.layout.fetch(spark, positions, self.key.names)
        numbers = [r.g for r in touched.collect() if 0 <= r.g]  # a line for each row group
        self.touched, self.read_bytes = len(numbers), sum(groups[g].bytes([*self.key.names, POS]) for g in numbers)
        return got.select(F.col(POS).alias("pos"), _value(self.key).alias("value"))


def inversions(probes: DataFrame, source: Source, n: int, ell: int, most: int) -> DataFrame:
    """``probes`` (``most`` of them, and anchors) that exist, with bad: the probed row stands in the wrong order with its
    anchor, at ``ell`` or more places."""
    inside = probes.filter((F.col("pos") >= 0) & (F.col("pos") < n))
    places = inside.select("pos").unionAll(inside.select("apos")).distinct()
    values = source.probed(places, most)
    if min(most, source.rows) <= LOOKUP:
        return _looked_up(inside, values, ell)
    # Spark takes probes for as few as their anchors and would broadcast them
    got = inside.join(values.hint("merge"), "pos").join(values.select(F.col("pos").alias("apos"), F.col("value").alias("avalue")).hint("merge"), "apos")
    wrong = F.when(F.col("side") == 1, F.col("avalue") > F.col("value")).otherwise(F.col("value") > F.col("avalue"))
    return got.withColumn("bad", (wrong & (F.col("off") >= ell)).cast("int"))


class Lookup:
    """Probed keys by position, as ranks (only their order counts)."""

    def __init__(self, values: DataFrame) -> None:
        table = values.toArrow()  # bounded by LOOKUP
        pos = table.column("pos").to_numpy() if table.num_rows else np.zeros(0, np.int64)
        code = codes([table.column("value").combine_chunks()], [True]) if table.num_rows else pos
        order = np.argsort(pos, kind="stable")
        self.there, self.ranks = pos[order], np.unique(code, return_inverse=True)[1].astype(np.int64)[order]

    def compare(self, apos: np.ndarray, pos: np.ndarray, side: np.ndarray, off: np.ndarray, ell: int) -> tuple[np.ndarray, np.ndarray]:
        """(both rows exist, they stand in the wrong order)."""
        if not len(self.there):
            return np.zeros(len(pos), bool), np.zeros(len(pos), bool)
        mine, other = (np.minimum(np.searchsorted(self.there, x), len(self.there) - 1) for x in (apos, pos))
        return (self.there[mine] == apos) & (self.there[other] == pos), (np.sign(self.ranks[mine] - self.ranks[other]) == side) & (off >= ell)


def _looked_up(probes: DataFrame, values: DataFrame, ell: int) -> DataFrame:
    shared = probes.sparkSession.sparkContext.broadcast(Lookup(values))
    schema = T.StructType([*probes.schema.fields, T.StructField("bad", T.IntegerType())])
    at = {c: probes.columns.index(c) for c in ("apos", "pos", "side", "off")}

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ok, bad = shared.value.compare(*(b.column(at[c]).to_numpy() for c in ("apos", "pos", "side", "off")), ell)
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(bad.astype(np.int32))], schema.names).filter(pa.array(ok))

    return probes.mapInArrow(compare, schema)


def _active_at_once(spark: SparkSession, lookup: Lookup, draws: Draws, trials: int, ell: int) -> DataFrame:
    """(trial, anchor) of the active anchors: probes are drawn, looked up and counted in one pass."""
    shared, n = spark.sparkContext.broadcast(lookup), draws.n
    need, per = CUT * draws.c.draws, draws.c.draws

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for x in draws.batches(b.column(0).to_numpy()):
                ok, bad = shared.value.compare(x["apos"], x["pos"], x["side"], x["off"], ell)
                bad &= ok & (x["pos"] >= 0) & (x["pos"] < n)
                # the probes of an anchor, width and side are neighbours
                hit = np.flatnonzero(bad.reshape(-1, per).sum(axis=1) > need) * per
                pairs = np.unique(np.stack([x["trial"][hit], x["anchor"][hit]]), axis=1)
                yield pa.RecordBatch.from_arrays([pa.array(pairs[0]), pa.array(pairs[1])], ["trial", "anchor"])

    return spark.range(trials * draws.c.anchors).mapInArrow(run, "trial long, anchor long")


#: The last keys that this process has read, by what they were read from.
_READ: dict[tuple, np.ndarray] = {}


def _active_in_memory(spark: SparkSession, layout: Layout, name: str, draws: Draws, trials: int, ell: int) -> DataFrame:
    """(trial, anchor) of the active anchors of a stored relation with dense positions: each task holds the keys of all rows, and
    draws and compares the probes of its share of the anchors; each probe is drawn once."""
    shared = spark.sparkContext.broadcast(layout)  # a line for each row group, as the driver has it
    (low, widths, per), n = draws.shape, draws.n
    need = CUT * draws.c.draws

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        layout = shared.value
        what = (name, layout.rows, layout.groups[0].path)
        if what not in _READ:
            _READ.clear()
            _READ[what] = dense_codes(([x.column(name)] for x in layout.read(0, n, [name], 1 << 16)), [True], layout.rows)
        code, step = _READ[what], max(1, (1 << 16) // (len(widths) * per))
        for b in batches:
            ids = b.column(0).to_numpy()
            hit = np.zeros(len(ids), bool)
            for a in range(0, len(ids), step):
                part = ids[a : a + step]
                apos, off = draws.places(part)[:, None, None], draws.offsets(part, widths)
                own = code[apos]
                for side in (1, -1):
                    to = apos + side * off
                    other = code.take(to, mode="clip")
                    wrong = (own > other) & (to < n) if side == 1 else (other > own) & (to >= 0)
                    if low < ell:
                        wrong &= off >= ell
                    hit[a : a + step] |= (np.count_nonzero(wrong, axis=2) > need).any(axis=1)
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in (ids[hit] // draws.c.anchors, ids[hit] % draws.c.anchors)], ["trial", "anchor"])

    return spark.range(trials * draws.c.anchors).mapInArrow(run, "trial long, anchor long")


def _active_by_range(spark: SparkSession, values: DataFrame, anchors: DataFrame, rows: int, draws: Draws, trials: int, ell: int) -> DataFrame:
    """(trial, anchor) of the active anchors: each task compares the probes that fall on its own keys (pos, value), with the
    ``anchors``' keys (pos, value) at hand, and hands on a count for each anchor, width and side that has inversions."""
    total, per, (low, widths, _) = trials * draws.c.anchors, draws.c.draws, draws.shape
    width, need = len(widths), CUT * per
    table = anchors.toArrow()  # bounded by ANCHORS
    at = np.argsort(table.column("pos").to_numpy(), kind="stable")
    there = table.column("pos").to_numpy()[at]
    if not len(there):
        return spark.createDataFrame([], "trial long, anchor long")
    apos = draws.places(np.arange(total))
    by_place = np.argsort(apos, kind="stable")
    apos = apos[by_place]
    mine = np.minimum(np.searchsorted(there, apos), len(there) - 1)
    shared = spark.sparkContext.broadcast((codes([table.column("value").combine_chunks()], [True])[at], mine, there[mine] == apos, apos, by_place))

    def compare(pos: np.ndarray, code: np.ndarray, bad: np.ndarray) -> None:
        keys, mine, exists, apos, ids = shared.value
        if (np.diff(pos) <= 0).any():
            order = np.argsort(pos, kind="stable")
            pos, code = pos[order], code[order]
        lo, hi, dense = pos[0], pos[-1], pos[-1] - pos[0] + 1 == len(pos)
        step = max(1, (1 << 18) // per)
        for i, w in enumerate(widths):
            for s, side in enumerate((1, -1)):
                # only anchors that reach into these keys: probes of narrow widths lie close by
                near = draws.reach(apos, lo, hi, w, side)
                for a in range(near.start, near.stop, step):
                    part = slice(a, min(near.stop, a + step))
                    off, own = draws.offsets(ids[part], [w])[:, 0], apos[part]
                    to = own[:, None] + side * off
                    who, draw = np.nonzero((to >= lo) & (to <= hi) & (off >= ell) & exists[part, None])
                    to = to[who, draw]
                    index = to - lo if dense else np.searchsorted(pos, to)
                    key, other = keys[mine[part]][who], code[index]
                    wrong = np.asarray(key > other if side == 1 else other > key, bool)
                    if not dense:
                        wrong &= pos[index] == to
                    count = np.bincount(who[wrong], minlength=len(own))
                    if dense:  # all of these probes were met: few inversions are no matter any more
                        ends = (np.maximum(0, own - w), own - low) if side == -1 else (own + low, np.minimum(draws.n - 1, own + w))
                        count[(ends[0] >= lo) & (ends[1] <= hi) & (count <= need)] = 0
                    bad[s, ids[part], i] += count.astype(bad.dtype)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bad, held, size = np.zeros((2, total, width), np.int16 if per < 1 << 15 else np.int32), [], 0

        def flush() -> None:
            if held:
                table = pa.Table.from_batches(held)
                compare(table.column("pos").to_numpy(), codes([table.column("value").combine_chunks()], [True]), bad)
                held.clear()

        for b in batches:
            if b.num_rows:
                held.append(b)
                size += b.num_rows
            if size >= CHUNK:
                flush()
                size = 0
        flush()
        over = (bad > need).any(axis=(0, 2))  # active whatever the other tasks count: one line says so
        bad[:, over] = 0
        bad[0, over, 0] = int(need) + 1
        flat = bad.reshape(-1)
        cells = np.flatnonzero(flat)
        for k in range(0, len(cells), 1 << 16):
            part = cells[k : k + (1 << 16)]
            yield pa.RecordBatch.from_arrays([pa.array(part), pa.array(flat[part].astype(np.int64))], ["cell", "bad"])

    tasks = max(spark.sparkContext.defaultParallelism, -(-rows // CHUNK))
    counts = values.select("pos", "value").coalesce(tasks).mapInArrow(run, "cell long, bad long").groupBy("cell").agg(F.sum("bad").alias("bad"))
    who = F.floor(F.col("cell") / width) % total
    return counts.filter(F.col("bad") > need).select(F.floor(who / draws.c.anchors).alias("trial"), (who % draws.c.anchors).alias("anchor"))


def tolerant_test(relation: PositionedRelation, key: SortKey, k: int, ell: int, n: int | None = None, constants: Constants | None = None, seed: int = 1, trials: int = 1, error: float = 1 / 3, eligible: bool = True, count_distinct: bool = False) -> TestReport:
    """ACCEPT for (k, ell)-near inputs, REJECT for those that aren't even (6 k, 6 ell)-near, each but for ``error``; in
    between either.  With several ``trials`` the majority decides."""
    n = relation.count() if n is None else n
    if n == 0:
        return TestReport("ACCEPT", 0, 0, 0.0, 0.0, 0, 0)
    c = constants or Constants.practical(n, k, error)
    spark = relation.df.sparkSession
    probes, source = plan_probes(spark, n, c, ell, seed, trials, eligible=eligible), Source.of(relation, key, n)
    most = trials * (c.probes(ell, n) + c.anchors)
    places, draws = probes.select("pos").unionAll(probes.select("apos")).filter((F.col("pos") >= 0) & (F.col("pos") < n)).distinct(), Draws(n, c, ell, seed, False, eligible)
    if min(most, n) <= LOOKUP:
        active = _active_at_once(spark, Lookup(source.probed(places, most)), draws, trials, ell)
    elif source.held(most, n):
        source.probed(places, most)
        active = _active_in_memory(spark, source.layout, key.names[0], draws, trials, ell)
    elif trials * c.anchors <= ANCHORS:
        values = source.probed(places, most)
        values = durable(values) if source.layout is not None and most < source.rows else values
        own = spark.createDataFrame(pa.table({"pos": np.unique(draws.places(np.arange(trials * c.anchors)))}))
        anchors = values.join(F.broadcast(own) if own.count() <= LOOKUP else own, "pos", "left_semi")
        active = _active_by_range(spark, values, anchors, min(most, n), draws, trials, ell)
    else:
        hits = inversions(probes, source, n, ell, most).groupBy("trial", "anchor", "width", "side").agg(F.sum("bad").alias("bad"))
        active = hits.filter(F.col("bad") > CUT * c.draws).select("trial", "anchor")
    active = active.distinct().groupBy("trial").count()
    counts = {r.trial: r["count"] for r in active.collect()}
    limit = c.anchors * ACCEPT * k / n
    yes = sum(counts.get(t, 0) <= limit for t in range(trials))
    total, distinct = trials * c.probes(ell, n), probes.select("pos").distinct().count() if count_distinct else -1
    return TestReport("ACCEPT" if 2 * yes > trials else "REJECT", sum(counts.values()), c.anchors * trials, sum(counts.values()) / (c.anchors * trials), limit / c.anchors, total, distinct, source.touched, len(relation.layout.groups) if relation.layout else -1, source.read_bytes)


def simple_test(relation: PositionedRelation, key: SortKey, eps: float, ell: int, seed: int = 1) -> TestReport:
    """Whether the input is near at a share ``eps`` of its rows: the tolerant test with k = eps n / 6."""
    n = relation.count()
    return tolerant_test(relation, key, max(1, int(eps * n / 6)), ell, n, seed=seed)


def estimate_profile(relation: PositionedRelation, key: SortKey, k_hat: int, c: int = 2, n: int | None = None, constants: Constants | None = None, seed: int = 1) -> DataFrame:
    """(r, ell, active, k_low, k_est, k_high): for each ell = c ** r, the estimated number A of active rows, and what it
    says: k(ell) is at least A / 5, about A / 5.5, and k(6 ell) at most A, each but for ``k_hat``."""
    n = relation.count() if n is None else n
    constants = constants or replace(Constants.practical(max(1, n), k_hat), growth=2.0)
    spark = relation.df.sparkSession
    probes = plan_probes(spark, max(1, n), constants, 1, seed, ladder=True)
    return _profile(inversions(probes, Source.of(relation, key, n), n, 1, 2 * constants.probes(0, max(1, n)) + constants.anchors), c, n, constants.anchors, 2 * constants.draws, spark, F.col("off"))


def _profile(bad: DataFrame, c: int, n: int, anchors: int, draws: int | None, spark: SparkSession, off: Column) -> DataFrame:
    """Counts by the largest r with c ** r <= offset, summed downward over r: one probe serves every roughness."""
    top = max(1, math.ceil(math.log(max(2, n)) / math.log(c)))
    r = F.least(F.floor(F.log(off.cast("double")) / math.log(c) + 1e-9), F.lit(top)).cast("int")
    own = bad.groupBy("anchor", "width", "side", r.alias("r")).agg(F.sum("bad").alias("bad"), F.count("*").alias("got"))
    # at most log n rows for each anchor, width and side
    counts = own.groupBy("anchor", "width", "side").agg(F.collect_list(F.struct("r", "bad")).alias("by"), F.sum("got").alias("got"))
    steps = counts.withColumn("r", F.explode(F.sequence(F.lit(0), F.lit(top))))
    over = F.aggregate(F.filter("by", lambda x: x["r"] >= F.col("r")), F.lit(0).cast("long"), lambda a, x: a + x["bad"])
    need = CUT * draws if draws is not None else CUT * F.col("got")
    active = steps.filter(over > need).select("anchor", "r").distinct().groupBy("r").count()
    all_r = spark.range(top + 1).select(F.col("id").cast("int").alias("r"))
    out = all_r.join(active, "r", "left").select("r", F.pow(F.lit(c), "r").cast("long").alias("ell"), (F.coalesce("count", F.lit(0)) * (n / max(1, anchors))).alias("active"))
    return out.select("*", (F.col("active") / 5).alias("k_low"), (F.col("active") / ACCEPT).alias("k_est"), F.col("active").alias("k_high"))


def estimate_profile_sparse(slotted: DataFrame, slot_pos: str, key: SortKey, k_hat: int, density: float, slots: int, c: int = 2, seed: int = 1, constants: Constants | None = None) -> DataFrame:
    """The profile of a file with missing rows: ``slot_pos`` numbers the places, of which ``slots`` exist and at least a share
    ``density`` is filled.  Missing anchors are replaced by further draws; missing probes don't count; an offset is
    scaled by the share of its width's probes that exist, to tell how many rows it spans."""
    values = slotted.select(F.col(slot_pos).alias("pos"), _value(key).alias("value"))
    n = slotted.count()
    constants = constants or replace(Constants.practical(max(1, n), k_hat), growth=2.0)
    spark, want = slotted.sparkSession, constants.anchors
    tries = math.ceil(2 * want / density)
    draws = Draws(slots, replace(constants, anchors=tries), 1, seed, True, True)
    numbers = np.arange(tries)
    drawn = spark.createDataFrame(pa.table({"anchor": numbers, "apos": draws.places(numbers)}))  # the places that the probes start from
    there = durable(drawn.join(values.select(F.col("pos").alias("apos")), "apos").orderBy("anchor").limit(want))  # bounded by the anchors
    found = there.count()
    if found < want:
        raise DensityTooLow(f"{found} of {want} anchors exist after {tries} draws")
    probes = plan_probes(spark, slots, draws.c, 1, seed, ladder=True, ids=there.select("anchor").repartition(max(1, min(64, want // draws.anchors_a_batch()))))
    inside = probes.filter((F.col("pos") >= 0) & (F.col("pos") < slots))
    share = inside.join(values.select("pos", F.lit(1).alias("there")).hint("merge"), "pos", "left").groupBy("anchor", "width", "side").agg((F.sum(F.coalesce("there", F.lit(0))) / F.count("*")).alias("share"))
    bad = inversions(probes, Source(values, n), slots, 1, 2 * constants.probes(0, slots) + want).join(share.hint("merge"), ["anchor", "width", "side"])
    return _profile(bad, c, n, want, None, spark, F.greatest(F.lit(1.0), F.col("off") * F.col("share")))


def choose_pair(profile: DataFrame, memory_rows: int, replay: bool = True) -> tuple[int, int] | None:
    """The (k, ell) of the profile that needs the least memory (2 k + ell if replayed, else k + ell), if it fits."""
    best = None
    for r in profile.collect():  # a row for each power of c
        k, ell = math.ceil(r.k_high), 6 * r.ell
        need = (2 * k if replay else k) + ell
        if need <= memory_rows and (best is None or need < best[0]):
            best = (need, k, ell)
    return best[1:] if best else None


def monotone_spot_check(relation: PositionedRelation, key: SortKey, eps: float, seed: int = 1, n: int | None = None) -> bool:
    """The classic non-tolerant test: random rows must be found where a binary search for them leads.

    All searches' midpoints are known beforehand: the search for position p visits the same places whatever the keys.
    """
    n = relation.count() if n is None else n
    if n < 2:
        return True
    spark, m, depth = relation.df.sparkSession, math.ceil(2 / eps), n.bit_length()
    state = spark.range(m).select(F.col("id").alias("anchor"), _draw(seed, F.lit("s"), F.col("id"), below=F.lit(n)).alias("apos"), F.lit(0).cast("long").alias("lo"), F.lit(n).cast("long").alias("hi"), F.array().cast("array<bigint>").alias("path"))
    for _ in range(depth):
        mid = F.floor((F.col("lo") + F.col("hi")) / 2)
        state = state.select("anchor", "apos", F.when(mid <= F.col("apos"), mid).otherwise(F.col("lo")).alias("lo"), F.when(mid <= F.col("apos"), F.col("hi")).otherwise(mid).alias("hi"), F.concat("path", F.array(mid)).alias("path"))
    probes = state.select("anchor", "apos", F.explode(F.array_distinct("path")).alias("pos")).withColumn("off", F.abs(F.col("pos") - F.col("apos"))).withColumn("side", F.when(F.col("pos") >= F.col("apos"), 1).otherwise(-1)).filter("off > 0")
    return inversions(probes, Source.of(relation, key, n), n, 1, m * (depth + 1)).filter("bad > 0").isEmpty()


def clustered_test(relation: PositionedRelation, key: SortKey, k: int, ell: int, block_rows: int, blocks: int = 64, per_block: int = 16, seed: int = 1) -> TestReport:
    """The test with anchors drawn in a few blocks, which saves block reads; a heuristic, as anchors of a block resemble
    each other.  It only decides if the share of active anchors is clear of the limit by two standard errors between
    blocks; else the verdict is UNSURE."""
    n = relation.count()
    whole = max(1, n // block_rows)
    blocks, c = min(blocks, whole), replace(Constants.practical(n, k), anchors=min(blocks, whole) * per_block)
    spark = relation.df.sparkSession
    probes = plan_probes(spark, n, c, ell, seed)
    block = _draw(seed, F.lit("b"), F.floor(F.col("anchor") / per_block), below=F.lit(whole)) * block_rows
    apos = F.least(block + _draw(seed, F.lit("i"), F.col("anchor"), below=F.lit(block_rows)), F.lit(n - 1))
    probes = probes.withColumn("apos", apos).withColumn("pos", F.col("apos") + F.col("side") * F.col("off"))
    bad = inversions(probes, Source.of(relation, key, n), n, ell, c.probes(ell, n) + c.anchors)
    active = bad.groupBy("anchor", "width", "side").agg(F.sum("bad").alias("bad")).filter(F.col("bad") > CUT * c.draws).select("anchor").distinct()
    by_block = active.groupBy(F.floor(F.col("anchor") / per_block).alias("b")).count().collect()  # a row for each block
    shares = [r["count"] / per_block for r in by_block] + [0.0] * (blocks - len(by_block))
    mean = sum(shares) / blocks
    err = math.sqrt(sum((s - mean) ** 2 for s in shares) / max(1, blocks - 1) / blocks)
    verdict = "ACCEPT" if mean + 2 * err <= 5 * k / n or mean == 0 else "REJECT" if mean - 2 * err >= 6 * k / n else "UNSURE"
    return TestReport(verdict, round(mean * c.anchors), c.anchors, mean, ACCEPT * k / n, c.probes(ell, n), 0)
