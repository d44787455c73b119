"""Measures of order on positioned relations.

Prefix maxima come from blocks of positions and a carry for each block, so no window spans the whole relation.  The
exact removal count is a sequential sweep; it runs as one Arrow task, or one for each roughness of a stored relation, with about
16 bytes a row and what is free to be matched.  The sampled profile (tester.py) gives bounds without it.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from nearorder.functions import arrays
from nearorder.functions.keys import SortKey, codes, dense_codes
from nearorder.operators.sorter import Plan, near_sort, plan_near_sort
from nearorder.operators.window_pass import NearSortFailed
from nearorder.sources.layout import stored
from nearorder.sources.positioned import POS, PositionedRelation, durable

BLOCK = 1 << 16
#: The most rows that several tasks hold at a time, for a roughness each; and from how many roughnesses on they do.
SHARED_ROWS, SHARED_FROM = 1 << 24, 4


def _keyed(relation: PositionedRelation, key: SortKey) -> DataFrame:
    """(__pos, key as one orderable value), ascending keys only."""
    if not all(up for _, up in key.columns):
        raise ValueError("turn the positions around for descending keys")
    value = F.col(key.names[0]) if len(key.names) == 1 else F.struct(*key.names)
    return relation.df.select(POS, value.alias("key"))


def prefix_max(rows: DataFrame, block: int = BLOCK) -> DataFrame:
    """``rows`` (__pos, key) with top: the greatest key up to each row.  Two narrow windows and one row a block."""
    rows = rows.withColumn("block", F.floor(F.col(POS) / block))
    local = F.max("key").over(Window.partitionBy("block").orderBy(POS))
    before = Window.orderBy("block").rowsBetween(Window.unboundedPreceding, -1)  # a row for each block
    carry = rows.groupBy("block").agg(F.max("key").alias("m")).select("block", F.max("m").over(before).alias("carry"))
    out = rows.withColumn("top", local).join(carry, "block")
    return out.select(POS, "key", F.when(F.col("carry").isNull(), F.col("top")).otherwise(F.greatest("top", "carry")).alias("top"))


def count_descents(relation: PositionedRelation, key: SortKey, block: int = BLOCK) -> int:
    """Neighbours in the wrong order; the relation is sorted if there are none."""
    rows = _keyed(relation, key).withColumn("block", F.floor(F.col(POS) / block))
    w = Window.partitionBy("block").orderBy(POS)
    inner = rows.withColumn("bad", (F.lag("key").over(w) > F.col("key")).cast("long"))
    ends = inner.groupBy("block").agg(F.sum("bad").alias("bad"), F.min_by("key", POS).alias("first"), F.max_by("key", POS).alias("last"))
    edge = (F.lag("last").over(Window.orderBy("block")) > F.col("first")).cast("long")
    return ends.select((F.coalesce("bad", F.lit(0)) + F.coalesce(edge, F.lit(0))).alias("n")).agg(F.sum("n")).first()[0] or 0


def is_sorted(relation: PositionedRelation, key: SortKey) -> bool:
    return count_descents(relation, key) == 0


def violating_rows(relation: PositionedRelation, key: SortKey, ell: int, tops: DataFrame | None = None) -> DataFrame:
    """Rows below the greatest key that stands ``ell`` or more places before them: one equi-join of shifted positions."""
    tops = prefix_max(_keyed(relation, key)) if tops is None else tops
    earlier = tops.select((F.col(POS) + ell).alias(POS), F.col("top").alias("bound"))
    return tops.join(earlier, POS).filter(F.col("bound") > F.col("key")).select(POS, "key", "bound")


def is_globally_sorted(relation: PositionedRelation, key: SortKey, ell: int) -> bool:
    return violating_rows(relation, key, ell).isEmpty()


def min_ell(relation: PositionedRelation, key: SortKey) -> int:
    """The smallest roughness without a violation, by doubling and bisection over shared prefix maxima."""
    tops = durable(prefix_max(_keyed(relation, key)))
    good = lambda ell: violating_rows(relation, key, ell, tops).isEmpty()
    high = 1
    while not good(high):
        high *= 2
    low = high // 2
    while high - low > 1:
        mid = (low + high) // 2
        low, high = (low, mid) if good(mid) else (mid, high)
    return high


def violations(relation: PositionedRelation, key: SortKey, ell: int, max_rows: int = 100_000) -> DataFrame:
    """(i, j) of all pairs at ``ell`` or more places in the wrong order; a theta join, for small inputs only."""
    rows = _keyed(relation, key)
    if rows.limit(max_rows + 1).count() > max_rows:
        raise ValueError(f"over {max_rows} rows: use is_globally_sorted or the profile")
    a, b = rows.select(F.col(POS).alias("i"), F.col("key").alias("a")), rows.select(F.col(POS).alias("j"), F.col("key").alias("b"))
    return a.join(b, (F.col("i") <= F.col("j") - ell) & (F.col("a") > F.col("b"))).select("i", "j")


def exact_removals(relation: PositionedRelation, key: SortKey, ells: list[int], max_rows: int | None = None) -> DataFrame:
    """(ell, k): the fewest rows to remove at each roughness; over ``max_rows``, if given, are refused."""
    rows = relation.df.select(*key.names, POS)
    if max_rows is not None and rows.limit(max_rows + 1).count() > max_rows:
        raise ValueError(f"over {max_rows} rows: estimate_profile gives bounds")
    up = [u for _, u in key.columns]
    names = key.names
    if relation.layout or len(ells) >= SHARED_FROM and 0 < relation.count() <= SHARED_ROWS:
        return removals_of({"": relation}, key, {"": ells}).select("ell", "k")

    def sweep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if got := [b for b in batches if b.num_rows]:
            code, pos = dense_codes(([b.column(n) for n in names] for b in got), up, sum(b.num_rows for b in got)), np.concatenate([b.column(POS).to_numpy() for b in got])
            got.clear()
            if (np.diff(pos) <= 0).any():
                code = code[np.argsort(pos, kind="stable")]
            del pos
            yield pa.RecordBatch.from_arrays([pa.array(ells, pa.int64()), pa.array([arrays.exact_k(code, e) for e in ells], pa.int64())], ["ell", "k"])

    return rows.coalesce(1).mapInArrow(sweep, "ell long, k long")


def removals_of(relations: dict[str, PositionedRelation], key: SortKey, ells: dict[str, list[int]]) -> DataFrame:
    """(name, ell, k) of several relations, by name, in one job: a task for each relation and roughness reads the stored keys;
    the largest relations and least roughnesses, which take longest, first."""
    spark, names, up = next(iter(relations.values())).df.sparkSession, key.names, [u for _, u in key.columns]
    layouts = {name: stored(r.select(*names)).layout for name, r in relations.items()}
    shared = spark.sparkContext.broadcast(layouts)  # a line for each row group, as the driver has it
    work = sorted((-layouts[name].rows, int(e), name) for name in relations for e in ells[name] if layouts[name].rows)

    def sweep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for name, ell in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                layout = shared.value[name]
                code = dense_codes(([x.column(n) for n in names] for x in layout.read(0, layout.last, names, BLOCK)), up, layout.rows)
                yield pa.RecordBatch.from_arrays([pa.array([name]), pa.array([ell], pa.int64()), pa.array([arrays.exact_k(code, ell)], pa.int64())], ["name", "ell", "k"])

    lines = spark.sparkContext.parallelize([(name, e) for _, e, name in work], max(1, len(work)))
    return spark.createDataFrame(lines, "name string, ell long").mapInArrow(sweep, "name string, ell long, k long")


def removal_cover(relation: PositionedRelation, key: SortKey, ell: int) -> DataFrame:
    """(__pos) of a smallest set of rows whose removal leaves no violation at ``ell``; one task, a pass over the rows for each
    step of the longest alternating path."""
    rows, names, up = relation.df.select(*key.names, POS), key.names, [u for _, u in key.columns]

    def cover(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if got := list(batches):
            table = pa.Table.from_batches(got).sort_by(POS)
            gone = arrays.removal_set(codes([table.column(n).combine_chunks() for n in names], up).tolist(), ell)
            yield pa.RecordBatch.from_arrays([table.column(POS).combine_chunks().take(pa.array(gone, pa.int64()))], [POS])

    return rows.coalesce(1).mapInArrow(cover, f"{POS} long")


def exact_k(relation: PositionedRelation, key: SortKey, ell: int) -> int:
    got = exact_removals(relation, key, [ell]).first()
    return got.k if got else 0


def plan_with_enough(relation: PositionedRelation, key: SortKey, k: int, ell: int, withhold: str = "overlap") -> tuple[Plan, int]:
    """(pass one, the k it holds for): the given k or, if a window overflows at that, the fewest removals that the input needs."""
    try:
        return plan_near_sort(relation, key, k, ell, withhold), k
    except NearSortFailed:
        k = max(k, exact_k(relation, key, ell))
        return plan_near_sort(relation, key, k, ell, withhold), k


def is_nearly_sorted(relation: PositionedRelation, key: SortKey, k: int, ell: int) -> bool:
    return exact_k(relation, key, ell) <= k


def displacement(relation: PositionedRelation, key: SortKey, k: int, ell: int) -> DataFrame:
    """(mean, max) distance between a row's position and its place in the order; positions are dense."""
    rows, _ = near_sort(relation.select(*key.names), key, k, ell)
    far = F.abs(F.col("__rank") - F.col(POS))
    return rows.agg(F.round(F.avg(far), 6).alias("mean_shift"), F.max(far).alias("max_shift"))


def active_counts(relation: PositionedRelation, key: SortKey, ell: int, shares: list[tuple[int, int]]) -> list[int]:
    """How many rows are active (arrays.active) at each share (p, q), meaning p / q.  Rows of one key are judged together,
    from prefix sums over all rows; tasks share out the distinct keys, so time is distinct keys by rows."""
    names, up, spark = key.names, [u for _, u in key.columns], relation.df.sparkSession
    table = relation.df.select(*names, POS).toArrow().sort_by(POS)  # 16 bytes a row
    if not table.num_rows:
        return [0] * len(shares)
    ranks = np.unique(codes([table.column(n).combine_chunks() for n in names], up), return_inverse=True)[1].astype(np.int32)
    shared, distinct = spark.sparkContext.broadcast(ranks), int(ranks.max()) + 1

    def judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ranks = shared.value
        n = len(ranks)
        order = np.argsort(ranks, kind="stable")
        starts = np.searchsorted(ranks[order], np.arange(distinct + 1))
        for b in batches:
            counts = np.zeros(len(shares), np.int64)
            for v in b.column(0).to_numpy():
                rows = order[starts[v] : starts[v + 1]]
                hit = np.zeros((len(shares), len(rows)), bool)
                # conflicts after a row are smaller keys, those before it greater ones: the same, read backwards
                for at, wrong in ((rows, ranks < v), (n - 1 - rows, (ranks > v)[::-1])):
                    own = np.flatnonzero(at + ell < n)
                    first = at[own] + ell
                    for s, (p, q) in enumerate(shares):
                        total = np.concatenate([[0], np.cumsum(q * wrong.astype(np.int64) - p)])
                        most = np.maximum.accumulate(total[:0:-1])[::-1]
                        hit[s, own] |= most[first] - total[first] >= p * (ell - 1)
                counts += hit.sum(axis=1)
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(shares))), pa.array(counts)], ["s", "n"])

    tasks = max(1, min(distinct, 4 * spark.sparkContext.defaultParallelism))
    values = spark.range(0, distinct, 1, tasks).withColumn("turn", F.xxhash64("id")).repartition(tasks, "turn").select("id")
    got = {r.s: r.n for r in values.mapInArrow(judge, "s long, n long").groupBy("s").agg(F.sum("n").alias("n")).collect()}
    return [got.get(s, 0) for s in range(len(shares))]


def repair_keys(relation: PositionedRelation, key: str, removed: DataFrame, ell: int) -> DataFrame:
    """``relation`` with new keys in the removed rows (__pos), after which no violation at ``ell`` is left: the greatest kept
    key at ``ell`` or more places before, or else the smallest kept key."""
    rows = relation.df.select(POS, F.col(key).alias("key")).join(removed.select(POS, F.lit(True).alias("gone")), POS, "left")
    kept = rows.withColumn("key", F.when(F.col("gone").isNull(), F.col("key")))
    low = kept.agg(F.min("key")).first()[0]
    tops = prefix_max(kept.select(POS, "key")).select((F.col(POS) + ell).alias(POS), "top")
    fixed = rows.join(tops, POS, "left").select(POS, F.when(F.col("gone").isNull(), F.col("key")).otherwise(F.coalesce("top", F.lit(low))).alias("__new"))
    return relation.df.join(fixed, POS).withColumn(key, F.col("__new")).drop("__new")


def min_removals_udaf(ell: int) -> Column:
    """Grouped aggregate: the fewest removals of a group of (position, numeric key) at ``ell``.  Groups must be small."""

    @F.pandas_udf("long")
    def removals(pos: pd.Series, key: pd.Series) -> int:
        return arrays.exact_k(key[pos.argsort(kind="stable")].tolist(), ell)

    return removals


def zone_map(relation: PositionedRelation, key: SortKey, block: int = BLOCK) -> DataFrame:
    """(block, low, high, rows, overlaps): key ranges of blocks of positions, and how many other blocks each one's range meets.

    A cheap hint: blocks of a sorted file meet their neighbours at most; of a far one, most others.  Needs one scan of the
    keys; for n / block rows, the overlaps follow from two sorted lists, without pairs.
    """
    zones = durable(_keyed(relation, key).groupBy(F.floor(F.col(POS) / block).alias("block")).agg(F.min("key").alias("low"), F.max("key").alias("high"), F.count("*").alias("rows")))
    # a block doesn't meet those that end below it and those that begin above it
    marks = zones.select(F.col("low").alias("v"), F.lit(1).alias("kind"), "block").unionAll(zones.select(F.col("high"), F.lit(2), "block"))
    w = Window.orderBy("v", "kind")
    ended = F.sum((F.col("kind") == 2).cast("int")).over(w.rangeBetween(Window.unboundedPreceding, Window.currentRow))
    begun = F.sum((F.col("kind") == 1).cast("int")).over(w.rangeBetween(Window.unboundedPreceding, Window.currentRow))
    counted = marks.withColumn("ended", ended).withColumn("begun", begun)
    per = counted.groupBy("block").agg(F.max(F.when(F.col("kind") == 1, F.col("ended"))).alias("ended"), F.max(F.when(F.col("kind") == 2, F.col("begun"))).alias("begun"))
    return zones.join(per, "block").select("block", "low", "high", "rows", (F.col("begun") - F.col("ended") - 1).alias("overlaps"))
