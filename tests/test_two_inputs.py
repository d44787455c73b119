"""Near joins and set operations: hot keys on either side, nulls, groups over memory, far and empty inputs."""

import random
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import types as T

from nearorder.functions.keys import SortKey
from nearorder.operators import cursors, merging
from nearorder.sources.positioned import POS, PositionedRelation


def laid(spark, rows, schema, d):
    return PositionedRelation.from_column(spark.createDataFrame([(i, *r) for i, r in enumerate(rows)], f"pos long, {schema}"), "pos", d)


def nearly(rnd, keys):
    """The keys in order, nulls first, some moved a little, a few far."""
    rows = sorted(keys, key=lambda k: (k is not None, k or 0))
    for _ in range(6):
        i = rnd.randrange(len(rows))
        rows.insert(min(len(rows) - 1, i + rnd.randrange(12)), rows.pop(i))
    rows.insert(rnd.randrange(len(rows)), rows.pop())
    return rows


def joined(a, b, how):
    return Counter(map(tuple, a.df.drop(POS).join(b.df.drop(POS), ["k"], merging.TWIN.get(how, how)).collect()))


CASES = {
    "hot left": ([None] * 9 + [50] * 400 + list(range(200)), [50] * 3 + list(range(30, 150)) + [None] * 4),
    "hot both": ([50] * 400 + list(range(100)), [50] * 300 + list(range(0, 200, 3))),
    "hot right, not met": (list(range(40)) + list(range(60, 90)), [50] * 500 + [None] * 40 + list(range(0, 200, 5))),
    "hot nulls": ([None] * 500 + list(range(50)), [None] * 200 + list(range(20, 80))),
}


@pytest.mark.parametrize("name", CASES)
def test_hot_keys(spark, name):
    rnd = random.Random(name)
    a, b = (laid(spark, [(k, i) for i, k in enumerate(nearly(rnd, ks))], f"k long, {c} long", 5) for c, ks in zip("xy", CASES[name], strict=True))
    sides = merging._both_near(a, b, (SortKey.of("k"),) * 2, (10, 10), (14, 14))
    assert sides is not None and any(t.hot is not None for t in cursors.tasks_of(*sides, split_hot=True))
    for how in merging.JOINS:
        got = merging.near_join(a, b, ["k"], (10, 10), (14, 14), how, 16)
        assert Counter(map(tuple, got.collect())) == joined(a, b, how), how


@pytest.mark.parametrize("limit", [3, 1 << 20])
def test_groups_over_memory(spark, limit):
    rnd = random.Random(limit)
    a, b = (laid(spark, [(k, i) for i, k in enumerate(nearly(rnd, [v // n for v in range(900)]))], f"k long, {c} long", 1) for c, n in (("x", 90), ("y", 45)))
    for how in ("inner", "full"):
        assert Counter(map(tuple, merging.near_join(a, b, ["k"], (15, 15), (15, 15), how, limit).collect())) == joined(a, b, how)


def test_far_empty_and_two_column_inputs(spark):
    far = laid(spark, [(300 - i, i) for i in range(300)], "k long, x long", 3)
    near = laid(spark, [(i // 2, i) for i in range(300)], "k long, y long", 3)
    none = laid(spark, [], "k long, y long", 1)
    assert merging._both_near(far, near, (SortKey.of("k"),) * 2, (5, 5), (5, 5)) is None
    for how in ("left", "full", "anti"):
        for a, b in ((far, near), (near.select("k"), none), (none.select("k"), near)):
            assert Counter(map(tuple, merging.near_join(a, b, ["k"], (5, 5), (5, 5), how).collect())) == joined(a, b, how)
    for operation in ("intersect_all", "except", "union"):
        for a, b in ((far.select("k"), near.select("k")), (near.select("k"), none.select("k"))):
            got = Counter(map(tuple, merging.near_set(a, b, operation, (5, 5), (5, 5)).collect()))
            assert got == Counter(map(tuple, merging.baselines.hash_set(a.df.select("k"), b.df.select("k"), operation).collect()))
    two = [laid(spark, [(i // 9, None if i % 7 == 0 else "ab\0"[i % 3 :] + str(i // 5 % 2)) for i in range(200)], "k long, s string", 3) for _ in range(2)]
    got = merging.near_join(*two, ["k", "s"], (40, 40), (40, 40), "full")
    assert Counter(map(tuple, got.collect())) == Counter(map(tuple, two[0].df.drop(POS).join(two[1].df.drop(POS), ["k", "s"], "full").collect()))
    with pytest.raises(ValueError):
        merging.near_join(two[0].select("s"), laid(spark, [(1,)], "s long", 1), ["s"], (1, 1), (1, 1))


def test_sorted_union_and_top_of_far_inputs(spark):
    a, b = (laid(spark, [(i * s // 2,) for i in range(200)], "k long", 3) for s in (2, 3))
    rows = [r.k for r in merging.near_set(a, b, "union_all", (5, 5), (5, 5)).collect()]
    assert rows == sorted([*range(200), *(i * 3 // 2 for i in range(200))])
    far = laid(spark, [(300 - i,) for i in range(300)], "k long", 3)
    assert [r.k for r in merging.near_top(far, SortKey.of("k"), 4, 3, 3).collect()] == [1, 2, 3, 4]


class Pieces:
    """A side whose stream comes in small pieces."""

    def __init__(self, keys, column, size):
        self.rows, self.column, self.size = [(k, i) for i, k in enumerate(sorted(keys, key=lambda k: (k is not None, k or 0)))], column, size

    def stream(self, lo, hi, closed=False, only=None, below=False):
        rows = [(k, i) for k, i in self.rows if lo is None or (k is not None and (k > lo or (closed and k == lo)))]
        rows = [(k, i) for k, i in rows if hi is None or k is None or k <= hi]
        for at in range(0, len(rows), self.size):
            part = rows[at : at + self.size]
            yield np.array([-(1 << 60) if k is None else k for k, _ in part], np.int64), pa.table({"k": pa.array([k for k, _ in part], pa.int64()), self.column: pa.array([i for _, i in part], pa.int64()), POS: pa.array([i for _, i in part], pa.int64())})


@pytest.mark.parametrize("seed", range(12))
def test_groups_that_span_pieces(seed):
    rnd = random.Random(seed)
    draw = lambda: [rnd.choice([None, 3, rnd.randrange(12)]) for _ in range(rnd.randrange(70))]
    a, b = Pieces(draw(), "x", rnd.choice([1, 3, 8])), Pieces(draw(), "y", rnd.choice([1, 4, 9]))
    for how in merging.JOINS:
        schema = T.StructType([T.StructField(c, T.LongType()) for c in (("k", "x") if how in merging.TWIN else ("k", "x", "y"))])
        got = Counter(r for t in merging._Join(how, ["k"], ["k", "x"], ["y"], schema, rnd.choice([1, 5, 100]))(a, b, cursors.Task()) for r in zip(*(t.column(c).to_pylist() for c in schema.names), strict=True))
        pairs = [(k, i, j) for k, i in a.rows for m, j in b.rows if k is not None and k == m]
        left, right = {i for _, i, _ in pairs}, {j for _, _, j in pairs}
        want = {"inner": [], "left": [(k, i, None) for k, i in a.rows if i not in left], "right": [(k, None, j) for k, j in b.rows if j not in right]}
        want["full"] = want["left"] + want["right"]
        want = Counter([(k, i) for k, i in a.rows if (i in left) == (how == "semi")] if how in merging.TWIN else pairs + want[how])
        assert got == want, how
    for operation, times in merging.TIMES.items():
        na, nb = (Counter(k for k, _ in side.rows) for side in (a, b))
        schema = T.StructType([T.StructField("k", T.LongType())])
        got = Counter(k for t in merging._SetOperation(operation, ["k"], schema)(a, b, cursors.Task()) for k in t.column("k").to_pylist())
        assert got == Counter({k: int(n) for k in {*na, *nb} if (n := times(np.array([na[k]]), np.array([nb[k]]))[0])})
