"""Removals on arrays, in chunks and by keys, as on lists; the catalogue's are counted by tasks that read stored keys."""

import datetime

import numpy as np
import pyarrow as pa
import pytest

from nearorder import workloads
from nearorder.functions import arrays
from nearorder.functions.keys import SortKey, codes, dense_codes
from nearorder.operators import measure
from nearorder.sources import layout
from nearorder.sources.positioned import POS, PositionedRelation


def inputs():
    rng = np.random.default_rng(4)
    for turn in range(900):
        n, ell = int(rng.integers(1, 300)), int(rng.integers(1, 30))
        keys = [rng.integers(0, n + 1, n), rng.integers(0, rng.integers(1, 50), n), np.arange(n) + rng.integers(-5, 6, n), np.arange(n)[::-1], np.arange(n)][turn % 5].copy()
        stray = rng.random(n) < 0.06
        keys[stray] = rng.integers(0, n, int(stray.sum())) if turn % 2 else 0
        yield keys.astype([np.int32, np.int64][turn % 2]), ell


def test_arrays_in_chunks(monkeypatch):
    monkeypatch.setattr(arrays, "CHUNK", 64)
    for keys, ell in inputs():
        want = len(arrays.exact_cover(keys.tolist(), ell))
        assert arrays.exact_k(keys, ell) == arrays.exact_k(keys.tolist(), ell) == want
        assert len(keys) <= ell or arrays._valued_k(keys, ell, np.unique(keys)) == want


@pytest.mark.parametrize("up", [True, False])
def test_dense_codes_order_like_codes(up):
    times = [datetime.datetime(2020, 1, 1), None, datetime.datetime(1980, 5, 1), datetime.datetime(2020, 1, 1)]
    columns = [pa.array(["b", None, "", "ab", "b"]), pa.array(["x"] * 3), pa.array([3, None, -7, 3], pa.int64()), pa.array([1 << 40, 5, 1 << 62]), pa.array([1.5, -0.0, None, 0.0]), pa.array(times, pa.timestamp("us"))]
    for c in columns:
        want, got = codes([c], [up]), dense_codes(([c.slice(a, 2)] for a in range(0, len(c), 2)), [up], len(c))
        assert got.dtype.kind == "i" and np.array_equal(np.unique(got, return_inverse=True)[1], np.unique(want, return_inverse=True)[1])
    two = [pa.array([2, 1, 2]), pa.array(["a", "b", None])]
    assert dense_codes([two], [up, True], 3).tolist() == np.unique(codes(two, [up, True]), return_inverse=True)[1].tolist()


def test_files_as_they_lie(spark):
    rows = spark.range(0, 1000, 1, 4)
    for sql, good in ((f"id AS {POS}", True), (f"999 - id AS {POS}", False), (f"id + CASE WHEN id % 100 = 7 THEN 50 ELSE 0 END AS {POS}", False), (f"(id + 500) % 1000 AS {POS}", True)):
        laid = layout.stored(PositionedRelation(rows.selectExpr("id AS k", sql)), ordered=True)
        assert layout.in_order(spark, laid.layout) == good, sql


def test_catalogue_counts_are_dealt_to_tasks(spark, sf, monkeypatch):
    some = {n: workloads.CATALOGUE[n] for n in ("dialogues", "lineitem by flag", "customers by segment", "lineitem clustered", "interim join", "late events", "parts by price")}
    key, relations, ells = SortKey.of("k"), {}, {}
    for name, (sql, _) in some.items():
        relations[name], ells[name] = workloads.relation(spark, sf, sql, "k", segments=None, in_files=True), [20, 120]
    out = measure.removals_of(relations, key, ells)
    assert out.rdd.getNumPartitions() == 2 * len(some)  # one task counted all before
    got = {(r["name"], r.ell): r.k for r in out.collect()}
    for name, (sql, _) in some.items():
        keys = [r.k for r in workloads.relation(spark, sf, sql, "k").df.orderBy(POS).collect()]
        assert [got[name, e] for e in (20, 120)] == [arrays.exact_k(keys, e) for e in (20, 120)]
