"""The sequential sorters give the same tallies on arrays, for many rows at a time, as row by row."""

import random

import numpy as np
import pytest

from nearorder import workloads
from nearorder.functions import generators as G
from nearorder.functions.keys import SortKey
from nearorder.operators import fallback, sequential, window_pass


def inputs():
    rnd = random.Random(8)
    for turn in range(600):
        n = rnd.choice([0, 1, 2, 5, 30, 90, 400])
        keys = [i + rnd.randrange(-3, 4) for i in range(n)]
        for _ in range(rnd.choice([0, 2, 12, n])):
            if n:
                keys[rnd.randrange(n)] = rnd.randrange(n)
        if turn % 9 == 0:
            rnd.shuffle(keys)
        if turn % 11 == 0:
            keys.reverse()
        order = np.argsort(np.array(keys, np.int64), kind="stable")
        rows = np.empty(n, np.int32)
        rows[order] = np.arange(n)
        yield rows, rnd.choice([1, 2, 5, 40]), rnd.choice([1, 3, 8])


def test_fallbacks_on_arrays():
    for rows, k, ell in inputs():
        for name, sorter in fallback.SORTERS.items():
            (out, tally), (want, wanted) = sorter(rows, k, ell), sorter(rows.tolist(), k, ell)
            assert isinstance(out, np.ndarray) and out.tolist() == want and tally == wanted, name


@pytest.mark.parametrize("spill", [True, False])
def test_windows_on_arrays(spill):
    failed = 0
    for rows, k, ell in inputs():
        try:
            want, wanted = window_pass.scalar_sort(rows.tolist(), k, ell, spill)
        except window_pass.NearSortFailed as e:
            failed += 1
            with pytest.raises(window_pass.NearSortFailed) as got:
                window_pass.scalar_sort(rows, k, ell, spill)
            assert (got.value.position, got.value.late) == (e.position, e.late)
            continue
        out, ledger = window_pass.scalar_sort(rows, k, ell, spill)
        assert out.tolist() == want and (ledger.reads, ledger.temp_writes, ledger.late, ledger.peak) == (wanted.reads, wanted.temp_writes, wanted.late, wanted.peak)
    assert failed > 50


@pytest.mark.parametrize("text", G.NUMBERED)
def test_rows_are_numbered_by_ranges(spark, sf, text):
    workloads.views(spark, sf)
    sql = workloads._numbered(spark, sf, text, ())
    assert "row_number" not in sql  # one task ordered all rows before
    got, want = (spark.sql(x).orderBy("pos").collect() for x in (sql, text))
    assert [r.asDict() for r in got] == [r.asDict() for r in want] and len(got) > 20


@pytest.mark.parametrize("tally", [True, False])
@pytest.mark.parametrize("method", sequential.METHODS)
def test_stored_relations_are_sorted_from_files(spark, sf, method, tally):
    key, both = SortKey.of("l_orderkey"), []
    for in_files in (True, False):
        r = workloads.relation(spark, sf, G.CLUSTERED, "l_orderkey", segments=1, in_files=in_files)
        assert (r.layout is not None) == in_files
        both.append([tuple(x) for x in sequential.sequential_sort(r, key, method, 78, 78, tally).collect()])
    assert both[0] == both[1] and len(both[0]) == (1 if tally else r.count())
