"""Tests of stored relations that hold all keys in their tasks find the same active anchors as those that look keys up."""

import pytest

from nearorder import workloads
from nearorder.functions import generators as G
from nearorder.functions.keys import SortKey
from nearorder.operators import tester


@pytest.mark.parametrize("eligible", [True, False])
@pytest.mark.parametrize("sql, k", [(f"SELECT pos, nkey AS k FROM ({G.jitter(13, 50)}) j", 40), (f"SELECT pos, o_orderkey AS k FROM ({G.THREE_RUNS}) t", 40), ("SELECT o_orderkey AS pos, o_orderpriority AS k FROM orders", 40), ("SELECT o_orderkey AS pos, o_orderdate AS k FROM orders", 40)])
def test_same_active_anchors(spark, sf, monkeypatch, sql, k, eligible):
    r, used = workloads.relation(spark, sf, sql, "k", segments=None, in_files=True), []
    n, plain = r.count(), tester._active_in_memory
    want = [tester.tolerant_test(r, SortKey.of("k"), k, 20, n, seed=s, trials=s, eligible=eligible) for s in (1, 3)]
    monkeypatch.setattr(tester, "LOOKUP", 10)
    monkeypatch.setattr(tester, "_active_in_memory", lambda *a: used.append(1) or plain(*a))
    got = [tester.tolerant_test(r, SortKey.of("k"), k, 20, n, seed=s, trials=s, eligible=eligible) for s in (1, 3)]
    assert len(used) == 2 and got == want and want[1].active > 0
    monkeypatch.setattr(tester, "HELD", 10)
    assert [tester.tolerant_test(r, SortKey.of("k"), k, 20, n, seed=s, trials=s, eligible=eligible) for s in (1, 3)] == want and len(used) == 2
