"""The curve of verdicts draws its shares from 30 seeds for each disorder."""

from collections import Counter
from types import SimpleNamespace

from nearorder import workloads


def test_curve_uses_thirty_seeds(spark, sf, monkeypatch):
    seen = Counter()

    def verdict(relation, key, k, ell, n, seed):
        seen[seed] += 1
        return SimpleNamespace(verdict="ACCEPT" if seed % 10 == 0 else "REJECT")

    monkeypatch.setattr(workloads.tester, "tolerant_test", verdict)
    rows = workloads.QUERIES["test_curve"](spark, sf).collect()
    assert seen == Counter({s: len(rows) for s in range(30)})
    assert {r.accepted for r in rows} == {0.1}
