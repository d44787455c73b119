"""The catalogue's tests run on stored relations, with the verdicts of tests on others."""

from nearorder import workloads
from nearorder.functions.keys import SortKey
from nearorder.operators import measure, tester
from nearorder.plans import monitor


def test_catalogue_is_tested_on_stored_relations(spark, sf, monkeypatch):
    some = {n: workloads.CATALOGUE[n] for n in ("orders by key", "orders by customer", "customers by segment", "orders updated much", "late events", "three loads")}
    monkeypatch.setattr(workloads, "CATALOGUE", some)
    test, layouts = tester.tolerant_test, []

    def watched(relation, *a, **b):
        layouts.append(relation.layout)
        return test(relation, *a, **b)

    monkeypatch.setattr(monitor, "tolerant_test", watched)
    got = workloads.QUERIES["monitor_catalogue"](spark, sf).collect()
    assert len(layouts) == len(some) and all(layouts) and [r.name for r in got] == list(some)
    for r in got:
        plain, key = workloads.relation(spark, sf, some[r.name][0], "k"), SortKey.of("k")
        n, q = r.n, r.root
        assert n == plain.count() and r.verdict == test(plain, key, q, q, n).verdict
        assert (r.k_root, r.k_six_roots) == (measure.exact_k(plain, key, q), measure.exact_k(plain, key, 6 * q))
