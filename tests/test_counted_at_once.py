"""Removals at many roughnesses are counted by a task each, and those of many relations in one job."""

import pytest
from test_sorting import relation, tables  # noqa: F401

from nearorder.functions import arrays
from nearorder.functions import generators as G
from nearorder.functions.keys import SortKey
from nearorder.operators import measure
from nearorder.plans.monitor import SortMonitor
from nearorder.sources.positioned import POS


@pytest.mark.parametrize("column, name", [("nkey", "nkey"), ("CAST(nkey AS STRING)", "nkey")])
def test_roughnesses_are_dealt_to_tasks(spark, tables, column, name):  # noqa: F811
    r, ells = relation(spark, f"SELECT pos, {column} AS {name} FROM ({G.jitter(13, 50)}) j", name), [1, 2, 20, 50, 300, 1400, 5000]
    keys = [x[name] for x in r.df.orderBy(POS).collect()]
    out = measure.exact_removals(r, SortKey.of(name), ells)
    assert {x.ell: x.k for x in out.collect()} == {e: len(arrays.exact_cover(keys, e)) for e in ells}
    assert out.rdd.getNumPartitions() == len(ells)  # one task counted them all before


def test_monitor_counts_in_one_job(spark, tables):  # noqa: F811
    key, watch = SortKey.of("k"), SortMonitor(spark)
    all_ = {"far": relation(spark, f"SELECT pos, o_orderkey AS k FROM ({G.REVERSE}) r"), "near": relation(spark, "SELECT o_orderkey AS pos, o_orderkey AS k FROM orders"), "empty": relation(spark, "SELECT o_orderkey AS pos, o_orderkey AS k FROM orders WHERE o_orderkey < 0")}
    counted = watch.count(all_, key)
    for name, r in all_.items():
        assert watch.check(name, r, key, test=False, counted=counted[name]) == watch.check(name, r, key, test=False)
