"""The monitor watches sorts that run, and counts the rows that go through them."""

from nearorder import workloads
from nearorder.plans.monitor import SortMonitor


def test_watched_sorts_run(spark, sf, monkeypatch):
    monkeypatch.setattr(workloads, "CATALOGUE", {name: workloads.CATALOGUE[name] for name in ("orders by date", "lineitem clustered", "dialogues")})
    got = {r.name: (r.sorts, r.n) for r in workloads.QUERIES["monitor_watch"](spark, sf).collect()}
    rows = {t: spark.read.parquet(f"{sf}/{t}.parquet").count() for t in ("orders", "lineitem", "conversations")}
    assert got == {"orders by date": (True, rows["orders"]), "lineitem clustered": (True, rows["lineitem"]), "dialogues": (True, rows["conversations"])}
    assert SortMonitor(spark).run(spark.sql("SELECT o_orderkey FROM orders"))[1] == []
