"""Distributed near-sort, keys, measures and operators on Spark, against DuckDB and the array oracles."""

import datetime
import math
import random
from collections import Counter
from decimal import Decimal

import duckdb
import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from nearorder import workloads
from nearorder.functions import arrays
from nearorder.functions import generators as G
from nearorder.functions.keys import SortKey, codes
from nearorder.operators import measure, merging, sequential, sorter, tester
from nearorder.operators.window_pass import NearSortFailed
from nearorder.plans import ledger, strategy
from nearorder.plans.monitor import SortMonitor
from nearorder.sources import layout
from nearorder.sources.positioned import POS, PositionedRelation, dense, write_positioned, write_slotted


def stored(spark, keys, d=1, kind="long"):
    rows = [(i, k) for i, k in enumerate(keys)]
    return PositionedRelation.from_column(spark.createDataFrame(rows, f"pos long, k {kind}"), "pos", d)


def ranks(df):
    return [(r["__pos"], r["__rank"]) for r in df.select("__pos", "__rank").orderBy("__rank").collect()]


def wanted(keys, down=False):
    order = sorted(range(len(keys)), key=lambda i: ((keys[i] is not None) ^ down, (-keys[i] if down else keys[i]) if keys[i] is not None else 0, i))
    return [(p, r) for r, p in enumerate(order)]


@pytest.mark.parametrize("d", [1, 2, 3, 4, 8])
@pytest.mark.parametrize("withhold", ["edges", "overlap"])
def test_every_number_of_segments(spark, d, withhold):
    rnd = random.Random(d)
    keys = [i + rnd.randrange(-4, 5) for i in range(600)]
    for _ in range(6):
        keys[rnd.randrange(600)] = rnd.randrange(600)
    k = arrays.exact_k(keys, 10)
    df, report = sorter.near_sort(stored(spark, keys, d), SortKey.of("k"), k, 10, on_fail="raise", withhold=withhold)
    assert ranks(df) == wanted(keys)
    assert report.engine == "near" and report.withheld <= ledger.exchange_bound(d, k, 10)
    parts = df.withColumn("p", F.spark_partition_id()).groupBy("p").agg(F.min("__rank").alias("a"), F.max("__rank").alias("z"), F.count("*").alias("n")).collect()
    assert all(x.z - x.a + 1 == x.n for x in parts)  # each partition holds consecutive ranks


@pytest.mark.parametrize("keys", [[], [3], [2, 1], [5] * 20, [None, 3, None, 1, 2, None], list(range(50, 0, -1))])
@pytest.mark.parametrize("key", ["k", "-k"])
def test_edges(spark, keys, key):
    df, _ = sorter.near_sort(stored(spark, keys, 2), SortKey.of(key), 5, 5)
    assert ranks(df) == wanted(keys, key == "-k")


@pytest.mark.parametrize("exchange", ["auto", "files"])
def test_withheld_rows_equal_to_the_last_of_a_block(spark, exchange):
    """Rows from an earlier segment stand before those of equal keys, also where a block's output ends within them."""
    keys = list(range(12000))
    for i in range(60):
        keys[100 * i] = 7930 + i
    df, report = sorter.near_sort(stored(spark, keys, 2), SortKey.of("k"), 80, 5, on_fail="raise", exchange=exchange)
    assert ranks(df) == wanted(keys)


def test_far_input_falls_back_or_raises(spark):
    r = stored(spark, list(range(400, 0, -1)), 4)
    with pytest.raises(NearSortFailed):
        sorter.near_sort(r, SortKey.of("k"), 3, 3, on_fail="raise")
    df, report = sorter.near_sort(r, SortKey.of("k"), 3, 3)
    assert report.engine == "spark" and ranks(df) == wanted(list(range(400, 0, -1)))


def test_swapped_segments_are_noticed(spark):
    keys = [*range(100, 200), *range(0, 100), *range(200, 300)]
    with pytest.raises(NearSortFailed):
        sorter.near_sort(stored(spark, keys, 3), SortKey.of("k"), 2, 2, on_fail="raise")


KEYS = {
    "double": [1.5, float("nan"), -0.0, 0.0, -3.0, None, float("inf"), float("-inf")],
    "string": ["b", "a", "", None, "ab", "a\0", "ü", "z"],
    "date": [datetime.date(2020, 1, k % 5 + 1) for k in range(8)],
    "timestamp": [datetime.datetime(2020, 1, 1, k % 3) for k in range(8)],
    "boolean": [True, False, None, True, False, True, None, False],
    "decimal(20,4)": [Decimal("1.5"), Decimal("-2"), None, Decimal("100.25"), Decimal(0), Decimal("-0.0001"), Decimal(7), Decimal(3)],
    "array<int>": [[1, 2], [1], None, [], [0, 5], [1, 2, 3], [2], [1]],
    "struct<a:int,b:string>": [(1, "b"), (1, "a"), None, (0, None), (2, ""), (1, None), (None, "z"), (1, "ab")],
    "binary": [b"b", b"", b"\0", None, b"a\0b", b"a", b"\xff", b"ab"],
}


@pytest.mark.parametrize("kind", KEYS)
@pytest.mark.parametrize("key", ["k", "-k"])
def test_codes_order_like_spark(spark, kind, key):
    r = stored(spark, KEYS[kind], 1, kind)
    want = [x[POS] for x in r.df.orderBy(*SortKey.of(key).order(), POS).collect()]
    df, _ = sorter.near_sort(r, SortKey.of(key), 3, 3)
    assert [x[POS] for x in df.orderBy("__rank").collect()] == want


def test_code_limits(spark):
    low = np.iinfo(np.int64).min
    with pytest.raises(ValueError):
        codes([pa.array([low, None])], [True])
    with pytest.raises(TypeError):
        SortKey.all(spark.createDataFrame([], "m map<string,int>"))


@pytest.fixture(scope="module")
def tables(spark, sf):
    con = duckdb.connect()
    for t in ("orders", "lineitem", "events", "documents"):
        spark.read.parquet(f"{sf}/{t}.parquet").createOrReplaceTempView(t)
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    spark.read.parquet(f"{sf}/lineitem.parquet").select("*", F.col("_metadata.row_index").alias("src_pos")).createOrReplaceTempView("lineitem_pos")
    con.sql("CREATE VIEW lineitem_pos AS SELECT *, row_number() OVER () - 1 AS src_pos FROM lineitem")
    return con


def relation(spark, sql, *columns, d=3):
    df = spark.sql(sql)
    return PositionedRelation.from_column(df.select("pos", *columns) if columns else df, "pos", d)


def test_measures(spark, tables):
    r = relation(spark, G.jitter(97, 50), "nkey")
    keys = [x.nkey for x in r.df.orderBy(POS).collect()]
    key = SortKey.of("nkey")
    assert measure.count_descents(r, key, block=64) == sum(a > b for a, b in zip(keys, keys[1:], strict=False))
    assert measure.min_ell(r, key) == arrays.min_ell(keys)
    assert [(x.ell, x.k) for x in measure.exact_removals(r, key, [1, 40]).collect()] == [(e, arrays.exact_k(keys, e)) for e in (1, 40)]
    assert measure.violations(r, key, 60).count() == sum(1 for _ in arrays.conflicts(keys, 60))
    tops = measure.prefix_max(measure._keyed(r, key), block=50)
    assert [x.top for x in tops.orderBy(POS).collect()] == [max(keys[: i + 1]) for i in range(len(keys))]
    gone = arrays.removal_set(keys, 60)
    fixed = measure.repair_keys(r, "nkey", spark.createDataFrame([(g,) for g in gone], f"{POS} long"), 60)
    assert arrays.is_globally_sorted([x.nkey for x in fixed.orderBy(POS).collect()], 60)
    k = arrays.exact_k(keys, 60)
    assert measure.is_nearly_sorted(r, key, k, 60) and not measure.is_nearly_sorted(r, key, k - 1, 60)
    with pytest.raises(ValueError):
        measure.exact_removals(r, key, [1], max_rows=10)


def test_tests_and_profiles(spark, tables):
    key = SortKey.of("k")
    cases = {"ACCEPT": "SELECT o_orderkey AS pos, o_orderkey AS k FROM orders", "REJECT": f"SELECT pos, o_orderkey AS k FROM ({G.REVERSE}) r"}
    for verdict, sql in cases.items():
        r = relation(spark, sql, "k")
        assert all(tester.tolerant_test(r, key, 50, 50, seed=s).verdict == verdict for s in range(3))
        assert tester.clustered_test(r, key, 50, 50, 100).verdict == verdict
        # the same verdict and counts by joins, from touched row groups, and from the broadcast keys
        one, kept = tester.tolerant_test(r, key, 50, 50), layout.stored(r, rows_per_group=100)
        two, tester.LOOKUP = tester.tolerant_test(kept, key, 50, 50), 0
        try:
            three = tester.tolerant_test(r, key, 50, 50)
        finally:
            tester.LOOKUP = 4_000_000
        assert one == three and (one.active, one.verdict) == (two.active, two.verdict) and 0 < two.touched <= two.groups
        few = tester.tolerant_test(kept, key, 50, 50, constants=tester.Constants(2, 2, 8.0))
        assert few.touched < few.groups and 0 < few.read_bytes < kept.layout.bytes(["k", POS])
    assert tester.monotone_spot_check(relation(spark, cases["ACCEPT"], "k"), key, 0.02)
    one = tester.tolerant_test(relation(spark, cases["REJECT"], "k", d=1), key, 50, 50)
    assert one == tester.tolerant_test(relation(spark, cases["REJECT"], "k", d=5), key, 50, 50)  # draws don't depend on partitions
    empty = PositionedRelation(spark.createDataFrame([], f"k long, {POS} long"))
    assert tester.tolerant_test(empty, key, 1, 1).verdict == "ACCEPT"
    c = tester.Constants.practical(1500, 50)
    assert c.probes(1, 1500) >= c.probes(100, 1500)
    with pytest.raises(ValueError):
        tester.Constants.rigorous(1000, 10, growth=1.2)
    profile = tester.estimate_profile(relation(spark, cases["ACCEPT"], "k"), key, 50).collect()
    assert max(p.k_high for p in profile) == 0 and tester.choose_pair(tester.estimate_profile(relation(spark, cases["ACCEPT"], "k"), key, 50), 100) == (0, 6)
    with pytest.raises(tester.DensityTooLow):
        tester.estimate_profile_sparse(spark.sql(G.sparse(5)), "slot_pos", SortKey.of("o_orderkey"), 50, 0.9, 1500)
    full, dense_ = tester.estimate_profile_sparse(spark.sql(G.sparse(100)), "slot_pos", SortKey.of("o_orderkey"), 50, 1.0, 1500), profile
    assert [p.active for p in full.orderBy("r").collect()] == [p.active for p in sorted(dense_, key=lambda p: p.r)]


def test_sequential_methods(spark, tables):
    r = relation(spark, G.jitter(13, 50), "nkey", d=1)
    keys = [x.nkey for x in r.df.orderBy(POS).collect()]
    for method in sequential.METHODS:
        k = arrays.exact_k(keys, 50) if method in ("spill_once", "replay") else 10
        out = sequential.sequential_sort(r, SortKey.of("nkey"), method, k, 50)
        assert [(x[POS], x["__rank"]) for x in out.orderBy("__rank").collect()] == wanted(keys)


@pytest.mark.parametrize("operation, word", [("intersect", "INTERSECT"), ("intersect_all", "INTERSECT ALL"), ("except", "EXCEPT"), ("except_all", "EXCEPT ALL"), ("union", "UNION"), ("union_all", "UNION ALL")])
def test_set_operations(spark, tables, operation, word):
    a, b = relation(spark, G.SET_A, "v", "g"), relation(spark, G.SET_B, "v", "g")
    got = Counter(map(tuple, merging.near_set(a, b, operation, (300, 300), (300, 300)).collect()))
    assert got == Counter(tables.sql(f"SELECT v, g FROM ({G.SET_A}) {word} SELECT v, g FROM ({G.SET_B})").fetchall())


@pytest.mark.parametrize("how", merging.JOINS)
@pytest.mark.parametrize("limit", [5, 1 << 20])
def test_joins(spark, tables, how, limit):
    a, b = relation(spark, G.CLUSTERED, "l_orderkey", "l_linenumber"), relation(spark, f"SELECT pos, CASE WHEN pos % 50 = 0 THEN NULL ELSE nkey END AS l_orderkey, o_custkey FROM ({G.jitter(97, 50)}) j", "l_orderkey", "o_custkey")
    got = merging.near_join(a, b, ["l_orderkey"], (500, 500), (500, 500), how, limit)
    want = a.df.drop(POS).join(b.df.drop(POS), ["l_orderkey"], {"full": "full", "semi": "left_semi", "anti": "left_anti"}.get(how, how))
    assert got.columns == want.columns and Counter(map(tuple, got.collect())) == Counter(map(tuple, want.collect()))


def test_grouping_window_top(spark, tables):
    r = relation(spark, G.CLUSTERED, "l_orderkey", "l_linenumber")
    got = merging.near_group(r, ["l_orderkey"], {"n": ("count", "*"), "s": ("sum", "l_linenumber"), "lo": ("min", "l_linenumber")}, 500, 500)
    assert Counter(map(tuple, got.collect())) == Counter(tables.sql("SELECT l_orderkey, count(*), sum(l_linenumber), min(l_linenumber) FROM lineitem GROUP BY 1").fetchall())
    assert Counter(r_.nkey for r_ in merging.near_distinct(relation(spark, G.jitter(97, 50), "nkey"), ["nkey"], 100, 100).collect()) == Counter(x for (x,) in tables.sql(f"SELECT DISTINCT nkey FROM ({G.jitter(97, 50)})").fetchall())
    e = relation(spark, G.LATE_EVENTS, "event_id", "ts", "user_id")
    w = merging.near_window(e, SortKey.of("ts"), "user_id", 200, 200).select("event_id", "row_number", "lag", "running")
    assert Counter(map(tuple, w.collect())) == Counter(tables.sql(f"SELECT event_id, row_number() OVER w, lag(user_id) OVER w, sum(user_id) OVER w FROM ({G.LATE_EVENTS}) WINDOW w AS (ORDER BY ts, pos)").fetchall())
    assert [x.event_id for x in merging.near_top(e, SortKey.of("ts"), 20, 60, 60).collect()] == [x for (x,) in tables.sql(f"SELECT event_id FROM ({G.LATE_EVENTS}) ORDER BY ts, pos LIMIT 20").fetchall()]


def test_positions(spark, sf, tables, tmp_path):
    r = PositionedRelation.from_parquet(spark, [f"{sf}/orders.parquet"], ["o_orderkey"])
    assert r.df.filter(F.col(POS) != F.col("o_orderkey")).isEmpty()
    write_positioned(relation(spark, G.jitter(97, 50), "nkey", d=3), f"file://{tmp_path}/p", 100)
    files = sorted(str(f) for f in (tmp_path / "p").glob("*.parquet"))
    again = PositionedRelation.from_parquet(spark, files, ["nkey"])
    keys = [x.nkey for x in relation(spark, G.jitter(97, 50), "nkey").df.orderBy(POS).collect()]
    assert [x.nkey for x in again.df.orderBy(POS).collect()] == keys
    kept = relation(spark, G.jitter(97, 50), "nkey").where("nkey % 2 = 0")
    assert [(x[POS], x.nkey) for x in kept.df.orderBy(POS).collect()] == list(enumerate(k for k in keys if k % 2 == 0))
    sparse = relation(spark, G.jitter(97, 50), "nkey").where("nkey % 2 = 0", densify=False)
    assert dense(sparse.df).agg(F.max(POS)).first()[0] == kept.count() - 1
    write_slotted(relation(spark, G.jitter(97, 50), "nkey"), f"file://{tmp_path}/s", 64)
    assert spark.read.parquet(f"file://{tmp_path}/s").filter(f"block * 64 + slot <> {POS}").isEmpty()
    frame = PositionedRelation.from_dataframe(spark.range(100).repartition(4))
    assert sorted(x[POS] for x in frame.df.collect()) == list(range(100))
    with pytest.raises(ValueError):
        PositionedRelation.from_column(spark.range(5).withColumn("pos", F.col("id") * 2), "pos", verify=True)


def test_strategy(spark, tables):
    r, key, cache = relation(spark, "SELECT o_orderkey AS pos, o_orderkey AS k FROM orders", "k"), SortKey.of("k"), strategy.VerdictCache()
    n = r.count()
    for _ in range(2):
        choice = strategy.plan_order(r, key, 50, 50, n, "test", cache=cache, cache_key=("orders",))
        assert choice.way == "near" and "k=300" in choice.explain()
    assert cache.hits == 1
    far = relation(spark, f"SELECT pos, o_orderkey AS k FROM ({G.REVERSE}) r", "k")
    for mode, way in (("test", "conventional"), ("always", "near"), ("never", "conventional"), ("gate", "near")):
        choice = strategy.plan_order(far, key, 50, 50, n, mode)
        assert choice.way == way
        df, _ = strategy.execute(far, key, choice)
        assert [x.k for x in df.orderBy("__rank").collect()] == list(range(n))
    assert strategy.parameters(r, key, n) == (math.ceil(math.sqrt(n)),) * 2
    assert strategy.parameters(r, key, n, "fixed", (3, 4)) == (3, 4) and strategy.parameters(r, key, n, "history", history=[(1, 9), (5, 2)]) == (5, 9)
    g = strategy.gains(0.95, 0.1, 1, 10, 40)
    assert g["tested"] < g["always_conventional"]


def test_ledger():
    near, multi = ledger.replay(1000, 10**6, 500, 500), ledger.multiway_merge(1000, 10**6, 100)
    assert near.writes == 0 and near.seq_reads == 2000 and multi.writes == 1000 and multi.rand_reads == 1000
    assert all(ledger.cost(near, d) < ledger.cost(multi, d) for d in ledger.DEVICES)
    assert ledger.cost(ledger.near_join(near, near, 10), ledger.HDD) < ledger.cost(ledger.sort_merge_join(1000, 10**6, 1000, 10**6, 100), ledger.HDD)
    assert ledger.touched_blocks(10**7, 10**6) > 0.99 * 10**6


def test_monitor(spark, tables):
    watch = SortMonitor(spark)
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        sites = watch.watch(spark.table("orders").orderBy("o_custkey"))
    finally:
        spark.conf.unset("spark.sql.adaptive.enabled")
    assert any(s.operator == "Sort" and "o_custkey" in s.keys for s in sites)
    assert watch.check("orders", relation(spark, "SELECT o_orderkey AS pos, o_orderkey AS k FROM orders", "k"), SortKey.of("k"))[5:] == ("near", "ACCEPT")


def test_splitters():
    rnd = random.Random(1)
    values = sorted(rnd.random() for _ in range(5000))
    draw = lambda t, turn: sorted(random.Random(turn).sample(values, t))
    count = lambda cuts: [int(x) for x in np.diff([0, *np.searchsorted(values, cuts, "right"), len(values)])]
    cuts = sorter.choose_splitters(count, len(values), 8, draw)
    assert len(cuts) == 7 and max(count(cuts)) <= 2 * len(values) / 8 + 1
    with pytest.raises(RuntimeError):
        sorter.choose_splitters(lambda cuts: [len(values)] + [0] * len(cuts), len(values), 8, draw)


@pytest.mark.parametrize("d, kind", [(1, "long"), (8, "long"), (3, "string")])
def test_exchange_without_the_driver(spark, d, kind):
    rnd = random.Random(d)
    keys = [i + rnd.randrange(-4, 5) for i in range(900)]
    for _ in range(12):
        keys[rnd.randrange(900)] = rnd.randrange(900)
    k, want = arrays.exact_k(keys, 10), wanted(keys)
    r = stored(spark, [f"{x + 100:06d}" if kind == "string" else x for x in keys], d, kind)
    for relation_ in (r, layout.stored(r, rows_per_group=50)):
        for withhold in ("edges", "overlap")[: 2 if relation_ is r else 1]:
            df, report = sorter.near_sort(relation_, SortKey.of("k"), k, 10, on_fail="raise", exchange="files", withhold=withhold)
            assert ranks(df) == want and report.engine == "near"
    df, report = sorter.near_sort(r, SortKey.of("k"), 8 * k, 10, capacity="per_segment")
    assert ranks(df) == want


def test_layout_reads_ranges_and_positions(spark):
    r = layout.stored(stored(spark, list(range(1000)), 4), rows_per_group=100)
    assert r.layout.rows == 1000 and len(r.layout.segments) == 4 and len(r.layout.groups) >= 10
    for lo, hi in ((0, 1000), (37, 611), (250, 251), (999, 1000), (5, 5), (990, 2000)):
        got = [x for b in r.layout.read(lo, hi, ["k"]) for x in b.column(0).to_pylist()]
        assert got == list(range(lo, min(hi, 1000)))
    at = [3, 4, 4, 250, 999, 5000]
    rows, groups = r.layout.fetch(spark, spark.createDataFrame([(p,) for p in at], "pos long"), ["k"])
    assert sorted(x.k for x in rows.collect()) == [3, 4, 250, 999]
    assert groups.count() <= 4


def test_probes_are_never_broadcast(spark, tables):
    """Spark takes probes for as few as the anchors that they are drawn from; beyond LOOKUP they are joined by merging."""
    r, c = relation(spark, G.jitter(97, 50), "nkey"), tester.Constants(50, 40, 2.0)
    kept, tester.LOOKUP = tester.LOOKUP, 0
    try:
        bad = tester.inversions(tester.plan_probes(spark, 1500, c, 1, 1, ladder=True), tester.Source.of(r, SortKey.of("nkey"), 1500), 1500, 1, 1000)
        assert "Broadcast" not in bad._jdf.queryExecution().executedPlan().toString() and bad.count() > 0
    finally:
        tester.LOOKUP = kept


@pytest.mark.parametrize("ell", [1, 3, 32])
def test_active_counts(spark, ell):
    rnd = random.Random(ell)
    keys = [i // 3 + rnd.choice([0, 0, 0, 40, -40]) for i in range(300)]
    want = [len(arrays.active(keys, ell, p / q)) for p, q in ((1, 4), (1, 3), (1, 2))]
    assert measure.active_counts(stored(spark, keys, 2), SortKey.of("k"), ell, [(1, 4), (1, 3), (1, 2)]) == want and want[0]


def test_first_row_of_equal_balances(spark, sf, tmp_path):
    rows = [(7, 1, 5.0), (3, 1, 5.0), (9, 1, 5.0), (4, 2, None), (2, 2, 1.0), (1, 2, 1.0), (5, 3, None)]
    for t in workloads.TABLES:
        (tmp_path / f"{t}.parquet").symlink_to(f"{sf}/{t}.parquet") if t != "customer" else spark.createDataFrame(rows, "c_custkey long, c_nationkey int, c_acctbal double").coalesce(1).write.parquet(str(tmp_path / "customer.parquet"))
    got = sorted(map(tuple, workloads.QUERIES["op_min_max_by"](spark, str(tmp_path)).collect()))
    assert got == [(1, 7, 7), (2, 2, 2), (3, None, None)]


def test_plan_takes_the_k_that_the_input_needs(spark):
    keys = [i if i % 40 else max(0, i - 3000) for i in range(12000)]
    r, key = stored(spark, keys, 2), SortKey.of("k")
    with pytest.raises(NearSortFailed):
        sorter.plan_near_sort(r, key, 60, 30, "edges")
    plan, k = measure.plan_with_enough(r, key, 60, 30, "edges")
    assert k == arrays.exact_k(keys, 30) > 60 and sum(plan.sizes) == 12000 and plan.report.withheld <= ledger.exchange_bound(2, k, 30)
    assert measure.plan_with_enough(r, key, 1000, 30)[1] == 1000


@pytest.mark.parametrize("method", ["spill_once", "replay"])
def test_overflowing_window_goes_on(spark, method):
    keys = [i if i % 40 else max(0, i - 300) for i in range(4000)]
    out = sequential.sequential_sort(stored(spark, keys), SortKey.of("k"), method, 30, 30)
    assert ranks(out) == wanted(keys)
    t = sequential.sequential_sort(stored(spark, keys), SortKey.of("k"), method, 30, 30, tally=True).first()
    assert t.rows_read > 8000


def test_exact_k_equals_the_cover():
    rnd = random.Random(5)
    for n, spread in ((40, 10), (5000, 5000), (9000, 60)):
        keys = [i + rnd.randrange(-spread, spread + 1) for i in range(n)]
        for ell in (1, 7, 100):
            assert arrays.exact_k(keys, ell) == len(arrays.exact_cover(keys, ell))
