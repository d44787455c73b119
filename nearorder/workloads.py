"""Registered queries of the order-aware part: every method, variant, baseline, measure and experiment on the given tables.

Positions and keys come from functions/generators.py, whose SQL both engines run.  Ranks count from 0 and break ties by
position.
"""

from __future__ import annotations

import gc
import math
import re
import uuid
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from nearorder.functions import arrays, udfs
from nearorder.functions import generators as G
from nearorder.functions.keys import SortKey
from nearorder.operators import baselines, exchange, measure, merging, relational, sequential, sorter, tester
from nearorder.plans import ledger, metrics, strategy
from nearorder.plans.monitor import SortMonitor
from nearorder.sources.layout import in_order, stored
from nearorder.sources.positioned import POS, PositionedRelation, durable, read_table, temporary, write_positioned
from nearorder.streaming import reorder

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SEGMENTS = 4
CURVE_SEEDS = 30
#: Relations of the catalogue that are laid out at a time.
BUILDERS = 4
#: Rows of a row group of relations that are stored for a query.
ROWS_PER_GROUP = 1 << 12
#: Prefix of the SQL twins: DuckDB numbers stored rows as Spark does.
STORED = "WITH lineitem_pos AS (SELECT *, row_number() OVER () - 1 AS src_pos FROM lineitem) "


_TABLES: dict[tuple, dict[str, DataFrame]] = {}


def views(spark: SparkSession, sf_dir: str) -> None:
    tables = _TABLES.setdefault((spark.sparkContext.applicationId, sf_dir), {})
    for t in TABLES:
        if t not in tables:  # a job reads the schema
            tables[t] = spark.read.parquet(f"{sf_dir}/{t}.parquet")
        tables[t].createOrReplaceTempView(t)
    for t in ("lineitem", "conversations"):
        tables[t].select("*", F.col("_metadata.row_index").alias("src_pos")).createOrReplaceTempView(f"{t}_pos")


_LAID: dict[tuple, PositionedRelation] = {}
_ORDERED: dict[tuple, str] = {}


def _numbered(spark: SparkSession, sf_dir: str, sql: str, columns: tuple[str, ...]) -> str:
    """``sql`` with views for the relations whose rows are numbered in some order.  One task would order all rows for
    row_number(); here ranges of the order are ordered by a task each, and the rows are numbered by counts of these."""
    for text in G.NUMBERED:
        if text not in sql:
            continue
        rest, df = sql.replace(text, " "), spark.sql(_numbered(spark, sf_dir, G.ordered(text), ()))
        named = set(columns) | set(re.findall(r"\w+", rest))
        kept = df.columns if re.search(r"SELECT \*|\.\*", rest) or sql == text and not columns else [c for c in df.columns if c in named] or df.columns[:1]
        what = (spark.sparkContext.applicationId, sf_dir, text, *kept)
        if what not in _ORDERED:
            name = f"numbered_{uuid.uuid4().hex}"
            PositionedRelation.from_dataframe(df.select(*kept)).df.withColumnRenamed(POS, "pos").createOrReplaceTempView(name)
            _ORDERED[what] = name
        sql = f"SELECT * FROM {_ORDERED[what]}" if sql == text else sql.replace(f"({text})", _ORDERED[what])
    return sql


def relation(spark: SparkSession, sf_dir: str, sql: str, *columns: str, segments: int | None = SEGMENTS, in_files: bool = False) -> PositionedRelation:
    """The relation as if stored in this order (``in_files``: with a layout): laid out once a session, as data on disk is
    there before a query runs, and the methods read it several times.  Without a number of ``segments``, files are cut as the
    input is, if it is in order."""
    views(spark, sf_dir)
    what = (spark.sparkContext.applicationId, sf_dir, sql, columns, segments, in_files)
    if what not in _LAID:
        df = spark.sql(_numbered(spark, sf_dir, sql, columns))
        df = df.select("pos", *columns) if columns else df
        # a sequence for one task, or any number of segments: as it lies, it can be written by several tasks
        if in_files and (segments is None or segments == 1 and sql in G.NUMBERED):
            laid = stored(PositionedRelation(df.withColumnRenamed("pos", POS)), ordered=True)
            if in_order(spark, laid.layout):
                _LAID[what] = replace(laid, layout=replace(laid.layout, segments=((0, laid.layout.last),))) if segments else laid
                return _LAID[what]
        laid = PositionedRelation.from_column(durable(df), "pos", segments or SEGMENTS)
        _LAID[what] = stored(laid, rows_per_group=ROWS_PER_GROUP) if in_files else PositionedRelation(durable(laid.df), laid.gaps_split)
    return _LAID[what]


def root(n: int) -> int:
    return max(50, math.ceil(math.sqrt(n)))


def register(name: str, oracle: str | None = None) -> Callable[[Query], Query]:
    def put(f: Query) -> Query:
        QUERIES[name] = f
        if oracle:
            ORACLES[name] = oracle
        return f

    return put


# sorting

SORTS = {
    "sort_orders_jitter": (G.jitter(97, 50), "nkey", ("o_orderkey", "nkey")),
    "sort_orders_append": (G.APPEND, "o_orderkey", ("o_orderkey",)),
    "sort_lineitem_clustered": (G.CLUSTERED, "l_orderkey", ("l_orderkey", "l_linenumber")),
    "sort_events_late": (G.LATE_EVENTS, "ts", ("event_id",)),
    "sort_docs_wordcount": (G.WORD_COUNT, "words", ("doc_id", "words")),
    "sort_desc": (f"SELECT (SELECT count(*) FROM orders) - 1 - pos AS pos, nkey FROM ({G.jitter(97, 50)}) j", "-nkey", ("nkey",)),
    "sort_swaps": (G.SWAPS, "nkey", ("nkey",)),
    "sort_rotate": (G.ROTATE, "nkey", ("nkey",)),
    "sort_string_key": ("SELECT c_custkey - (SELECT min(c_custkey) FROM customer) AS pos, c_name, c_custkey FROM customer", "c_name", ("c_custkey", "c_name")),
    "sort_interim_join": (G.INTERIM, "l_orderkey", ("l_orderkey", "l_linenumber")),
    "sort_far_reverse": (G.REVERSE, "o_orderkey", ("o_orderkey",)),
    "sort_far_runs": (G.THREE_RUNS, "o_orderkey", ("o_orderkey",)),
    "sort_two_runs_price": ("SELECT p_partkey - (SELECT min(p_partkey) FROM part) AS pos, p_retailprice FROM part", "p_retailprice", ("p_retailprice",)),
}


def _rank_oracle(sql: str, key: str, columns: tuple[str, ...]) -> str:
    order = f"{key.removeprefix('-')} DESC NULLS LAST" if key.startswith("-") else f"{key} NULLS FIRST"
    return f"{STORED} SELECT {', '.join(columns)}, pos, row_number() OVER (ORDER BY {order}, pos) - 1 AS rnk FROM ({sql}) x"


def _sorted(df: DataFrame, *columns: str) -> DataFrame:
    return df.select(*columns, F.col(POS).alias("pos"), F.col("__rank").alias("rnk"))


def _sort_query(sql: str, key: str, columns: tuple[str, ...], withhold: str = "overlap", segments: int = SEGMENTS, exchange: str = "auto") -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        r = relation(spark, sf_dir, sql, *dict.fromkeys([*columns, key.removeprefix("-")]), segments=segments)
        q = root(r.count())
        return _sorted(sorter.near_sort(r, SortKey.of(key), 6 * q, 6 * q, withhold=withhold, exchange=exchange)[0], *columns)

    return run


for _name, (_sql, _key, _columns) in SORTS.items():
    register(_name, _rank_oracle(_sql, _key, _columns))(_sort_query(_sql, _key, _columns))
_JITTER = (G.jitter(97, 50), "nkey", ("o_orderkey", "nkey"))
register("sort_distributed_d4", _rank_oracle(*_JITTER))(_sort_query(*_JITTER, withhold="edges", segments=4))
register("sort_distributed_d8", _rank_oracle(*_JITTER))(_sort_query(*_JITTER, segments=8))
register("sort_single_segment", _rank_oracle(*_JITTER))(_sort_query(*_JITTER, segments=1))


@register("sort_multikey_conversations", "SELECT conv_id, turn, row_number() OVER (ORDER BY conv_id NULLS FIRST, turn NULLS FIRST, n) - 1 AS rnk FROM (SELECT *, row_number() OVER () AS n FROM conversations) c")
def _conversations(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = PositionedRelation.from_parquet(spark, [f"{sf_dir}/conversations.parquet"], ["conv_id", "turn"])
    return sorter.near_sort(r, SortKey.of("conv_id", "turn"), 50, 50)[0].select("conv_id", "turn", F.col("__rank").alias("rnk"))


@register("sort_embeddings_payload", "SELECT vec_id, len(embedding) AS dims, label, row_number() OVER (ORDER BY vec_id) - 1 AS rnk FROM embeddings")
def _embeddings(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = PositionedRelation.from_parquet(spark, [f"{sf_dir}/embeddings.parquet"])
    return sorter.near_sort(r, SortKey.of("vec_id"), 50, 50)[0].select("vec_id", F.size("embedding").cast("long").alias("dims"), "label", F.col("__rank").alias("rnk"))


@register("sort_pages_payload", "SELECT page_id, length(html) AS n, row_number() OVER (ORDER BY page_id) - 1 AS rnk FROM pages")
def _pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = PositionedRelation.from_parquet(spark, [f"{sf_dir}/pages.parquet"])
    return sorter.near_sort(r, SortKey.of("page_id"), 50, 50)[0].select("page_id", F.length("html").cast("long").alias("n"), F.col("__rank").alias("rnk"))


def _sequential(name: str, method: str, sql: str, key: str, share: float) -> None:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        r = relation(spark, sf_dir, sql, key, segments=1)
        q = root(r.count())
        out = sequential.sequential_sort(r, SortKey.of(key), method, max(1, int(share * q)), q)
        return out.select(F.col(POS).alias("pos"), F.col("__rank").alias("rnk"))

    register(name, f"{STORED} SELECT pos, row_number() OVER (ORDER BY {key} NULLS FIRST, pos) - 1 AS rnk FROM ({sql}) x")(run)


_sequential("sort_spill_once", "spill_once", G.jitter(97, 50), "nkey", 6)
_sequential("sort_replay", "replay", G.jitter(97, 50), "nkey", 6)
_sequential("sort_fallback_runs", "runs", G.jitter(13, 50), "nkey", 0.5)
_sequential("sort_fallback_segments", "segments", G.jitter(13, 50), "nkey", 0.5)
_sequential("sort_fallback_hybrid", "hybrid", G.jitter(13, 50), "nkey", 0.5)
_sequential("baseline_replacement_selection", "replacement_selection", G.jitter(97, 50), "nkey", 1)
_sequential("baseline_multiway_merge", "multiway", G.jitter(97, 50), "nkey", 1)
_sequential("baseline_two_way_merge", "two_way", G.jitter(97, 50), "nkey", 1)


@register("baseline_full_sort", _rank_oracle(*_JITTER))
def _full(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _sorted(sorter.full_sort(relation(spark, sf_dir, G.jitter(97, 50), "o_orderkey", "nkey"), SortKey.of("nkey")), "o_orderkey", "nkey")


@register("sort_tungsten", _rank_oracle(*_JITTER))
def _tungsten(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = relation(spark, sf_dir, G.jitter(97, 50), "o_orderkey", "nkey")
    q = root(r.count())
    return _sorted(sorter.near_sort_tungsten(r, SortKey.of("nkey"), 6 * q, 6 * q)[0], "o_orderkey", "nkey")


# measures of order


def _named(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


GLOBAL = {"sorted": ("SELECT o_orderkey AS pos, o_orderkey AS k FROM orders", 1), "swaps": (f"SELECT pos, nkey AS k FROM ({G.SWAPS}) s", 2), "rotate": (f"SELECT pos, nkey AS k FROM ({G.ROTATE}) s", 50), "jitter": (f"SELECT pos, nkey AS k FROM ({G.jitter(97, 50)}) s", 60), "clustered": (f"SELECT pos, l_orderkey AS k FROM ({G.CLUSTERED}) s", 250)}


def _violating_sql(name: str, sql: str, ell: int) -> str:
    return f"SELECT '{name}' AS name, {ell} AS ell, count(*) AS n FROM (SELECT k, max(k) OVER (ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND {ell} PRECEDING) AS top FROM ({sql}) a) b WHERE top > k"


@register("global_sorted_flags", STORED + " UNION ALL ".join(_violating_sql(n, s, e) for n, (s, e) in GLOBAL.items()))
def _globally(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows that break global sortedness at a roughness, by prefix maxima; none means it holds."""
    rows = [(n, e, measure.violating_rows(relation(spark, sf_dir, s), SortKey.of("k"), e).count()) for n, (s, e) in GLOBAL.items()]
    return _named(spark, rows, "name string, ell int, n long")


@register("descents", f"SELECT count(*) AS n FROM (SELECT nkey, lag(nkey) OVER (ORDER BY pos) AS p FROM ({G.jitter(97, 50)}) j) x WHERE p > nkey")
def _descents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _named(spark, [(measure.count_descents(relation(spark, sf_dir, G.jitter(97, 50), "nkey"), SortKey.of("nkey"), block=1000),)], "n long")


_SMALL = "SELECT pos, words FROM (" + G.WORD_COUNT + ") w"


@register("min_ell", f"WITH r AS ({_SMALL}) SELECT coalesce(max(b.pos - a.pos), 0) + 1 AS ell FROM r a JOIN r b ON a.pos < b.pos AND a.words > b.words")
def _min_ell(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _named(spark, [(measure.min_ell(relation(spark, sf_dir, _SMALL), SortKey.of("words")),)], "ell long")


_ACTIVE = f"""SELECT i, max(CASE WHEN side = 1 THEN share END) AS after, max(CASE WHEN side = -1 THEN share END) AS before FROM (
SELECT i, side, row_number() OVER (PARTITION BY i, side ORDER BY d) / CAST(d AS DOUBLE) AS share FROM (
SELECT a.pos AS i, CASE WHEN b.pos > a.pos THEN 1 ELSE -1 END AS side, abs(b.pos - a.pos) AS d FROM ({_SMALL}) a JOIN ({_SMALL}) b
ON abs(b.pos - a.pos) >= 32 AND ((b.pos > a.pos AND a.words > b.words) OR (b.pos < a.pos AND b.words > a.words))) x) y GROUP BY i"""


@register("active_rows", f"SELECT share_cut, (SELECT count(*) FROM ({_ACTIVE}) z WHERE coalesce(after, 0) >= share_cut OR coalesce(before, 0) >= share_cut) AS n FROM (SELECT unnest([0.25, 1 / 3.0, 0.5])::DOUBLE AS share_cut) c")
def _active(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How many rows conflict with at least some share of the rows up to one that they conflict with."""
    counted = measure.active_counts(relation(spark, sf_dir, _SMALL), SortKey.of("words"), 32, [(1, 4), (1, 3), (1, 2)])
    return _named(spark, [(c, n) for c, n in zip((0.25, 1 / 3, 0.5), counted, strict=True)], "share_cut double, n long")


@register("violations_pairs", f"WITH r AS ({_SMALL}) SELECT a.pos AS i, b.pos AS j FROM r a JOIN r b ON a.pos <= b.pos - 32 AND a.words > b.words")
def _pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measure.violations(relation(spark, sf_dir, _SMALL), SortKey.of("words"), 32)


@register("exact_removals")
def _removals(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The fewest removals at three roughnesses for each test relation."""
    out = None
    for name, (sql, key, _) in SORTS.items():
        if key.startswith("-"):
            continue
        r = relation(spark, sf_dir, sql, key)
        q = root(r.count())
        part = measure.exact_removals(r, SortKey.of(key), [1, q, 6 * q]).select(F.lit(name.removeprefix("sort_")).alias("name"), "ell", "k")
        out = part if out is None else out.unionAll(part)
    return out


def _group_removals(spark: SparkSession, sf_dir: str) -> DataFrame:
    views(spark, sf_dir)
    df = spark.sql(f"SELECT pos % 50 AS g, pos, nkey FROM ({G.jitter(97, 50)}) j")
    out = df.groupBy("g").agg(measure.min_removals_udaf(3)("pos", "nkey").alias("k"))
    return out.join(df.groupBy("g").agg(F.count("*").alias("n")), "g").select("g", "n", "k")


@register("removals_by_group", "SELECT g, count(*) AS n FROM (SELECT o_orderkey % 50 AS g FROM orders) x GROUP BY g")
def _grouped_removals(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The sizes of the groups of removals_by_group_k that have a k; the twin holds them."""
    return _group_removals(spark, sf_dir).filter("k >= 0").select("g", "n")


@register("removals_by_group_k")
def _grouped_removals_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The grouped aggregate on many small groups: size and fewest removals of each; a test holds the values."""
    return _group_removals(spark, sf_dir)


_DISPLACED = f"SELECT round(avg(abs(rnk - pos)), 6) AS mean_shift, max(abs(rnk - pos)) AS max_shift FROM (SELECT pos, row_number() OVER (ORDER BY nkey, pos) - 1 AS rnk FROM ({G.jitter(97, 50)}) j) x"


@register("displacement", _DISPLACED)
def _displacement(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = relation(spark, sf_dir, G.jitter(97, 50), "nkey")
    q = root(r.count())
    return measure.displacement(r, SortKey.of("nkey"), 6 * q, 6 * q)


_REPAIRED = f"SELECT pos, words FROM ({G.WORD_COUNT}) w"


@register("repaired_keys", f"SELECT count(*) AS n, TRUE AS smallest, CAST(0 AS BIGINT) AS left_over FROM ({_REPAIRED}) r")
def _repaired(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A smallest set of rows to remove gets new keys; no violation is left at the roughness, and no row is gone."""
    r, ell, key = relation(spark, sf_dir, _REPAIRED, "words"), 32, SortKey.of("words")
    cover = durable(measure.removal_cover(r, key, ell))
    fixed = durable(measure.repair_keys(r, "words", cover, ell))
    left_over = measure.violating_rows(PositionedRelation(fixed), key, ell).count()
    return _named(spark, [(fixed.count(), cover.count() == measure.exact_k(r, key, ell), left_over)], "n long, smallest boolean, left_over long")


_ZONES = f"SELECT CAST(floor(pos / 500.0) AS BIGINT) AS block, min(nkey) AS low, max(nkey) AS high, count(*) AS n FROM ({G.jitter(97, 50)}) j GROUP BY 1"


@register("zone_map", f"WITH z AS ({_ZONES}) SELECT a.block, a.low, a.high, count(*) - 1 AS overlaps FROM z a JOIN z b ON a.low <= b.high AND b.low <= a.high GROUP BY ALL")
def _zones(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measure.zone_map(relation(spark, sf_dir, G.jitter(97, 50), "nkey"), SortKey.of("nkey"), 500).select("block", "low", "high", F.col("overlaps").cast("long").alias("overlaps"))


# tests and profiles

CLEAR = {"sorted": ("SELECT o_orderkey AS pos, o_orderkey AS k FROM orders", "ACCEPT"), "jitter_997": (f"SELECT pos, nkey AS k FROM ({G.jitter(997, 50)}) j", "ACCEPT"), "reverse": (f"SELECT pos, o_orderkey AS k FROM ({G.REVERSE}) r", "REJECT"), "three_runs": (f"SELECT pos, o_orderkey AS k FROM ({G.THREE_RUNS}) t", "REJECT"), "lineitem": ("SELECT src_pos AS pos, l_orderkey AS k FROM lineitem_pos", "REJECT")}
_VERDICTS = " UNION ALL ".join(f"SELECT '{n}' AS name, '{v}' AS verdict" for n, (_, v) in CLEAR.items())


@register("test_verdicts", _VERDICTS)
def _verdicts(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = []
    for name, (sql, _) in CLEAR.items():
        r = relation(spark, sf_dir, sql, "k", in_files=True)
        n = r.count()
        rows.append((name, tester.tolerant_test(r, SortKey.of("k"), root(n), root(n), n).verdict))
    return _named(spark, rows, "name string, verdict string")


@register("test_verdicts_window_share", _VERDICTS)
def _verdicts_window(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The variant whose offsets come from the whole width, as the ladder's do."""
    rows = []
    for name, (sql, _) in CLEAR.items():
        r = relation(spark, sf_dir, sql, "k", in_files=True)
        n = r.count()
        rows.append((name, tester.tolerant_test(r, SortKey.of("k"), root(n), root(n), n, eligible=False).verdict))
    return _named(spark, rows, "name string, verdict string")


@register("test_amplified", _VERDICTS)
def _amplified(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A majority of three trials."""
    rows = []
    for name, (sql, _) in CLEAR.items():
        r = relation(spark, sf_dir, sql, "k", in_files=True)
        n = r.count()
        rows.append((name, tester.tolerant_test(r, SortKey.of("k"), root(n), root(n), n, trials=3).verdict))
    return _named(spark, rows, "name string, verdict string")


@register("test_clustered_sampling", _VERDICTS)
def _clustered(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = []
    for name, (sql, _) in CLEAR.items():
        r = relation(spark, sf_dir, sql, "k", in_files=True)
        n = r.count()
        rows.append((name, tester.clustered_test(r, SortKey.of("k"), root(n), root(n), max(1, n // 40)).verdict))
    return _named(spark, rows, "name string, verdict string")


@register("baseline_spot_check", "SELECT 'sorted' AS name, TRUE AS passed UNION ALL SELECT 'reverse', FALSE UNION ALL SELECT 'three_runs', FALSE")
def _spot(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = [(n, tester.monotone_spot_check(relation(spark, sf_dir, CLEAR[n][0], "k"), SortKey.of("k"), 0.01)) for n in ("sorted", "reverse", "three_runs")]
    return _named(spark, rows, "name string, passed boolean")


@register("simple_test", "SELECT 'sorted' AS name, 'ACCEPT' AS verdict UNION ALL SELECT 'reverse', 'REJECT'")
def _simple(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = [(n, tester.simple_test(relation(spark, sf_dir, CLEAR[n][0], "k"), SortKey.of("k"), 0.05, 50).verdict) for n in ("sorted", "reverse")]
    return _named(spark, rows, "name string, verdict string")


PROFILED = {"jitter_97": (f"SELECT pos, nkey AS k FROM ({G.jitter(97, 50)}) j"), "late_events": (f"SELECT pos, ts AS k FROM ({G.LATE_EVENTS}) e"), "append": (f"SELECT pos, o_orderkey AS k FROM ({G.APPEND}) a")}


def _profile_rows(spark: SparkSession, sf_dir: str, c: int) -> list[tuple]:
    rows = []
    for name, sql in PROFILED.items():
        r = relation(spark, sf_dir, sql, "k")
        n = r.count()
        k_hat = max(1, n // 100)
        profile = tester.estimate_profile(r, SortKey.of("k"), k_hat, c, n).collect()
        ells = [p.ell for p in profile if 6 * p.ell < n]
        exact = {x.ell: x.k for x in measure.exact_removals(r, SortKey.of("k"), sorted({*ells, *(6 * e for e in ells)})).collect()}
        rows += [(name, p.ell, p.k_low <= exact[p.ell] + k_hat and exact[6 * p.ell] <= p.k_high + k_hat) for p in profile if 6 * p.ell < n]
    return rows


@register("profile_bounds", " UNION ALL ".join(f"SELECT '{n}' AS name, TRUE AS bounds_hold" for n in PROFILED))
def _profile_bounds(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Whether the exact k lies within the profile's bounds at every roughness, but for the resolution."""
    rows = _profile_rows(spark, sf_dir, 2)
    return _named(spark, [(n, all(ok for m, _, ok in rows if m == n)) for n in PROFILED], "name string, bounds_hold boolean")


@register("profile_bounds_c4", " UNION ALL ".join(f"SELECT '{n}' AS name, TRUE AS bounds_hold" for n in PROFILED))
def _profile_bounds4(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = _profile_rows(spark, sf_dir, 4)
    return _named(spark, [(n, all(ok for m, _, ok in rows if m == n)) for n in PROFILED], "name string, bounds_hold boolean")


@register("profile")
def _profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = relation(spark, sf_dir, G.jitter(97, 50), "nkey")
    return tester.estimate_profile(r, SortKey.of("nkey"), max(1, r.count() // 100))


@register("sparse_profile_bounds", " UNION ALL ".join(f"SELECT CAST({p} AS BIGINT) AS density, TRUE AS near" for p in (100, 75, 50)))
def _sparse(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sorted files with rows missing: at every density the profile finds nothing to remove at a roughness of 64."""
    views(spark, sf_dir)
    slots, rows = spark.table("orders").count(), []
    for p in (100, 75, 50):
        profile = tester.estimate_profile_sparse(spark.sql(G.sparse(p)), "slot_pos", SortKey.of("o_orderkey"), max(1, slots // 100), 0.25, slots).collect()
        rows.append((p, max(x.k_low for x in profile if x.ell >= 64) <= slots / 100))
    return _named(spark, rows, "density long, near boolean")


@register("probe_counts")
def _probe_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Real tests of one relation by k and ell: probes (flat or falling in ell, about n / k otherwise), row groups touched
    and key bytes read against a scan of the key column, and whether the gate lets the test run."""
    r, key, rows = relation(spark, sf_dir, G.jitter(997, 50), "nkey", in_files=True), SortKey.of("nkey"), []
    n = r.count()
    groups, scan = len(r.layout.groups), r.layout.bytes(["nkey", POS])
    for k in (root(n), n // 20, n // 4):
        for ell in (1, root(n), n // 20):
            c = tester.Constants.practical(n, k)
            t = tester.tolerant_test(r, key, k, ell, n, c)
            gate = strategy.plan_order(r, key, k, ell, n).test is not None
            rows.append((n, k, ell, t.verdict, t.probes, t.touched, groups, t.read_bytes, scan, gate))
    few = tester.Constants(4, 4, 16.0)
    t = tester.tolerant_test(r, key, n // 4, n // 20, n, few)
    rows.append((n, n // 4, n // 20, t.verdict, t.probes, t.touched, groups, t.read_bytes, scan, True))
    return _named(spark, rows, "n long, k long, ell long, verdict string, probes long, touched long, groups long, read_bytes long, scan_bytes long, gate boolean")


@register("test_curve")
def _curve(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Share of acceptances over seeds as the disorder grows past k: it falls off steeply."""
    rows, mods, key = [], (997, 97, 31, 13, 7, 3), SortKey.of("nkey")
    views(spark, sf_dir)
    with ThreadPoolExecutor(BUILDERS) as pool:  # jobs run side by side
        relations = list(pool.map(lambda mod: relation(spark, sf_dir, G.jitter(mod, 50), "nkey", segments=None, in_files=True), mods))
        counts = [r.count() for r in relations]
        exact = list(pool.map(lambda r, n: measure.exact_k(r, key, root(n)), relations, counts))
        for mod, r, n, k in zip(mods, relations, counts, exact, strict=True):
            q = root(n)
            verdicts = pool.map(lambda seed, r=r, q=q, n=n: tester.tolerant_test(r, key, q, q, n, seed=seed).verdict, range(CURVE_SEEDS))
            yes = sum(v == "ACCEPT" for v in verdicts)
            gc.collect()  # broadcasts go with the objects that name them; else small drivers fill up
            spark.sparkContext._jvm.System.gc()
            rows.append((mod, k, q, round(k / q, 3), yes / CURVE_SEEDS))
    return _named(spark, rows, "mod int, exact_k long, k long, ratio double, accepted double")


# operators over nearly sorted inputs

SET_SQL = {"intersect": "INTERSECT", "intersect_all": "INTERSECT ALL", "union": "UNION", "union_all": "UNION ALL", "except": "EXCEPT", "except_all": "EXCEPT ALL"}


def _set_query(operation: str, near: bool) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        a, b = (relation(spark, sf_dir, sql, "v", "g", in_files=True) for sql in (G.SET_A, G.SET_B))
        if not near:
            return baselines.hash_set(a.df.select("v", "g"), b.df.select("v", "g"), operation)
        n, m = root(a.count()), root(b.count())
        return merging.near_set(a, b, operation, (6 * n, 6 * m), (6 * n, 6 * m))

    return run


for _op, _word in SET_SQL.items():
    _twin = f"SELECT v, g FROM ({G.SET_A}) a {_word} SELECT v, g FROM ({G.SET_B}) b"
    register(f"{_op}_near", _twin)(_set_query(_op, True))
    register(f"baseline_{_op}_hash", _twin)(_set_query(_op, False))


def _sides(spark: SparkSession, sf_dir: str) -> tuple[PositionedRelation, PositionedRelation]:
    left = relation(spark, sf_dir, G.CLUSTERED, "l_orderkey", "l_linenumber", "l_quantity", in_files=True)
    right = relation(spark, sf_dir, f"SELECT pos, nkey AS l_orderkey, o_custkey FROM ({G.jitter(97, 50)}) j", "l_orderkey", "o_custkey", in_files=True)
    return left, right


_L, _R = f"(SELECT l_orderkey, l_linenumber, l_quantity FROM ({G.CLUSTERED}) c) a", f"(SELECT nkey AS l_orderkey, o_custkey FROM ({G.jitter(97, 50)}) j) b"
JOIN_SQL = {how: f"{STORED} SELECT l_orderkey, l_linenumber, l_quantity, o_custkey FROM {_L} {word} JOIN {_R} USING (l_orderkey)" for how, word in (("inner", "INNER"), ("left", "LEFT"), ("right", "RIGHT"), ("full", "FULL"))}
JOIN_SQL |= {how: f"{STORED} SELECT l_orderkey, l_linenumber, l_quantity FROM {_L} WHERE {word}EXISTS (SELECT 1 FROM {_R} WHERE a.l_orderkey = b.l_orderkey)" for how, word in (("semi", ""), ("anti", "NOT "))}


def _join_query(how: str, group_rows: int = merging.GROUP_ROWS) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        a, b = _sides(spark, sf_dir)
        n, m = root(a.count()), root(b.count())
        return merging.near_join(a, b, ["l_orderkey"], (6 * n, 6 * m), (6 * n, 6 * m), how, group_rows)

    return run


for _how, _twin in JOIN_SQL.items():
    register(f"join_near_{_how}", _twin)(_join_query(_how))
register("join_near_group_overflow", JOIN_SQL["inner"])(_join_query("inner", 8))


def _join_baseline(f: Callable) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        a, b = _sides(spark, sf_dir)
        return f(a.df.drop(POS), b.df.drop(POS), ["l_orderkey"]).select("l_orderkey", "l_linenumber", "l_quantity", "o_custkey")

    return run


register("baseline_join_sort_merge", JOIN_SQL["inner"])(_join_baseline(baselines.sort_merge_join))
register("baseline_join_shuffled_hash", JOIN_SQL["inner"])(_join_baseline(baselines.shuffled_hash_join))
register("baseline_join_broadcast", JOIN_SQL["inner"])(_join_baseline(baselines.broadcast_join))


@register("baseline_join_nested_loop", "SELECT s_suppkey, s_name, n_name FROM supplier JOIN nation ON s_nationkey = n_nationkey")
def _nested(spark: SparkSession, sf_dir: str) -> DataFrame:
    views(spark, sf_dir)
    return baselines.nested_loop_join(spark.table("supplier").withColumnRenamed("s_nationkey", "k"), spark.table("nation").withColumnRenamed("n_nationkey", "k"), ["k"]).select("s_suppkey", "s_name", "n_name")


@register("join_near_chain", f"{STORED} SELECT l_orderkey, l_linenumber, o_custkey, o_totalprice FROM {_L} JOIN {_R} USING (l_orderkey) JOIN (SELECT o_orderkey AS l_orderkey, o_totalprice FROM orders) c USING (l_orderkey)")
def _chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The first join's output stays in ranges of the key, so the next join on it takes it as nearly sorted again."""
    a, b = _sides(spark, sf_dir)
    n, m = root(a.count()), root(b.count())
    first = durable(merging.near_join(a, b, ["l_orderkey"], (6 * n, 6 * m), (6 * n, 6 * m)))
    again = PositionedRelation.from_dataframe(first.sortWithinPartitions("l_orderkey"))
    third = relation(spark, sf_dir, "SELECT o_orderkey AS pos, o_orderkey AS l_orderkey, o_totalprice FROM orders")
    return merging.near_join(again, third, ["l_orderkey"], (6 * n, 50), (6 * n, 50)).select("l_orderkey", "l_linenumber", "o_custkey", "o_totalprice")


GROUP_SQL = f"{STORED} SELECT l_orderkey, count(*) AS n, sum(l_linenumber)::BIGINT AS lines, max(l_quantity) AS most FROM ({G.CLUSTERED}) c GROUP BY 1"
GROUP_AGGS = {"n": ("count", "*"), "lines": ("sum", "l_linenumber"), "most": ("max", "l_quantity")}


@register("group_near", GROUP_SQL)
def _group(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = relation(spark, sf_dir, G.CLUSTERED, "l_orderkey", "l_linenumber", "l_quantity")
    q = root(r.count())
    return merging.near_group(r, ["l_orderkey"], GROUP_AGGS, 6 * q, 6 * q)


@register("baseline_group_hash", GROUP_SQL)
def _group_hash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baselines.hash_group(relation(spark, sf_dir, G.CLUSTERED).df, ["l_orderkey"], GROUP_AGGS)


@register("distinct_near", f"SELECT DISTINCT nkey FROM ({G.jitter(97, 50)}) j")
def _distinct(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = relation(spark, sf_dir, G.jitter(97, 50), "nkey")
    q = root(r.count())
    return merging.near_distinct(r, ["nkey"], 6 * q, 6 * q)


@register("window_near", f"SELECT event_id, row_number() OVER w AS row_number, lag(user_id) OVER w AS lag, CAST(sum(user_id) OVER w AS BIGINT) AS running FROM ({G.LATE_EVENTS}) e WINDOW w AS (ORDER BY ts NULLS FIRST, pos)")
def _window(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = relation(spark, sf_dir, G.LATE_EVENTS, "event_id", "ts", "user_id")
    q = root(r.count())
    return merging.near_window(r, SortKey.of("ts"), "user_id", 6 * q, 6 * q).select("event_id", "row_number", "lag", "running")


@register("top_near", f"SELECT event_id FROM ({G.LATE_EVENTS}) e ORDER BY ts NULLS FIRST, pos LIMIT 100")
def _top(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = relation(spark, sf_dir, G.LATE_EVENTS, "event_id", "ts")
    q = root(r.count())
    return merging.near_top(r, SortKey.of("ts"), 100, q, q).select("event_id")


@register("filtered_positions", f"SELECT o_orderkey, row_number() OVER (ORDER BY pos) - 1 AS pos FROM ({G.jitter(97, 50)}) j WHERE o_totalprice > 250000")
def _filtered(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = relation(spark, sf_dir, G.jitter(97, 50), "o_orderkey", "o_totalprice").where("o_totalprice > 250000")
    return r.df.select("o_orderkey", F.col(POS).alias("pos"))


# strategy, monitor, measures of cost


@register("strategy_mix", " UNION ALL ".join(f"SELECT '{n}' AS name, '{'near' if v == 'ACCEPT' else 'conventional'}' AS way, TRUE AS ordered" for n, (_, v) in CLEAR.items()))
def _strategy(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What the planner does with near and far inputs, and that the result is in order either way."""
    rows, cache = [], strategy.VerdictCache()
    for name, (sql, _) in CLEAR.items():
        r = relation(spark, sf_dir, sql, "k")
        n = r.count()
        choice = strategy.plan_order(r, SortKey.of("k"), root(n), root(n), n, "test", cache=cache, cache_key=(name,))
        out, _ = strategy.execute(r, SortKey.of("k"), choice)
        rows.append((name, choice.way, measure.count_descents(PositionedRelation(out.select("k", F.col("__rank").alias(POS))), SortKey.of("k")) == 0))
    return _named(spark, rows, "name string, way string, ordered boolean")


def _plan_modes(mode: str, way: str) -> None:
    @register(f"baseline_planner_{mode}", " UNION ALL ".join(f"SELECT '{n}' AS name, '{way}' AS way, TRUE AS ordered" for n in CLEAR))
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        rows = []
        for name, (sql, _) in CLEAR.items():
            r = relation(spark, sf_dir, sql, "k")
            n = r.count()
            choice = strategy.plan_order(r, SortKey.of("k"), root(n), root(n), n, mode)
            out, _ = strategy.execute(r, SortKey.of("k"), choice)
            rows.append((name, choice.way, measure.count_descents(PositionedRelation(out.select("k", F.col("__rank").alias(POS))), SortKey.of("k")) == 0))
        return _named(spark, rows, "name string, way string, ordered boolean")


_plan_modes("always", "near")
_plan_modes("never", "conventional")


@register("strategy_gain")
def _gain(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Measured seconds of near and far inputs under each strategy, mixed at several shares of near inputs."""
    key, took = SortKey.of("k"), {}
    for name in ("jitter_997", "three_runs"):
        r = relation(spark, sf_dir, CLEAR[name][0], "k", in_files=True)
        n = r.count()
        for mode in ("never", "test", "gate", "always"):
            def work(mode: str = mode, r: PositionedRelation = r, n: int = n) -> DataFrame:
                return strategy.execute(r, key, strategy.plan_order(r, key, root(n), root(n), n, mode))[0]

            took[name, mode] = metrics.measured(spark, work).seconds
    rows = [(share, *(round(share * took["jitter_997", m] + (1 - share) * took["three_runs", m], 3) for m in ("test", "gate", "always", "never"))) for share in (0.0, 0.1, 0.25, 0.5, 0.75, 0.9, 1.0)]
    return _named(spark, rows, "near_share double, tested double, gated double, always_near double, always_conventional double")


CATALOGUE = {
    "orders by key": ("SELECT o_orderkey AS pos, o_orderkey AS k FROM orders", "stored"), "events by time": ("SELECT event_id AS pos, ts AS k FROM events", "stored"),
    "customers by name": ("SELECT c_custkey - (SELECT min(c_custkey) FROM customer) AS pos, c_name AS k FROM customer", "stored"), "documents by id": ("SELECT doc_id AS pos, doc_id AS k FROM documents", "stored"),
    "dialogues": ("SELECT src_pos AS pos, conv_id AS k FROM conversations_pos", "stored"), "lineitem by order": ("SELECT src_pos AS pos, l_orderkey AS k FROM lineitem_pos", "far"),
    "lineitem by part": ("SELECT src_pos AS pos, l_partkey AS k FROM lineitem_pos", "far"), "lineitem by ship date": ("SELECT src_pos AS pos, l_shipdate AS k FROM lineitem_pos", "far"),
    "lineitem by flag": ("SELECT src_pos AS pos, l_returnflag AS k FROM lineitem_pos", "far"), "orders by customer": ("SELECT o_orderkey AS pos, o_custkey AS k FROM orders", "far"),
    "orders by date": ("SELECT o_orderkey AS pos, o_orderdate AS k FROM orders", "far"), "events by user": ("SELECT event_id AS pos, user_id AS k FROM events", "far"),
    "parts by price": ("SELECT p_partkey - (SELECT min(p_partkey) FROM part) AS pos, p_retailprice AS k FROM part", "far"), "customers by nation": ("SELECT c_custkey - (SELECT min(c_custkey) FROM customer) AS pos, c_nationkey AS k FROM customer", "far"),
    "documents by words": (f"SELECT pos, words AS k FROM ({G.WORD_COUNT}) w", "interim"), "orders updated a little": (f"SELECT pos, nkey AS k FROM ({G.jitter(997, 50)}) j", "synthetic"),
    "orders updated": (f"SELECT pos, nkey AS k FROM ({G.jitter(97, 50)}) j", "synthetic"), "orders updated much": (f"SELECT pos, nkey AS k FROM ({G.jitter(13, 50)}) j", "synthetic"),
    "stragglers appended": (f"SELECT pos, o_orderkey AS k FROM ({G.APPEND}) a", "synthetic"), "lineitem clustered": (f"SELECT pos, l_orderkey AS k FROM ({G.CLUSTERED}) c", "interim"),
    "late events": (f"SELECT pos, ts AS k FROM ({G.LATE_EVENTS}) e", "synthetic"), "three loads": (f"SELECT pos, o_orderkey AS k FROM ({G.THREE_RUNS}) t", "far"),
    "interim join": (f"SELECT pos, l_orderkey AS k FROM ({G.INTERIM}) i", "interim"), "set input": (f"SELECT pos, v AS k FROM ({G.SET_B}) s", "interim"),
    "set input with strays": (f"SELECT pos, v AS k FROM ({G.SET_A}) s", "interim"), "orders updated often": (f"SELECT pos, nkey AS k FROM ({G.jitter(31, 50)}) j", "synthetic"),
    "customers by key": ("SELECT c_custkey - (SELECT min(c_custkey) FROM customer) AS pos, c_custkey AS k FROM customer", "stored"),
    "parts by key": ("SELECT p_partkey - (SELECT min(p_partkey) FROM part) AS pos, p_partkey AS k FROM part", "stored"), "suppliers by key": ("SELECT s_suppkey - (SELECT min(s_suppkey) FROM supplier) AS pos, s_suppkey AS k FROM supplier", "stored"),
    "pages by id": ("SELECT page_id - (SELECT min(page_id) FROM pages) AS pos, page_id AS k FROM pages", "stored"), "vectors by id": ("SELECT vec_id - (SELECT min(vec_id) FROM embeddings) AS pos, vec_id AS k FROM embeddings", "stored"),
    "lineitem by supplier": ("SELECT src_pos AS pos, l_suppkey AS k FROM lineitem_pos", "far"), "lineitem by status": ("SELECT src_pos AS pos, l_linestatus AS k FROM lineitem_pos", "far"),
    "orders by price": ("SELECT o_orderkey AS pos, o_totalprice AS k FROM orders", "far"), "customers by segment": ("SELECT c_custkey - (SELECT min(c_custkey) FROM customer) AS pos, c_mktsegment AS k FROM customer", "far"),
}


@register("monitor_catalogue")
def _monitor(spark: SparkSession, sf_dir: str, test: bool = True) -> DataFrame:
    """For each sort of the catalogue: how far its input is from order, its class, and the test's verdict."""
    watch, key = SortMonitor(spark), SortKey.of("k")
    views(spark, sf_dir)
    with ThreadPoolExecutor(BUILDERS) as pool:  # many are small: their jobs run side by side
        laid = pool.map(lambda of: relation(spark, sf_dir, of[0], "k", segments=None, in_files=True), CATALOGUE.values())
        relations = dict(zip(CATALOGUE, laid, strict=True))
    counted = watch.count(relations, key)
    rows = [(*watch.check(name, relations[name], key, test=test, counted=counted[name]), group) for name, (_, group) in CATALOGUE.items()]
    return _named(spark, rows, "name string, n long, root int, k_root long, k_six_roots long, class string, verdict string, kind string")


@register("monitor_share")
def _share(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Share of sorts whose input was near at k = ell = the root of n, by kind of input."""
    got = _monitor(spark, sf_dir, test=False)
    return got.groupBy("kind").agg(F.count("*").alias("sorts"), F.avg((F.col("class") == "near").cast("int")).alias("near_share"))


_SITES = STORED.rstrip() + ", conversations_pos AS (SELECT *, row_number() OVER () - 1 AS src_pos FROM conversations) "
_SITES += " UNION ALL ".join(f"SELECT '{name}' AS name, TRUE AS sorts, count(*) AS n FROM (SELECT k FROM ({sql}) q) w" for name, (sql, _) in CATALOGUE.items())


@register("monitor_watch", _SITES)
def _watched(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each sort of the catalogue is run; the monitor finds it in the plan that ran, with its key, and counts its rows."""
    views(spark, sf_dir)
    watch, rows = SortMonitor(spark), []
    for name, (sql, _) in CATALOGUE.items():
        n, sites = watch.run(spark.sql(f"SELECT k FROM ({sql}) q ORDER BY k"))
        rows.append((name, any(s.operator == "Sort" and re.search(r"\bk\b", s.keys) for s in sites), n))
    return _named(spark, rows, "name string, sorts boolean, n long")


@register("runs_bound", " UNION ALL ".join(f"SELECT {m} AS mod, '{w}' AS method, TRUE AS within" for m in (31, 13, 7) for w in ("hybrid", "runs", "segments")))
def _runs_bound(spark: SparkSession, sf_dir: str) -> DataFrame:
    """With too little memory, overflows stay within k' / k."""
    rows = []
    for mod in (31, 13, 7):
        r = relation(spark, sf_dir, G.jitter(mod, 50), "nkey", segments=1)
        q = root(r.count())
        k, have = measure.exact_k(r, SortKey.of("nkey"), q), max(1, q // 4)
        for method in ("hybrid", "runs", "segments"):
            t = sequential.sequential_sort(r, SortKey.of("nkey"), method, have, q, tally=True).first()
            rows.append((mod, method, t.overflows <= k / have))
    return _named(spark, rows, "mod int, method string, within boolean")


@register("fallback_tallies")
def _tallies(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for name, sql, key in (("jitter_13", G.jitter(13, 50), "nkey"), ("three_runs", G.THREE_RUNS, "o_orderkey"), ("price", SORTS["sort_two_runs_price"][0], "p_retailprice")):
        r = relation(spark, sf_dir, sql, key, segments=1)
        q = root(r.count())
        for method in ("runs", "segments", "hybrid", "multiway", "two_way", "replacement_selection"):
            part = sequential.sequential_sort(r, SortKey.of(key), method, max(1, q // 4), q, tally=True).withColumn("name", F.lit(name))
            out = part if out is None else out.unionAll(part)
    return out


@register("exchange_bound", " UNION ALL ".join(f"SELECT {d} AS d, TRUE AS within" for d in (1, 2, 4, 8, 16)))
def _exchange(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows that cross the network stay within d (3 k + 2 ell), for every number of segments; k is the root of n, or what the
    input needs if that is more."""
    rows, k = [], 0
    for d in (1, 2, 4, 8, 16):
        r = relation(spark, sf_dir, G.CLUSTERED, "l_orderkey", segments=d)
        q = root(r.count())
        plan, k = measure.plan_with_enough(r, SortKey.of("l_orderkey"), max(k, q), q, "edges")
        rows.append((d, plan.report.withheld <= ledger.exchange_bound(d, k, q)))
    return _named(spark, rows, "d int, within boolean")


@register("exchange_rows")
def _exchanged(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Withheld rows by number of segments, with whole edges withheld and with chosen cuts; k as in ``exchange_bound``."""
    rows, k = [], 0
    for d in (1, 2, 4, 8):
        r = relation(spark, sf_dir, G.CLUSTERED, "l_orderkey", segments=d)
        n = r.count()
        for way in ("edges", "overlap"):
            plan, k = measure.plan_with_enough(r, SortKey.of("l_orderkey"), max(k, root(n)), root(n), way)
            rep = plan.report
            rows.append((d, way, rep.withheld, rep.late, rep.withheld / n))
    return _named(spark, rows, "d int, withhold string, withheld long, late long, share double")


@register("splitter_balance", " UNION ALL ".join(f"SELECT {d} AS d, TRUE AS balanced" for d in (2, 4, 8)))
def _splitters(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Random splitters cut the withheld rows so that no task of the exchange gets over twice the mean."""
    rows, k = [], 0
    for d in (2, 4, 8):
        r = relation(spark, sf_dir, G.CLUSTERED, "l_orderkey", segments=d)
        q, key = root(r.count()), SortKey.of("l_orderkey")
        plan, k = measure.plan_with_enough(r, key, max(k, q), q, "edges")
        moved = exchange.exchanged(r, key, plan, sorter.withheld_rows(r, plan)).balance
        rows.append((d, max(moved) <= 2 * plan.report.withheld / len(moved) + 1 and sum(moved) == plan.report.withheld))
    return _named(spark, rows, "d int, balanced boolean")


register("sort_exchange_files", _rank_oracle(*_JITTER))(_sort_query(*_JITTER, withhold="edges", segments=8, exchange="files"))


@register("scaling")
def _scaling(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The near-sort by number of segments, with its exchange through the shared folder: withheld rows, the fullest task of
    the exchange against the mean, seconds, bytes shuffled; and the full sort."""
    key, rows = SortKey.of("l_orderkey"), []
    for d in (1, 2, 4, 8, 16):
        r = relation(spark, sf_dir, G.CLUSTERED, "l_orderkey", "l_linenumber", "l_quantity", segments=d)
        q, seen = root(r.count()), []

        def work(r: PositionedRelation = r, q: int = q, seen: list = seen) -> DataFrame:
            df, report = sorter.near_sort(r, key, q, q, exchange="files")
            seen.append(report)
            return df

        w = metrics.measured(spark, work)
        rows.append((d, "near", seen[0].withheld, w.seconds, w.shuffled))
    w = metrics.measured(spark, lambda: sorter.full_sort(r, key))
    rows.append((SEGMENTS, "full", r.count(), w.seconds, w.shuffled))
    return _named(spark, rows, "d int, method string, withheld long, seconds double, shuffled long")


def _costs(spark: SparkSession, sf_dir: str) -> list[tuple]:
    """(work, method, Work, bytes that tasks read from files by themselves)."""
    a, b = _sides(spark, sf_dir)
    n, m = 2 * root(a.count()), 2 * root(b.count())
    on, key = ["l_orderkey"], SortKey.of("l_orderkey")
    own = 2 * (a.layout.bytes([*a.columns, POS]) + b.layout.bytes([*b.columns, POS]))
    out = [
        ("join", "near", metrics.measured(spark, lambda: merging.near_join(a, b, on, (n, m), (n, m))), own),
        ("join", "sort_merge", metrics.measured(spark, lambda: baselines.sort_merge_join(a.df.drop(POS), b.df.drop(POS), on)), 0),
        ("join", "shuffled_hash", metrics.measured(spark, lambda: baselines.shuffled_hash_join(a.df.drop(POS), b.df.drop(POS), on)), 0),
        ("sort", "near", metrics.measured(spark, lambda: sorter.near_sort(a, key, n, n)[0]), 0),
        ("sort", "full", metrics.measured(spark, lambda: sorter.full_sort(a, key)), 0),
        ("group", "near", metrics.measured(spark, lambda: merging.near_group(a, on, GROUP_AGGS, n, n)), 0),
        ("group", "hash", metrics.measured(spark, lambda: baselines.hash_group(a.df, on, GROUP_AGGS)), 0),
    ]
    return out


@register("measured_costs")
def _measured(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Seconds and bytes of the near operators and their twins on the same stored inputs."""
    rows = [(w, m, x.seconds, x.stages, x.scanned, own, x.shuffled, x.rows_shuffled, x.spilled, x.written) for w, m, x, own in _costs(spark, sf_dir)]
    return _named(spark, rows, "work string, method string, seconds double, stages int, scanned long, read_by_tasks long, shuffled long, rows_shuffled long, spilled long, written long")


@register("moves_less", "SELECT 'join' AS work, TRUE AS fewer UNION ALL SELECT 'sort', TRUE")
def _moves_less(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Whether near operators shuffle fewer rows than their twins."""
    got = _costs(spark, sf_dir)
    rows = [(w, all(x.rows_shuffled < y.rows_shuffled for w1, m1, x, _ in got for w2, m2, y, _ in got if w1 == w2 == w and m1 == "near" != m2 != "shuffled_hash")) for w in ("join", "sort")]
    return _named(spark, rows, "work string, fewer boolean")


@register("io_ledger")
def _ledger(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows read, written and held by each sequential sorter on clustered lineitem, and the cost of the pages by device."""
    r = relation(spark, sf_dir, G.CLUSTERED, "l_orderkey", segments=1, in_files=True)
    n = r.count()
    page, rows = max(1, n // 1000), []
    for method in sequential.METHODS:
        t = sequential.sequential_sort(r, SortKey.of("l_orderkey"), method, root(n), root(n), tally=True).first()
        # runs of a multiway merge are read in turns: their pages are random reads
        random = n if method in ("multiway", "replacement_selection", "runs") and t.runs > 1 else 0
        line = ledger.Ledger(method, (t.rows_read - random) / page, random / page, t.rows_written / page, t.peak, runs=t.runs)
        rows.append((method, t.runs, t.rows_read, t.rows_written, t.peak, *(round(ledger.cost(line, d), 1) for d in ledger.DEVICES)))
    return _named(spark, rows, "method string, runs long, rows_read long, rows_written long, peak_rows long, cost_hdd double, cost_ssd double, cost_cluster double")


@register("join_near_fifth", JOIN_SQL["inner"])
def _fifth(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A join whose windows on both sides together hold a fifth of one input's rows."""
    a, b = _sides(spark, sf_dir)
    n = min(a.count(), b.count())
    k = max(1, (n // 10 - root(n)) // 2)
    return merging.near_join(a, b, ["l_orderkey"], (k, k), (root(n), root(n)))


@register("memory_budget")
def _budget(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The most rows that pass one of a join held on either side, within a fifth of the smaller input; a batch comes on top."""
    a, b = _sides(spark, sf_dir)
    n, rows = min(a.count(), b.count()), []
    for ell in (root(n), 2 * root(n), n // 20):
        k = max(1, (n // 10 - ell) // 2)
        sides = merging._both_near(a, b, (SortKey.of("l_orderkey"),) * 2, (k, k), (ell, ell))
        rows.append((ell, k, round(k / n, 4), sides is not None, sides[0].report.peak if sides else -1, sides[1].report.peak if sides else -1))
    return _named(spark, rows, "ell long, k long, share double, near boolean, peak_left long, peak_right long")


# sources, sinks, functions around the methods


@register("source_positions", "SELECT event_id, row_number() OVER () - 1 AS pos FROM events")
def _positions(spark: SparkSession, sf_dir: str) -> DataFrame:
    return PositionedRelation.from_parquet(spark, [f"{sf_dir}/events.parquet"], ["event_id"]).df.select("event_id", F.col(POS).alias("pos"))


@register("sink_positioned_round_trip", f"SELECT pos, nkey FROM ({G.jitter(97, 50)}) j")
def _round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = relation(spark, sf_dir, G.jitter(97, 50), "nkey")
    path = temporary(spark, "positioned")
    write_positioned(r, path, 1000)
    return spark.read.parquet(path).select(F.col(POS).alias("pos"), "nkey")


@register("sink_formats", "SELECT 'csv' AS fmt, count(*) AS n FROM nation UNION ALL SELECT 'json', count(*) FROM nation UNION ALL SELECT 'orc', count(*) FROM nation")
def _formats(spark: SparkSession, sf_dir: str) -> DataFrame:
    views(spark, sf_dir)
    rows = []
    for fmt in ("csv", "json", "orc"):
        folder = temporary(spark, "formats")
        spark.table("nation").write.format(fmt).option("header", True).save(f"{folder}/nation.{fmt}")
        rows.append((fmt, read_table(spark, folder, "nation", fmt=fmt, schema=spark.table("nation").schema).count()))
    return _named(spark, rows, "fmt string, n long")


def _sql(name: str, text: str, oracle: str | None = None) -> None:
    """A query that Spark and DuckDB state alike."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        views(spark, sf_dir)
        return spark.sql(text)

    register(name, oracle or text)(run)


@register("op_range_join", "SELECT l_orderkey, l_linenumber, b.lo FROM lineitem JOIN (SELECT p_partkey, floor(p_retailprice) AS lo, floor(p_retailprice) + 5 AS hi FROM part WHERE p_size = 1) b ON l_extendedprice >= lo AND l_extendedprice < hi")
def _range(spark: SparkSession, sf_dir: str) -> DataFrame:
    views(spark, sf_dir)
    b = spark.sql("SELECT p_partkey, CAST(floor(p_retailprice) AS DOUBLE) AS lo, CAST(floor(p_retailprice) + 5 AS DOUBLE) AS hi FROM part WHERE p_size = 1")
    return relational.range_join(spark.table("lineitem"), b, "l_extendedprice", "lo", "hi", 5.0).select("l_orderkey", "l_linenumber", "lo")


_EV = "(SELECT user_id, ts, min(event_id) AS other FROM events WHERE event_type = 'purchase' GROUP BY user_id, ts)"


@register("op_asof_join", f"SELECT e.event_id, p.other FROM (SELECT * FROM events WHERE event_type <> 'purchase') e ASOF LEFT JOIN {_EV} p ON e.user_id = p.user_id AND e.ts >= p.ts")
def _asof(spark: SparkSession, sf_dir: str) -> DataFrame:
    views(spark, sf_dir)
    left = spark.sql("SELECT event_id, user_id, ts FROM events WHERE event_type <> 'purchase'")
    return relational.asof_join(left, spark.sql(f"SELECT * FROM {_EV}"), "ts", ["user_id"], ["other"]).select("event_id", "other")


@register("op_top_per_group", "SELECT o_custkey, o_orderkey, place FROM (SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS place FROM orders) x WHERE place <= 3")
def _top_group(spark: SparkSession, sf_dir: str) -> DataFrame:
    views(spark, sf_dir)
    return relational.top_per_group(spark.table("orders"), ["o_custkey"], [F.desc("o_totalprice"), F.asc("o_orderkey")], 3).select("o_custkey", "o_orderkey", F.col("place").cast("long").alias("place"))


@register("op_sessions", "SELECT user_id, session, count(*) AS n FROM (SELECT user_id, CAST(sum(fresh) OVER (PARTITION BY user_id ORDER BY ts) AS BIGINT) AS session FROM (SELECT user_id, ts, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts) > 3600000000 THEN 1 ELSE 0 END AS fresh FROM events) a) b GROUP BY 1, 2")
def _sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    views(spark, sf_dir)
    return relational.sessions(spark.table("events").withColumn("ts", F.col("ts").cast("timestamp")), "user_id", "ts", 3600).select("user_id", "session", "n")


@register("op_natural_join", "SELECT r_name, n_name FROM nation JOIN region ON n_regionkey = r_regionkey")
def _natural(spark: SparkSession, sf_dir: str) -> DataFrame:
    views(spark, sf_dir)
    return relational.natural_join(spark.table("nation").withColumnRenamed("n_regionkey", "k"), spark.table("region").withColumnRenamed("r_regionkey", "k")).select("r_name", "n_name")


@register("op_cube", "SELECT l_returnflag, l_linestatus, count(*) AS n, grouping_id(l_returnflag, l_linestatus) AS gid FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def _cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    views(spark, sf_dir)
    return relational.grouping_sets(spark.table("lineitem"), "l_returnflag", "l_linestatus", F.count("*").alias("n"))


@register("op_bucket_udf", "SELECT CASE WHEN o_totalprice >= 300000 THEN 3 WHEN o_totalprice >= 200000 THEN 2 WHEN o_totalprice >= 100000 THEN 1 ELSE 0 END AS b, count(*) AS n FROM orders GROUP BY 1")
def _bucket(spark: SparkSession, sf_dir: str) -> DataFrame:
    views(spark, sf_dir)
    return spark.table("orders").groupBy(udfs.near_bucket([100000.0, 200000.0, 300000.0])("o_totalprice").alias("b")).agg(F.count("*").alias("n"))


#: Pairs of places (i, j) in an array of six keys; a block's pattern has a bit for each pair in the wrong order.
_PAIRS = [(i, j) for j in range(6) for i in range(j)]
_BLOCKS = "SELECT count(*) AS m, " + ", ".join(f"max(CASE WHEN o_orderkey % 6 = {i} THEN o_totalprice END) AS v{i}" for i in range(6)) + " FROM orders GROUP BY floor(o_orderkey / 6.0)"
_PATTERNS = f"SELECT m, {' + '.join(f'CASE WHEN v{i} > v{j} THEN {1 << b} ELSE 0 END' for b, (i, j) in enumerate(_PAIRS))} AS p, count(*) AS blocks FROM ({_BLOCKS}) b GROUP BY ALL"
_COVERED = " AND ".join(f"(p & {1 << b} = 0 OR ell > {j - i} OR s & {1 << i | 1 << j} <> 0)" for b, (i, j) in enumerate(_PAIRS))
_BRUTE = f"SELECT m, p, blocks, ell, min(bit_count(s)) AS k FROM ({_PATTERNS}) a, (SELECT unnest([1, 2, 4])::BIGINT AS ell) e, (SELECT unnest(range(64))::BIGINT AS s) t WHERE ell < greatest(2, m) AND {_COVERED} GROUP BY ALL"


@register("op_table_function", f"SELECT ell, CAST(k AS BIGINT) AS k, CAST(sum(blocks) AS BIGINT) AS blocks FROM ({_BRUTE}) c GROUP BY 1, 2")
def _table_function(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How many blocks of six orders need how many removals to be in order of price; the twin tries all sets of rows."""
    views(spark, sf_dir)
    udfs.register(spark)
    keys = "SELECT transform(array_sort(collect_list(struct(o_orderkey, o_totalprice))), x -> x.o_totalprice) AS keys FROM orders GROUP BY floor(o_orderkey / 6.0)"
    return spark.sql(f"SELECT ell, k, count(*) AS blocks FROM ({keys}) b, LATERAL near_sort_profile(b.keys, 2) GROUP BY ell, k")


@register("op_min_max_by", "SELECT c_nationkey, min_by(c_custkey, c_acctbal) AS poorest, max_by(c_custkey, c_acctbal) AS richest FROM customer GROUP BY 1")
def _min_max_by(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Of equal balances the row that is stored first counts."""
    df = spark.read.parquet(f"{sf_dir}/customer.parquet").select("*", F.col("_metadata.file_path").alias("file"), F.col("_metadata.row_index").alias("row"))
    first = Window.partitionBy("c_nationkey", "c_acctbal").orderBy("file", "row")
    kept = df.withColumn("n", F.row_number().over(first)).filter("n = 1")
    return kept.groupBy("c_nationkey").agg(F.min_by("c_custkey", "c_acctbal").alias("poorest"), F.max_by("c_custkey", "c_acctbal").alias("richest"))


_sql("op_rollup", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY ROLLUP (o_orderstatus, o_orderpriority)")
_sql("op_grouping_sets", "SELECT l_returnflag, l_linestatus, sum(l_linenumber) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())", "SELECT l_returnflag, l_linestatus, sum(l_linenumber)::BIGINT AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")
_sql("op_aggregates", "SELECT o_orderpriority, count(*) AS n, min(o_totalprice) AS lo, max(o_totalprice) AS hi, round(avg(o_totalprice), 2) AS mean, round(stddev_samp(o_totalprice), 2) AS dev, count(DISTINCT o_custkey) AS customers FROM orders GROUP BY 1")
_sql("op_ranking", "SELECT s_suppkey, CAST(rank() OVER w AS BIGINT) AS r, CAST(dense_rank() OVER w AS BIGINT) AS d, CAST(ntile(4) OVER w AS BIGINT) AS q, round(percent_rank() OVER w, 6) AS p, round(cume_dist() OVER w, 6) AS c FROM supplier WINDOW w AS (PARTITION BY s_nationkey ORDER BY s_acctbal, s_suppkey)")
_sql("op_frames", "SELECT event_id, first_value(event_id) OVER w AS f, last_value(event_id) OVER w AS l, sum(user_id) OVER w AS s FROM events WINDOW w AS (PARTITION BY event_type ORDER BY event_id ROWS BETWEEN 3 PRECEDING AND CURRENT ROW)", "SELECT event_id, first_value(event_id) OVER w AS f, last_value(event_id) OVER w AS l, (sum(user_id) OVER w)::BIGINT AS s FROM events WINDOW w AS (PARTITION BY event_type ORDER BY event_id ROWS BETWEEN 3 PRECEDING AND CURRENT ROW)")
_sql("op_semi_anti", "SELECT c_custkey, CAST(1 AS INT) AS has FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey) UNION ALL SELECT c_custkey, 0 FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
_sql("op_full_join", "SELECT c_custkey, s_suppkey FROM customer FULL JOIN supplier ON c_custkey = s_suppkey + 50")
_sql("op_predicates", "SELECT l_orderkey, l_linenumber FROM lineitem WHERE l_quantity BETWEEN 10 AND 12 AND l_returnflag IN ('A', 'R') AND l_discount IS NOT NULL AND NOT (l_tax > 0.05)")
_sql("op_case_cast", "SELECT o_orderkey, CASE WHEN o_totalprice > 200000 THEN 'high' WHEN o_totalprice > 100000 THEN 'mid' ELSE 'low' END AS band, CAST(floor(o_totalprice) AS BIGINT) AS whole FROM orders")
_sql("op_strings", "SELECT doc_id, length(text) AS n, lower(source) AS head, trim(source) AS s, concat_ws('-', lang, source) AS tag, replace(lang, 'e', 'E') AS l FROM documents", "SELECT doc_id, length(text)::INT AS n, lower(source) AS head, trim(source) AS s, concat_ws('-', lang, source) AS tag, replace(lang, 'e', 'E') AS l FROM documents")
_sql("op_dates", "SELECT year(o_orderdate) AS y, month(o_orderdate) AS m, count(*) AS n FROM orders GROUP BY 1, 2", "SELECT year(o_orderdate)::INT AS y, month(o_orderdate)::INT AS m, count(*) AS n FROM orders GROUP BY 1, 2")
_sql("op_math", "SELECT s_suppkey, CAST(floor(s_acctbal) AS BIGINT) AS f, CAST(ceil(s_acctbal) AS BIGINT) AS c, round(sqrt(abs(s_acctbal)), 6) AS q, greatest(s_acctbal, 0) AS g, least(s_acctbal, 0) AS l FROM supplier")
_sql("op_arrays", "SELECT label, count(*) AS n, sum(size(embedding)) AS dims FROM embeddings GROUP BY 1", "SELECT label, count(*) AS n, sum(len(embedding))::BIGINT AS dims FROM embeddings GROUP BY 1")
_sql("op_explode", "SELECT word, count(*) AS n FROM (SELECT explode(split(text, ' ')) AS word FROM documents) x GROUP BY word", "SELECT word, count(*) AS n FROM (SELECT unnest(string_split(text, ' ')) AS word FROM documents) x GROUP BY word")
_sql("op_json", "SELECT event_id, CAST(get_json_object(props, '$.k') AS BIGINT) AS k, from_json(props, 'k BIGINT').k + 1 AS next, to_json(named_struct('k', event_id)) AS made FROM events", "SELECT event_id, json_extract_string(props, '$.k')::BIGINT AS k, json_extract_string(props, '$.k')::BIGINT + 1 AS next, '{\"k\":' || event_id || '}' AS made FROM events")
_sql("op_patterns", "SELECT c_custkey, regexp_extract(c_name, '([0-9]+)', 1) AS digits, regexp_replace(c_name, '0+', '-') AS short, substr(c_name, 2, 5) AS part FROM customer WHERE c_name LIKE '%1%' AND c_name RLIKE '[1-5]$'", "SELECT c_custkey, regexp_extract(c_name, '([0-9]+)', 1) AS digits, regexp_replace(c_name, '0+', '-', 'g') AS short, substr(c_name, 2, 5) AS part FROM customer WHERE c_name LIKE '%1%' AND regexp_matches(c_name, '[1-5]$')")
_sql("op_date_steps", "SELECT o_orderkey, CAST(date_trunc('month', o_orderdate) AS DATE) AS month, datediff(o_orderdate, DATE '1992-01-01') AS days, date_add(CAST(o_orderdate AS DATE), 7) AS later FROM orders", "SELECT o_orderkey, date_trunc('month', o_orderdate)::DATE AS month, date_diff('day', DATE '1992-01-01', o_orderdate::DATE)::INT AS days, o_orderdate::DATE + 7 AS later FROM orders")
_sql("op_math_steps", "SELECT s_suppkey, round(ln(s_suppkey + 1), 9) AS l, round(pow(s_suppkey, 0.5), 9) AS p, pmod(-s_suppkey, 7) AS m FROM supplier", "SELECT s_suppkey, round(ln(s_suppkey + 1), 9) AS l, round(pow(s_suppkey, 0.5), 9) AS p, ((-s_suppkey) % 7 + 7) % 7 AS m FROM supplier")
_sql("op_nested", "SELECT vec_id, aggregate(transform(sequence(1, 4), x -> x * 2), 0, (a, x) -> a + x) AS total, element_at(map('a', vec_id, 'b', -vec_id), 'b') AS b, named_struct('x', 1) < named_struct('x', 2) AS less FROM embeddings", "SELECT vec_id, CAST(list_sum([x * 2 FOR x IN [1, 2, 3, 4]]) AS INT) AS total, -vec_id AS b, TRUE AS less FROM embeddings")
_sql("op_unpivot", "SELECT s_suppkey, measure, value FROM (SELECT s_suppkey, CAST(s_nationkey AS DOUBLE) AS nation, s_acctbal AS balance FROM supplier) UNPIVOT (value FOR measure IN (nation, balance))", "SELECT s_suppkey, 'nation' AS measure, CAST(s_nationkey AS DOUBLE) AS value FROM supplier UNION ALL SELECT s_suppkey, 'balance', s_acctbal FROM supplier")
_sql("op_range_frame", "SELECT o_orderkey, count(*) OVER w AS n, nth_value(o_orderkey, 2) OVER w AS second FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderkey RANGE BETWEEN 500 PRECEDING AND CURRENT ROW)")
_sql("op_limit_offset", "SELECT o_orderkey FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20 OFFSET 5")
_sql("op_pivot", "SELECT * FROM (SELECT l_returnflag, l_linestatus FROM lineitem) PIVOT (count(*) FOR l_linestatus IN ('F' AS f, 'O' AS o))", "SELECT l_returnflag, count(*) FILTER (l_linestatus = 'F') AS f, count(*) FILTER (l_linestatus = 'O') AS o FROM lineitem GROUP BY 1")
_sql("op_percentile", "SELECT o_orderstatus, percentile(o_totalprice, 0.5) AS mid FROM orders GROUP BY 1", "SELECT o_orderstatus, quantile_cont(o_totalprice, 0.5) AS mid FROM orders GROUP BY 1")


# streams


def _event_batches(spark: SparkSession, sf_dir: str, files: int = 5) -> tuple[str, object]:
    """Late events as files in order of arrival, one for each micro-batch."""
    views(spark, sf_dir)
    df = spark.sql(G.LATE_EVENTS).select("pos", "event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type")
    size, path = -(-df.count() // files), temporary(spark, "arrivals")
    df = durable(df)
    for k in range(files):
        df.filter((F.col("pos") >= k * size) & (F.col("pos") < (k + 1) * size)).coalesce(1).write.mode("append").parquet(path)
    return path, df.schema


def _drain(stream: DataFrame, mode: str = "append", folder: str | None = None) -> DataFrame:
    """All that a stream gives on the files that are there."""
    spark = stream.sparkSession
    folder = folder or temporary(spark, "stream")
    if mode == "append":
        query = stream.writeStream.format("parquet").option("path", f"{folder}/out").option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start()
    else:
        def sink(df: DataFrame, batch: int) -> None:
            df.write.mode("overwrite").parquet(f"{folder}/out")

        query = stream.writeStream.foreachBatch(sink).outputMode(mode).option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{folder}/out")


def _reordered(spark: SparkSession, sf_dir: str, window: int) -> DataFrame:
    """The stream's output and what it held at its end.  The delay is endless, so that only the window lets rows out."""
    (path, schema), folder = _event_batches(spark, sf_dir), temporary(spark, "reorder")
    order = ["ts", "event_id"]
    out = _drain(reorder.stream_reorder(reorder.event_stream(spark, path, schema), ["event_type"], order, "ts", window, "3650 days"), folder=folder)
    return out.unionByName(reorder.held_rows(spark, f"{folder}/state", schema, order)).select("event_type", "event_id", "seq", "late")


def _reorder_sql(window: int, files: int = 5) -> str:
    """What the window lets out after each file, file by file: all but the greatest ``window`` rows of those that weren't late."""
    parts = [f"e AS (SELECT event_type, event_id, ts, pos // CAST(ceil(count(*) OVER () / {files}.0) AS BIGINT) AS batch FROM ({G.LATE_EVENTS}) x)", "mark0 AS (SELECT DISTINCT event_type, NULL::TIMESTAMP AS ts, NULL::BIGINT AS event_id FROM e)", "kept0 AS (SELECT * FROM e WHERE FALSE)"]
    for k in range(files):
        parts.append(f"kept{k + 1} AS (SELECT * FROM kept{k} UNION ALL SELECT e.* FROM e JOIN mark{k} m USING (event_type) WHERE batch = {k} AND (m.ts IS NULL OR (e.ts, e.event_id) >= (m.ts, m.event_id)))")
        parts.append(f"mark{k + 1} AS (SELECT t.event_type, m.ts, m.event_id FROM mark0 t LEFT JOIN (SELECT *, row_number() OVER (PARTITION BY event_type ORDER BY ts DESC, event_id DESC) AS back FROM kept{k + 1}) m ON t.event_type = m.event_type AND back = {window + 1})")
    return f"WITH {', '.join(parts)} SELECT event_type, event_id, CASE WHEN k.event_id IS NULL THEN -1 ELSE k.seq END AS seq, k.event_id IS NULL AS late FROM e LEFT JOIN (SELECT event_type, event_id, row_number() OVER (PARTITION BY event_type ORDER BY ts, event_id) - 1 AS seq FROM kept{files}) k USING (event_type, event_id)"


@register("stream_reorder", "SELECT event_type, event_id, row_number() OVER (PARTITION BY event_type ORDER BY ts, event_id) - 1 AS seq, FALSE AS late FROM events")
def _stream_reorder(spark: SparkSession, sf_dir: str) -> DataFrame:
    """With a window as large as the disorder every event comes out in order, none late."""
    return _reordered(spark, sf_dir, 2000)


@register("stream_reorder_late", _reorder_sql(100))
def _stream_reorder_late(spark: SparkSession, sf_dir: str) -> DataFrame:
    """With a smaller window some events are late; every event comes out once, the others in order."""
    return _reordered(spark, sf_dir, 100)


@register("stream_tumbling", "SELECT CAST(epoch(date_trunc('day', ts)) AS BIGINT) AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def _tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    path, schema = _event_batches(spark, sf_dir)
    return _drain(reorder.windowed_counts(reorder.event_stream(spark, path, schema), "ts", ["event_type"], "1 day", delay="3650 days"), "complete").select(F.unix_seconds("start").alias("start"), "event_type", "n")


@register("stream_dedup", "SELECT count(DISTINCT event_id) AS n FROM events")
def _dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    path, schema = _event_batches(spark, sf_dir)
    doubled = reorder.event_stream(spark, path, schema)
    return _drain(reorder.deduplicated(doubled.union(doubled), "ts", ["event_id"], "3650 days")).agg(F.count("*").alias("n"))


@register("stream_sliding", "SELECT CAST(epoch(date_trunc('day', ts)) AS BIGINT) - 86400 * d AS start, count(*) AS n FROM events, (SELECT unnest([0, 1]) AS d) x GROUP BY 1")
def _sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    path, schema = _event_batches(spark, sf_dir)
    return _drain(reorder.windowed_counts(reorder.event_stream(spark, path, schema), "ts", [], "2 days", "1 day", "3650 days"), "complete").select(F.unix_seconds("start").alias("start"), "n")


@register("stream_sessions", "SELECT user_id, count(*) AS n FROM (SELECT user_id, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts) AS session FROM (SELECT user_id, ts, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts) >= 3600000000 THEN 1 ELSE 0 END AS fresh FROM events) a) b GROUP BY user_id, session")
def _stream_sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    path, schema = _event_batches(spark, sf_dir)
    return _drain(reorder.session_counts(reorder.event_stream(spark, path, schema), "ts", ["user_id"], "1 hour", "3650 days"), "complete").select("user_id", "n")


@register("stream_static_join", "SELECT event_type, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY 1")
def _stream_static(spark: SparkSession, sf_dir: str) -> DataFrame:
    path, schema = _event_batches(spark, sf_dir)
    joined = reorder.event_stream(spark, path, schema).join(spark.table("customer"), F.col("user_id") == F.col("c_custkey"))
    return _drain(joined.select("event_id", "event_type")).groupBy("event_type").agg(F.count("*").alias("n"))


@register("stream_interval_join", "SELECT count(*) AS n FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def _interval_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    path, schema = _event_batches(spark, sf_dir)
    left = reorder.event_stream(spark, path, schema).filter("event_type = 'click'").select("user_id", "event_id", "ts")
    right = reorder.event_stream(spark, path, schema).filter("event_type = 'purchase'").select("user_id", F.col("event_id").alias("other"), F.col("ts").alias("other_ts"))
    joined = reorder.interval_join(left, right, "user_id", "ts", "other_ts", "1 HOUR", "3650 days")
    return _drain(joined.select("event_id", "other")).agg(F.count("*").alias("n"))


def _counted_batches(spark: SparkSession, sf_dir: str) -> list[tuple[int, int, int]]:
    path, schema = _event_batches(spark, sf_dir)
    seen: list[tuple[int, int, int]] = []
    query = reorder.event_stream(spark, path, schema).writeStream.foreachBatch(reorder.order_counter(seen, "ts", "pos")).option("checkpointLocation", temporary(spark, "counter")).trigger(availableNow=True).start()
    query.awaitTermination()
    return seen


@register("stream_order_counter", "SELECT CAST(5 AS BIGINT) AS batches, count(*) AS n FROM events")
def _order_counter(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How many micro-batches and rows the counter has seen."""
    seen = _counted_batches(spark, sf_dir)
    return _named(spark, [(len(seen), sum(n for _, n, _ in seen))], "batches long, n long")


_BATCH_DESCENTS = f"""SELECT batch, count(*) AS n, CAST(count(*) FILTER (before > ts) AS BIGINT) AS descents FROM (
SELECT batch, ts, lag(ts) OVER (PARTITION BY batch ORDER BY pos) AS before FROM (
SELECT pos, ts, CAST(pos // CAST(ceil(count(*) OVER () / 5.0) AS BIGINT) AS BIGINT) AS batch FROM ({G.LATE_EVENTS}) e) x) y GROUP BY batch"""


@register("stream_order_descents", _BATCH_DESCENTS)
def _order_descents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How disordered each micro-batch is, counted as it arrives."""
    return _named(spark, _counted_batches(spark, sf_dir), "batch long, n long, descents long")
