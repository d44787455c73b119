"""URL verdicts from Bloom filter cascades: exact membership for every key of the corpus, without a join.

A URL's keys are its host's label suffixes joined with prefixes of its path, of the label counts and lengths that the
list has.  A cascade over a set of listed keys has levels: the first Bloom filter holds the listed keys, the second
those other keys of the universe (all keys of the corpus) that the first lets through, the third the listed keys that
the second lets through, and so on until a level lets nothing wrong through.  A key is listed if the first level that
lacks it is an even one.  The construction ends only when no key of the universe is answered wrongly.

Filters are filled map-side and merged as bit words, so what reaches the driver is bounded by the filter's size, which
follows from the list's size and is checked; corpus keys never leave the executors.  The longest fitting key decides a
URL, first of the rules and then of the block list; else the URL is allowed.

Defined results: a null url, or one without ``://``, has empty host and path, fits nothing and is allowed; repeated rows
each get theirs; other columns are ignored; an empty table gives no rows; an empty list allows everything.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from nearorder.llm.common import Query, durable, table


class Rule(NamedTuple):
    verdict: str
    host: str
    path: str


# The contract's rules, and the hosts of the default block list.
RULES = (Rule("allow", "org", "/"), Rule("block", "example.org", "/es/"), Rule("block", "example.org", "/en/1"), Rule("allow", "com", "/fr/"), Rule("block", "com", "/de/"))
BLOCK_LIST = tuple(f"{name}.example.{top}" for name in ("ads-track", "adult-x", "casino-win", "cheap-pills", "free-bets", "spam-farm") for top in ("com", "net", "org"))
MAX_BITS = 1 << 30
MAX_LEVELS = 60


def host_of(url: Column) -> Column:
    lower = F.translate(F.regexp_extract(_rest(url), "^[^/?#]*", 0), "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    return F.coalesce(lower, F.lit(""))


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(_rest(url), "^[^/?#]*([^?#]*)", 1), F.lit(""))


def _rest(url: Column) -> Column:
    at = F.locate("://", url)
    return F.when(at > 0, F.substring(url, at + 3, F.length(url))).otherwise("")


class Shape(NamedTuple):
    """Which keys of a URL can be listed at all: label counts of hosts, and lengths of paths."""

    labels: tuple[int, ...]
    lengths: tuple[int, ...]

    def keys(self, host: str, path: str) -> list[str]:
        """Candidate keys, the longest first."""
        parts, out = host.split("."), []
        for n in self.labels:
            if n <= len(parts) and host:
                tail = ".".join(parts[-n:])
                out += [tail + path[:k] for k in self.lengths if k <= len(path)]
        return sorted(out, key=len, reverse=True)


def shape(rules: tuple[Rule, ...]) -> Shape:
    return Shape(tuple(sorted({r.host.count(".") + 1 for r in rules})), tuple(sorted({len(r.path) for r in rules})))


class Level(NamedTuple):
    words: np.ndarray
    bits: int
    hashes: int

    def places(self, h: np.ndarray, salt: int) -> np.ndarray:
        """[keys, hashes] bit places, from two halves of a mixed hash."""
        x = h + np.uint64((0x9E3779B97F4A7C15 * (salt + 1)) & (1 << 64) - 1)
        for shift, by in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
            x = (x ^ (x >> np.uint64(shift))) * np.uint64(by)
        x ^= x >> np.uint64(31)
        one, two = x >> np.uint64(32), (x & np.uint64(0xFFFFFFFF)) | np.uint64(1)
        return (one[:, None] + two[:, None] * np.arange(self.hashes, dtype=np.uint64)) % np.uint64(self.bits)

    def has(self, h: np.ndarray, salt: int) -> np.ndarray:
        at = self.places(h, salt)
        return ((self.words[(at >> np.uint64(6)).astype(np.int64)] >> (at & np.uint64(63))) & np.uint64(1)).all(axis=1)


class Cascade(NamedTuple):
    levels: list[Level]

    def passed(self, h: np.ndarray) -> np.ndarray:
        """How many levels, from the first, have the key."""
        out, on = np.zeros(len(h), np.int64), np.ones(len(h), bool)
        for salt, level in enumerate(self.levels):
            on[on] = level.has(h[on], salt)
            out += on
        return out

    def listed(self, h: np.ndarray) -> np.ndarray:
        return self.passed(h) % 2 == 1


def hash_of(keys: list[str]) -> np.ndarray:
    return np.fromiter((xxhash.xxh64_intdigest(k.encode("utf-8", "surrogatepass")) for k in keys), np.uint64, len(keys))


def _fill(hashes: DataFrame, n: int, rate: float, salt: int) -> Level:
    """A Bloom filter of the n hashes (h) with the given rate of false positives."""
    bits = max(64, 64 * math.ceil(-n * math.log(rate) / math.log(2) ** 2 / 64))
    if bits > MAX_BITS:
        raise ValueError(f"a level needs {bits} bits; the bound is {MAX_BITS}")
    level = Level(np.zeros(bits // 64, np.uint64), bits, max(1, round(bits / max(1, n) * math.log(2))))

    def words(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        mine = level.words.copy()
        for b in batches:
            at = level.places(np.array(b.column(0), np.int64).view(np.uint64), salt).ravel()
            np.bitwise_or.at(mine, (at >> np.uint64(6)).astype(np.int64), np.uint64(1) << (at & np.uint64(63)))
        used = np.flatnonzero(mine)
        yield pa.RecordBatch.from_arrays([pa.array(used), pa.array(mine[used].view(np.int64))], ["i", "w"])

    for i, w in hashes.select("h").mapInArrow(words, "i long, w long").groupBy("i").agg(F.bit_or("w").alias("w")).collect():
        level.words[i] = np.array([w], np.int64).view(np.uint64)[0]
    return level


def build_cascade(universe: DataFrame, listed: DataFrame) -> Cascade:
    """A cascade that answers every key of ``universe`` rightly.  Both have distinct key and its hash h."""
    spark, levels = universe.sparkSession, []
    inside, outside = durable(listed), durable(universe.join(listed.select("key"), "key", "left_anti"))
    while (n := inside.count()) and len(levels) < MAX_LEVELS:
        # the first level is finer, so that its false positives are about as many as the listed keys
        rate = 0.5 if levels else min(0.5, math.sqrt(0.5) * n / max(1, outside.count()))
        level = _fill(inside, n, rate, len(levels))
        shared, salt = spark.sparkContext.broadcast(level), len(levels)

        def wrong(batches: Iterator[pa.RecordBatch], shared=shared, salt=salt) -> Iterator[pa.RecordBatch]:
            for b in batches:
                yield b.filter(pa.array(shared.value.has(np.array(b.column(1), np.int64).view(np.uint64), salt)))

        levels.append(level)
        # what this level wrongly lets through is the next level's content; its own content is next to be kept out
        inside, outside = durable(outside.select("key", "h").mapInArrow(wrong, "key string, h long")), inside
    if inside.take(1):
        raise RuntimeError("two keys share a hash, so no cascade can tell them apart")
    return Cascade(levels)


def corpus_keys(urls: DataFrame, which: Shape) -> DataFrame:
    """The universe: distinct (key, h) of all candidate keys of host and path; repeats go map-side first."""

    def keys(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            got = sorted({k for h, p in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True) for k in which.keys(h, p)})
            yield pa.RecordBatch.from_arrays([pa.array(got, pa.string()), pa.array(hash_of(got).view(np.int64))], ["key", "h"])

    return urls.select("host", "path").mapInArrow(keys, "key string, h long").distinct()


def _listed(spark: SparkSession, keys: list[str]) -> DataFrame:
    keys = sorted(set(keys))
    return spark.createDataFrame(list(zip(keys, hash_of(keys).view(np.int64).tolist(), strict=True)), "key string, h long")


def filter_urls(pages: DataFrame, rules: tuple[Rule, ...] = RULES, blocked: tuple[str, ...] = BLOCK_LIST) -> DataFrame:
    """page_id, host, path, rule (the longest that fits, or null) and verdict of every url."""
    spark = pages.sparkSession
    urls = pages.select("page_id", host_of(F.col("url")).alias("host"), path_of(F.col("url")).alias("path"))
    hosts = tuple(Rule("block", h, "") for h in blocked)
    sets = {"allow": [r.host + r.path for r in rules if r.verdict == "allow"], "block": [r.host + r.path for r in rules if r.verdict == "block"], "list": [r.host for r in hosts]}
    shapes = {"rules": shape(rules), "list": shape(hosts)}
    universe = {k: durable(corpus_keys(urls, s)) for k, s in shapes.items()}
    cascades = spark.sparkContext.broadcast({k: build_cascade(universe["list" if k == "list" else "rules"], _listed(spark, keys)) for k, keys in sets.items()})

    def judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            pairs = list(zip(b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True))
            rule, verdict = [None] * len(pairs), ["allow"] * len(pairs)
            for which, names in (("list", ("list",)), ("rules", ("allow", "block"))):
                keys = [(i, k) for i, (h, p) in enumerate(pairs) for k in shapes[which].keys(h, p)]
                h = hash_of([k for _, k in keys])
                found = {name: cascades.value[name].listed(h) for name in names}
                for at in range(len(keys) - 1, -1, -1):  # the longest key of a page comes first, so it is set last
                    for name in names:
                        if found[name][at]:
                            i, k = keys[at]
                            verdict[i] = "block" if name == "list" else name
                            rule[i] = None if name == "list" else k
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(rule, pa.string()), pa.array(verdict, pa.string())], [*b.schema.names, "rule", "verdict"])

    kind = pages.schema["page_id"].dataType.simpleString()
    return urls.mapInArrow(judge, f"page_id {kind}, host string, path string, rule string, verdict string")


def op6_url_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    return filter_urls(table(spark, sf_dir, "pages", "page_id", "url"))


def _oracle() -> str:
    fits = lambda r: f"(host = '{r.host}' OR host LIKE '%.{r.host}') AND starts_with(path, '{r.path}')"
    longest = sorted(RULES, key=lambda r: -len(r.host + r.path))
    rule = " ".join(f"WHEN {fits(r)} THEN '{r.host}{r.path}'" for r in longest)
    verdict = " ".join(f"WHEN {fits(r)} THEN '{r.verdict}'" for r in longest)
    listed = " OR ".join(f"host = '{h}' OR host LIKE '%.{h}'" for h in BLOCK_LIST)
    return f"""
WITH a AS (SELECT page_id, CASE WHEN contains(url, '://') THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest FROM pages),
b AS (SELECT page_id, lower(regexp_extract(rest, '^[^/?#]*')) AS host, regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path FROM a)
SELECT page_id, host, path, CASE {rule} END AS rule,
       CASE {verdict} WHEN {listed} THEN 'block' ELSE 'allow' END AS verdict FROM b
"""


QUERIES: dict[str, Query] = {"op6_url_filters": op6_url_filters}
ORACLES = {"op6_url_filters": _oracle()}
