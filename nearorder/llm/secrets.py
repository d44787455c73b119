"""Secret scan through a trigram inverted index, native expressions only.

1. Each rule's regular expression yields a Boolean trigram query (see trigrams.py).
2. The index holds postings (trigram, doc_id) for the trigrams that some query names.
3. Postings are intersected by document: a document is a candidate of a rule if the trigrams it has satisfy the query.
4. Only candidates are read again, to verify the rule's expression and take the spans.  Rules without mandatory
   trigrams run over every text.

Spans are in code points, end exclusive.  The matches of a rule are leftmost and non-overlapping; their places follow
from the lengths of the matches and of what stands between them, so long texts with many secrets are read a fixed number
of times.  Texts never move in a shuffle unless the candidates
are too many to be broadcast, and then those of candidates do.

Defined results: a null text is empty and has no spans; a null doc_id is treated like any value; repeated rows each get
their row; other columns are kept by ``scan_secrets`` and ignored by the query; an empty table gives no rows.
"""

from __future__ import annotations

from typing import NamedTuple

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from nearorder.llm.common import Query, bounded, durable, table
from nearorder.llm.trigrams import trigram_query


class Rule(NamedTuple):
    kind: str
    pattern: str
    #: The group whose code points count, and how many it needs.
    group: int = 0
    least: int = 1


# The base rules of the contract.
BASE_RULES = (
    Rule("assign", r"""(?i:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 6),
    Rule("access", r"AKIA[A-Z0-9]+", 0, 20),
    # a run of these characters is one match, so asking for 24 at once drops the same matches as dropping them later
    Rule("hex", r"[0-9a-f]{24,}"),
)
ADDED_RULES = (
    Rule("pem", r"-----BEGIN [A-Z ]*PRIVATE KEY-----"),
    Rule("github", r"gh[oprsu]_[A-Za-z0-9]{36,}"),
    Rule("slack", r"xox[abprs]-[A-Za-z0-9-]{10,}"),
    Rule("google", r"AIza[A-Za-z0-9_-]{35,}"),
    Rule("stripe", r"[rs]k_live_[A-Za-z0-9]{16,}"),
    Rule("jwt", r"eyJ[A-Za-z0-9_-]{10,}\.eyJ[A-Za-z0-9_-]{10,}\.[A-Za-z0-9_-]{10,}"),
)
RULES = BASE_RULES + ADDED_RULES
#: Candidate ids up to this many are broadcast; beyond it their join shuffles.
MAX_BROADCAST_IDS = 1_000_000
PLACEHOLDER = "<SECRET>"


def postings(docs: DataFrame, trigrams: list[str]) -> DataFrame:
    """(doc_id, trigram): the inverted index of ``docs`` over the given trigrams."""
    low = docs.select("doc_id", F.lower(F.coalesce("text", F.lit(""))).alias("low"))
    found = F.array_compact(F.array(*(F.when(F.contains("low", F.lit(t)), F.lit(t)) for t in trigrams)))
    return low.select("doc_id", F.explode(found).alias("trigram"))


def candidates(index: DataFrame, rules: tuple[Rule, ...]) -> DataFrame:
    """(doc_id, c0, c1, ...): documents whose postings satisfy the query of some rule, a flag for each rule.

    A document has at most as many postings as the queries have trigrams, so its set is small.
    """
    sets = index.groupBy("doc_id").agg(F.collect_set("trigram").alias("has"))
    has = lambda need: F.size(F.array_intersect("has", F.array(*map(F.lit, sorted(need))))) == len(need)
    flags = []
    for k, r in enumerate(rules):
        flag = F.lit(True)
        for clause in trigram_query(r.pattern):
            one = F.lit(False)
            for need in clause:
                one = one | has(need)
            flag = flag & one
        flags.append(flag.alias(f"c{k}"))
    out = sets.select("doc_id", *flags)
    return out.filter(" or ".join(f"c{k}" for k in range(len(rules))))


def rule_spans(text: Column, rule: Rule, number: int) -> Column:
    """array<struct<start, kind, end>> of the rule's matches in ``text``."""
    whole = F.regexp_extract_all(text, F.lit(rule.pattern), F.lit(0))
    group = F.regexp_extract_all(text, F.lit(rule.pattern), F.lit(rule.group))
    # places follow from the lengths of what stands between matches, so no match is looked up in the text again
    between = F.slice(F.split(text, rule.pattern, -1), F.lit(1), F.size(whole))
    found = F.arrays_zip(between.alias("b"), whole.alias("m"), group.alias("g"))
    span = "struct<start:int,kind:int,end:int>"
    empty = F.struct(F.lit(0).alias("at"), F.array().cast(f"array<{span}>").alias("got"))

    def step(acc: Column, x: Column) -> Column:
        start = acc["at"] + F.length(x["b"])
        end = start + F.length(x["m"])
        one = F.struct(start.alias("start"), F.lit(number).alias("kind"), end.alias("end"))
        return F.struct(end.alias("at"), F.when(F.length(x["g"]) >= rule.least, F.concat(acc["got"], F.array(one))).otherwise(acc["got"]).alias("got"))

    spans = F.aggregate(found, empty, step)["got"]
    return F.when(F.regexp_like(text, F.lit(rule.pattern)), spans).otherwise(F.array().cast(f"array<{span}>"))


def scan_secrets(docs: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """``docs`` (doc_id, text, ...) with __spans: all matches by start, then by the rule's place in ``rules``."""
    queries = {r: trigram_query(r.pattern) for r in rules}
    indexed = tuple(r for r in rules if queries[r])
    text = F.coalesce("text", F.lit(""))
    none = F.array().cast("array<struct<start:int,kind:int,end:int>>")
    full = [rule_spans(F.col("__text"), r, rules.index(r)) for r in rules if not queries[r]]
    out = docs.withColumn("__text", text).withColumn("__key", F.xxhash64(text)).withColumn("__spans", F.concat(*full) if full else none).drop("__text")
    if indexed:
        need = sorted({t for r in indexed for clause in queries[r] for alt in clause for t in alt})
        of = bounded(durable(candidates(postings(docs.select("doc_id", "text"), need), indexed)), MAX_BROADCAST_IDS)
        hits = docs.select("doc_id", text.alias("text")).alias("d").join(of.alias("o"), F.expr("d.doc_id <=> o.doc_id")).select("d.*", *(f"c{k}" for k in range(len(indexed))))
        spans = [F.when(F.col(f"c{k}"), rule_spans(F.col("text"), r, rules.index(r))).otherwise(none) for k, r in enumerate(indexed)]
        hits = hits.select(F.col("doc_id").alias("__id"), F.xxhash64("text").alias("__hash"), F.concat(*spans).alias("__more")).filter(F.size("__more") > 0).distinct()
        out = out.join(bounded(durable(hits), MAX_BROADCAST_IDS), F.expr("__key = __hash AND doc_id <=> __id"), "left")
        out = out.withColumn("__spans", F.concat("__spans", F.coalesce("__more", none))).drop("__id", "__hash", "__more")
    return out.withColumn("__spans", F.array_sort("__spans")).drop("__key")


def redact(docs: DataFrame, rules: tuple[Rule, ...] = RULES, placeholder: str = PLACEHOLDER) -> DataFrame:
    """``docs`` with each found span of text replaced; overlapping spans become one placeholder.  A null text stays null."""
    cut = F.aggregate(
        "__spans",
        F.struct(F.lit(0).alias("at"), F.lit("").alias("out")),
        lambda a, s: F.when(s["end"] <= a["at"], a).when(s["start"] < a["at"], F.struct(s["end"].alias("at"), a["out"].alias("out"))).otherwise(F.struct(s["end"].alias("at"), F.concat(a["out"], F.substring(F.col("text"), a["at"] + 1, s["start"] - a["at"]), F.lit(placeholder)).alias("out"))),
        lambda a: F.concat(a["out"], F.substring(F.col("text"), a["at"] + 1, F.length("text"))),
    )
    return scan_secrets(docs, rules).withColumn("text", F.when(F.size("__spans") > 0, cut).otherwise(F.col("text"))).drop("__spans")


def digest(scanned: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    kinds = F.array(*(F.lit(r.kind) for r in rules))
    line = lambda spans: F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.get(kinds, s["kind"]), s["start"].cast("string"), s["end"].cast("string"))), ",")
    count = lambda k: F.size(F.filter("__spans", lambda s: s["kind"] == k)).cast("long").alias(f"n_{rules[k].kind}")
    base = F.filter("__spans", lambda s: s["kind"] < len(BASE_RULES))
    return scanned.select("doc_id", *map(count, range(len(BASE_RULES))), F.sha2(line(base), 256).alias("base_sha256"), line(F.col("__spans")).alias("spans"))


def op5_secret_scans(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digest(scan_secrets(table(spark, sf_dir, "documents", "doc_id", "text")))


def _oracle() -> str:
    """Places from the lengths of the pieces between matches; independent of any index."""
    parts = []
    for k, r in enumerate(RULES):
        p = r.pattern.replace("'", "''")
        parts.append(f"""SELECT doc_id, n, {k} AS kind, '{r.kind}' AS name, p, m, g FROM (
  SELECT doc_id, n, string_split_regex(text, '{p}') AS p, regexp_extract_all(text, '{p}', 0) AS m,
         regexp_extract_all(text, '{p}', {r.group}) AS g FROM t) WHERE len(m) > 0""")
    union, counts = "\nUNION ALL\n".join(parts), ", ".join(f"count(*) FILTER (kind = {k}) AS n_{r.kind}" for k, r in enumerate(BASE_RULES))
    least = " ".join(f"WHEN {k} THEN {r.least}" for k, r in enumerate(RULES))
    order = "ORDER BY first, kind"
    return f"""
WITH t AS (SELECT row_number() OVER () AS n, doc_id, coalesce(text, '') AS text FROM documents),
a AS ({union}),
e AS (SELECT n, kind, name, p, m, g, unnest(range(1, len(m) + 1)) AS i FROM a),
s AS (SELECT n, kind, name, len(m[i]) AS size, len(g[i]) AS held,
             list_sum([len(x) FOR x IN p[1:i]]) + coalesce(list_sum([len(x) FOR x IN m[1:i - 1]]), 0) AS first FROM e),
f AS (SELECT n, kind, first, name || ':' || first::BIGINT || ':' || (first + size)::BIGINT AS line FROM s
      WHERE held >= CASE kind {least} END),
c AS (SELECT n, {counts}, string_agg(line, ',' {order}) FILTER (kind < {len(BASE_RULES)}) AS base,
             string_agg(line, ',' {order}) AS spans FROM f GROUP BY n)
SELECT doc_id, {", ".join(f"coalesce(n_{r.kind}, 0)::BIGINT AS n_{r.kind}" for r in BASE_RULES)},
       sha256(coalesce(base, '')) AS base_sha256, coalesce(spans, '') AS spans FROM t LEFT JOIN c USING (n)
"""


QUERIES: dict[str, Query] = {"op5_secret_scans": op5_secret_scans}
ORACLES = {"op5_secret_scans": _oracle()}
