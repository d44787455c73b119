"""Quality rules from a hashed n-gram likelihood ratio, native expressions only.

Every word and every pair of neighbouring words of a text falls into one of ``BUCKETS`` hash buckets.  Two multinomials
over the buckets are counted over all rows: one of the raw corpus, one of the trusted documents (labelled quality 1).
A text's score is the mean over its n-grams of log(trusted / raw); the mean makes long and short texts comparable.  A
document is kept if its score reaches a fixed threshold and no base rule fails, so the verdict is the same on every run.

Defined results: a null or blank text has no words, so base_failed is true and kept false; repeated rows each get their
own row; other columns are ignored; an empty table gives no rows; without trusted rows every score is 0.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from nearorder.llm.common import SPACE_CHARS, Query, bounded, doubles, table, words

BUCKETS = 1 << 14
SMOOTHING = 1.0
THRESHOLD = -0.06
SYMBOLS = "#*$%&|<>"
WINDOW = 8
MIN_WORDS, MAX_REPEAT_PERCENT = 20, 30
#: Trusted ids up to this many are broadcast (16 bytes each); beyond it the join shuffles.
MAX_BROADCAST_IDS = 2_000_000


def _span(first: int, last: Column) -> Column:
    """[first .. last], empty if last is smaller (sequence would count down)."""
    return F.when(last >= first, F.sequence(F.lit(first), last)).otherwise(F.array().cast("array<int>"))


def hashed(df: DataFrame, *keep: str) -> DataFrame:
    """``keep``, wh: the hashes of the words of text, in order, and pairs: those of neighbours."""
    return df.select(*keep, F.transform(words(F.col("text")), lambda w: F.xxhash64(w)).alias("wh")).select(*keep, "wh", joined("wh", 1).alias("pairs"))


def joined(column: str, apart: int) -> Column:
    """Hashes of each element with the one ``apart`` places on."""
    x = F.col(column)
    return F.transform(_span(0, F.size(x) - 1 - apart), lambda i: F.xxhash64(F.get(x, i), F.get(x, i + apart)))


def bucket(h: Column) -> Column:
    return F.pmod(h, F.lit(BUCKETS)).cast("int")


def bucket_counts(df: DataFrame) -> list[int]:
    """Counts of all n-grams of all rows by bucket: summed map-side, at most BUCKETS rows reach the driver."""
    got = hashed(df).select(F.explode(F.concat("wh", "pairs")).alias("h")).select(bucket(F.col("h")).alias("b")).groupBy("b").count().collect()
    out = [0] * BUCKETS
    for b, n in got:
        out[b] = n
    return out


def log_ratios(target: list[int], raw: list[int]) -> list[float]:
    if not sum(target):
        return [0.0] * len(raw)
    t, r = sum(target) + SMOOTHING * len(target), sum(raw) + SMOOTHING * len(raw)
    return [math.log((a + SMOOTHING) / t) - math.log((b + SMOOTHING) / r) for a, b in zip(target, raw, strict=True)]


def repeated_words() -> Column:
    """How many words lie in windows of 8 words that the text (wh) has twice or more."""
    seen = F.col("win")
    marked = F.array_sort(F.transform(seen, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))
    twins = F.filter(F.col("marked"), lambda e, i: (F.get(F.col("marked"), i - 1)["h"] == e["h"]) | F.coalesce(F.get(F.col("marked"), i + 1)["h"] == e["h"], F.lit(False)))
    at = F.array_sort(F.transform(twins, lambda e: e["i"]))
    steps = F.transform(F.col("at"), lambda p, i: F.least(F.lit(WINDOW), F.coalesce(F.get(F.col("at"), i + 1) - p, F.lit(WINDOW))))
    return marked, at, F.aggregate(steps, F.lit(0).cast("long"), lambda a, x: a + x)


def base_measures(df: DataFrame, *keep: str) -> DataFrame:
    """``keep``, wh, pairs and the base measures of each text."""
    text = F.coalesce("text", F.lit(""))
    df = df.select(*keep, text.alias("text"), words(text).alias("ws"), F.filter(F.split(text, "\n"), lambda x: F.length(F.translate(x, SPACE_CHARS, "")) > 0).alias("lines"))
    df = df.withColumn("wh", F.transform("ws", lambda w: F.xxhash64(w))).withColumn("pairs", joined("wh", 1))
    # a window of eight words is two of four, and these are two pairs each
    df = df.withColumn("fours", joined("pairs", 2)).withColumn("win", joined("fours", 4))
    marked, at, repeats = repeated_words()
    # most texts repeat nothing, which the distinct count shows without a sort
    twice = F.size(F.array_distinct("win")) < F.size("win")
    df = df.withColumn("marked", F.when(twice, marked)).withColumn("at", F.when(twice, at))
    return df.select(
        *keep, "wh", "pairs",
        F.size("ws").cast("long").alias("n_words"),
        F.length(F.translate("text", SPACE_CHARS, "")).cast("long").alias("word_chars"),
        (F.length("text") - F.length(F.translate("text", SYMBOLS, ""))).cast("long").alias("n_symbols"),
        (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"),
        F.coalesce(F.when(F.col("at").isNotNull(), repeats), F.lit(0)).cast("long").alias("n_repeat_words"),
    )


def failed() -> Column:
    return (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > MAX_REPEAT_PERCENT * F.col("n_words"))


def quality_rules(docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """doc_id, the base measures, base_failed, score (length-normalised log ratio) and kept of every document."""
    trusted = labels.filter("quality = 1").select("doc_id").distinct()
    raw = bucket_counts(docs.select("text"))
    target = bucket_counts(docs.join(bounded(trusted, MAX_BROADCAST_IDS), "doc_id", "left_semi").select("text"))
    ratio = doubles(log_ratios(target, raw))
    df = base_measures(docs.select("doc_id", "text"), "doc_id")
    out = [c for c in df.columns if c not in ("wh", "pairs")]
    part = lambda column: F.aggregate(column, F.lit(0.0), lambda a, h: a + F.get(ratio, bucket(h)))
    score = (part("wh") + part("pairs")) / F.greatest(F.size("wh") + F.size("pairs"), F.lit(1))
    df = df.withColumn("score", F.round(score, 6)).withColumn("base_failed", failed())
    return df.select(*out, "base_failed", "score", (~F.col("base_failed") & (F.col("score") >= threshold)).alias("kept"))


def op2_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules(table(spark, sf_dir, "documents", "doc_id", "text"), table(spark, sf_dir, "labels", "doc_id", "quality"))


QUERIES: dict[str, Query] = {"op2_quality_rules": op2_quality_rules}
ORACLES: dict[str, str] = {}
