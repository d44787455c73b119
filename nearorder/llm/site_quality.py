"""Document quality from a classifier and from hierarchical empirical Bayes over sites.

1. A logistic classifier over measures of the text gives each document a probability.  It is fitted on the driver on at
   most ``TRAIN_ROWS`` labelled documents, the first by a hash of the id.
2. Probabilities are summed by host (source) and by path (source, lang) over all documents.  Beta priors are fitted to the
   spread of the sites' means: hosts shrink toward the global mean, paths toward their host, each the more the fewer
   documents it has.
3. A document's log odds are its own plus those of its path's posterior less the global ones.  Its own part is taken out
   of the sums first, so nothing counts twice.

Probabilities are summed as integers of ``UNIT``, so results don't depend on the order of sums.  The site table is
broadcast if a count proves it small, and else joined by the site.

Defined results: null source and lang are sites of their own, together with the empty string; a null or blank text has
the measures of no words; labels of several rows for one doc_id are joined by their minimum; repeated rows count and
are judged each; without both classes of labels everything is kept; extra columns are kept by ``keep_good`` and ignored by
the query; an empty table gives no rows.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from operator import eq

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from nearorder.llm.common import Query, bounded, durable, slices, table

TRAIN_ROWS = 20_000
UNIT = 1_000_000
THRESHOLD = 0.5
MAX_SITES = 1_000_000
SYMBOLS, CAPITALS, SHOUTS, BARS, DIGITS = (list(x) for x in (rb"#*$%&<>@^~=+\\", b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"!?", b"|", b"0123456789"))
MEASURES = ("log_words", "word_length", "symbols", "capitals", "shouts", "bars", "digits", "distinct", "stutter", "dup_lines", "tiny")


def measures(text: str | None) -> list[float]:
    """The MEASURES of a text."""
    raw = (text or "").encode("utf-8", "surrogatepass")
    ws, lines = raw.split(), [x for x in raw.split(b"\n") if x.strip()]
    count = np.bincount(np.frombuffer(raw, np.uint8), minlength=256)
    n, some, size = len(ws), max(1, len(ws)), max(1, len(raw))
    of = lambda chars: int(count[chars].sum())
    return [
        math.log1p(n),
        math.log1p(sum(map(len, ws)) / some),
        of(SYMBOLS) / size,
        of(CAPITALS) / size,
        of(SHOUTS) / some,
        of(BARS) / some,
        of(DIGITS) / size,
        len(set(ws)) / some,
        sum(map(eq, ws, ws[1:])) / some,
        (len(lines) - len(set(lines))) / max(1, len(lines)),
        float(n < 20),
    ]


def spread(row: np.ndarray) -> np.ndarray:
    """The measures with their squares and an offset."""
    return np.concatenate([row, row**2, np.ones((*row.shape[:-1], 1))], axis=-1)


def fit(docs: DataFrame, labels: DataFrame) -> list[float] | None:
    """Weights for ``spread``, of unscaled measures; None without both classes."""
    known = labels.filter("quality is not null and doc_id is not null").groupBy("doc_id").agg(F.min("quality").alias("quality"))
    chosen = F.broadcast(known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(TRAIN_ROWS))  # bounded by the limit

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches, 2):
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array([measures(t) for t in b.column(2).to_pylist()], pa.list_(pa.float64()))], ["doc_id", "quality", "x"])

    got = docs.join(chosen, "doc_id").select("doc_id", "quality", "text").mapInArrow(run, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, quality int, x array<double>").dropDuplicates(["doc_id"])
    rows = np.array(sorted((r.doc_id, r.quality, *r.x) for r in got.collect()), float).reshape(-1, len(MEASURES) + 2)
    x, y = spread(rows[:, 2:]), (rows[:, 1] > 0).astype(float)
    if not 0 < y.sum() < len(y):
        return None
    mean, dev = x.mean(axis=0), x.std(axis=0)
    mean[-1], dev[-1] = 0, 1
    dev[dev == 0] = 1
    z, w = (x - mean) / dev, np.zeros(x.shape[1])
    for _ in range(60):
        p = 1 / (1 + np.exp(-np.clip(z @ w, -30, 30)))
        step = np.linalg.solve((z * (p * (1 - p))[:, None]).T @ z + 0.5 * np.eye(len(w)), z.T @ (y - p) - 0.5 * w)
        w += step
        if np.abs(step).max() < 1e-9:
            break
    plain = w / dev
    plain[-1] -= (plain * mean)[:-1].sum()
    return [round(float(v), 9) for v in plain]


def with_probability(df: DataFrame, weights: list[float]) -> DataFrame:
    """``df`` with a last column __p: the classifier's probability for each text, in whole UNITs."""
    at, w = df.columns.index("text"), np.array(weights)

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches, at):
            z = spread(np.array([measures(t) for t in b.column(at).to_pylist()]).reshape(-1, len(MEASURES))) @ w
            p = np.rint(UNIT / (1 + np.exp(-np.clip(z, -9, 9)))).astype(np.int64)
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(p)], [*b.schema.names, "__p"])

    return df.mapInArrow(add, T.StructType([*df.schema.fields, T.StructField("__p", T.LongType())]))


def _logit(p: Column) -> Column:
    return F.log(p / (1 - p))


def _strength(mean: float, sites: int, rows: int, squares: float) -> float:
    """Prior documents of a Beta prior, by moments: from the spread of site means around their parent's."""
    if sites < 2 or not 0 < mean < 1:
        return 1e6
    var = squares / max(1, rows)
    noise = mean * (1 - mean) * sites / max(1, rows)
    return min(1e6, max(1.0, mean * (1 - mean) / max(1e-12, var - noise) - 1))


def site_sums(scored: DataFrame) -> tuple[DataFrame, dict[str, float]]:
    """(host, path, sums and counts of both) and the global mean and prior strengths.  ``scored`` is read once."""
    paths = durable(scored.groupBy("host", "path").agg(F.sum("p").alias("path_p"), F.count("*").alias("path_n")))
    hosts = paths.groupBy("host").agg(F.sum("path_p").alias("host_p"), F.sum("path_n").alias("host_n"))
    sites = paths.join(hosts, "host")
    # a few sums over all sites are all that the driver needs
    a = hosts.agg(F.sum("host_p").alias("p"), F.sum("host_n").alias("n"), F.count("*").alias("k"), F.sum(F.col("host_p") / UNIT * F.col("host_p") / UNIT / F.col("host_n")).alias("pp")).first()
    if not a.n:
        return sites, {"mean": 0.5, "k_host": 1.0, "k_path": 1.0}
    mean = a.p / UNIT / a.n
    gap = F.col("path_p") / UNIT / F.col("path_n") - F.col("host_p") / UNIT / F.col("host_n")
    b = sites.agg(F.count("*").alias("k"), F.sum(F.col("path_n") * gap * gap).alias("s")).first()
    return sites, {"mean": mean, "k_host": round(_strength(mean, a.k, a.n, a.pp - a.n * mean**2), 4), "k_path": round(_strength(mean, b.k - a.k + 1, a.n, b.s), 4)}


def judge(docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD, texts: bool = True) -> DataFrame:
    """All columns of ``docs``, with __document, __host, __path, __score (probabilities) and __kept.

    Texts are measured twice, for the sites and for the verdicts; without ``texts`` (the text column then is left out)
    once, as the probabilities are kept instead."""
    weights = fit(docs.select("doc_id", "text"), labels)
    if weights is None:
        docs = docs if texts else docs.drop("text")
        return docs.select("*", *(F.lit(None).cast("double").alias(c) for c in ("__document", "__host", "__path", "__score")), F.lit(True).alias("__kept"))
    site = [F.coalesce("source", F.lit("")).alias("host"), F.coalesce("lang", F.lit("")).alias("path")]
    if texts:
        df = with_probability(docs, weights)
        scored = with_probability(docs.select("text", "source", "lang"), weights)
    else:
        df = scored = durable(with_probability(docs, weights).drop("text"))
        docs = docs.drop("text")
    sites, g = site_sums(scored.select(*site, F.col("__p").alias("p")))
    sites = sites.select(F.col("host").alias("__h"), F.col("path").alias("__q"), *(F.col(c).alias(f"__{c}") for c in ("path_p", "path_n", "host_p", "host_n")))
    df = df.join(bounded(sites, MAX_SITES), (F.coalesce("source", F.lit("")) == F.col("__h")) & (F.coalesce("lang", F.lit("")) == F.col("__q")))
    p = F.col("__p") / UNIT
    host = (g["k_host"] * g["mean"] + (F.col("__host_p") - F.col("__p")) / UNIT) / (g["k_host"] + F.col("__host_n") - 1)
    path = (g["k_path"] * F.col("__host") + (F.col("__path_p") - F.col("__p")) / UNIT) / (g["k_path"] + F.col("__path_n") - 1)
    inside = lambda x: F.greatest(F.lit(1e-4), F.least(F.lit(1 - 1e-4), x))
    odds = _logit(inside(p)) + _logit(inside(F.col("__path"))) - math.log(max(1e-4, g["mean"]) / max(1e-4, 1 - g["mean"]))
    df = df.withColumn("__host", host).withColumn("__path", path).withColumn("__document", p).withColumn("__score", 1 / (1 + F.exp(-odds)))
    return df.select(*docs.columns, "__document", "__host", "__path", "__score", (F.col("__score") >= threshold).alias("__kept"))


def keep_good(docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """``docs``, all columns, without the rows that are judged bad."""
    return judge(docs, labels, threshold).filter("__kept").select(*docs.columns)


def op8_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents", "doc_id", "text", "lang", "source")
    out = judge(docs, table(spark, sf_dir, "labels", "doc_id", "quality"), texts=False)
    return out.select("doc_id", F.round("__document", 6).alias("document_posterior"), F.round("__host", 6).alias("host_posterior"), F.round("__path", 6).alias("path_posterior"), F.round("__score", 6).alias("score"), F.col("__kept").alias("kept"))


QUERIES: dict[str, Query] = {"op8_quality_classifier": op8_quality_classifier}
