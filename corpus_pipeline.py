"""Training-data pipeline: five stages over ``documents``, each written as Parquet and read again by the next.

1. quality classifier: documents that it rejects go.
2. SimHash near-dedup: of each group one document stays, the one with the smallest id.
3. benchmark decontamination: documents that overlap a benchmark item go.
4. secret scans: found secrets are replaced in the text; n_chars follows.
5. SentencePiece: the texts' ids, and whether decoding gives the text back.

A stage's folder is removed once the next one has been written; the last one, which the result reads, stays.

Defined results: a document with a null or empty text is judged by its lack of words, linked with the others of its kind
in stage 2, and has null or no ids if it's kept; repeated rows count once after stage 2; rows with a null doc_id go
through like others; an empty table gives an empty result with the same columns; other columns of ``documents`` are kept
up to stage 4, whatever their names.
"""

from __future__ import annotations

import os
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nearorder.llm import decontamination, secrets, segmentation, simhash, site_quality
from nearorder.llm.common import shared_folder, table

Stage = Callable[[SparkSession, DataFrame, str], DataFrame]


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return site_quality.keep_good(docs, table(spark, sf_dir, "labels", "doc_id", "quality"))


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return simhash.keep_first(docs)


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontamination.clean(docs, table(spark, sf_dir, "benchmark", "item_id", "text"))


def mask_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    out = secrets.redact(docs)
    return out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else out


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return segmentation.encode_documents(docs, segmentation.read_model(segmentation.model_path()))


STAGES: list[tuple[str, Stage]] = [
    ("quality_classifier", quality),
    ("simhash_near_dedup", near_dedup),
    ("benchmark_decontamination", decontaminate),
    ("secret_scans", mask_secrets),
    ("sentencepiece", encode),
]
ORACLE_SQL = None  # tested stage by stage against brute force


def _remove(spark: SparkSession, path: str) -> None:
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, folder, before = table(spark, sf_dir, "documents"), os.path.join(shared_folder(spark), f"pipeline-{uuid.uuid4().hex}"), None
    for name, stage in STAGES:
        stage(spark, docs, sf_dir).write.parquet(f"{folder}/{name}")
        docs = spark.read.parquet(f"{folder}/{name}")
        if before:
            _remove(spark, before)
        before = f"{folder}/{name}"
    return docs
