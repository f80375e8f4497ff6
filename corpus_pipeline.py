"""The corpus pipeline: five stages over documents, each a written table that the next one reads."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dofspark.llm import line_dedup, mixing, ngram_join, packing, quality
from dofspark.llm.common import shared_dir, table
from dofspark.llm.queries import vocabulary

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def _columns(docs: DataFrame) -> DataFrame:
    """The columns of documents; those that a table lacks are null, and n_chars follows the text."""
    own = [F.col(c) if c in docs.columns else F.lit(None).cast("string").alias(c) for c in COLUMNS[:-1]]
    return docs.select(*own).withColumn("n_chars", F.length("text").cast("long"))


def keep_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops the documents that the classifier rejects. It learns from all labelled documents but the held-out fold."""
    model = quality.train(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
    return _columns(quality.scored(docs, model, "_score").where(F.col("_score") >= quality.KEEP_FROM))


def drop_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Takes repeated lines out of the texts. A text may become empty; no document goes."""
    return _columns(line_dedup.dedup_lines(_columns(docs)))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one row of each group of near duplicates, the one with the least doc_id. Rows are told apart by doc_id and
    text, so a row never goes because another one has its doc_id. Texts without words link with nothing and stay."""
    return ngram_join.one_of_each(_columns(docs))


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Repeats or leaves out documents so that sources come near their shares."""
    return _columns(mixing.mixed(_columns(docs)))


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Packs the mix; copies of a document are packed each on its own."""
    return packing.packed(docs, vocabulary())


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("quality", keep_quality), ("line_dedup", drop_lines), ("near_duplicates", drop_near_duplicates), ("mixing", mix), ("packing", pack),
]

#: Byte-pair encoding and the classifier are beyond SQL; tests compare the run with a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    path = f"{shared_dir(spark)}/pipeline-{uuid.uuid4().hex}"
    for k, (name, stage) in enumerate(STAGES):
        out = stage(spark, docs, sf_dir)
        if k == len(STAGES) - 1:
            return out
        out.write.parquet(f"{path}/{k}-{name}")
        docs = spark.read.parquet(f"{path}/{k}-{name}")
    return docs
