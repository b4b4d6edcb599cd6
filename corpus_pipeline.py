"""A training-corpus pipeline: five of the llm operators, one after another, each on all that its predecessor kept.

The stages up to the last return the columns of documents; the last returns the packed pieces. run() writes each stage's
result to the shared folder and reads it back for the next one.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from evalpipe.llm import decontaminate, exact_dedup, near_dup, packing, quality
from evalpipe.llm.frames import Scratch


def _quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier accepts; it is fitted on the labelled ones among them."""
    return quality.drop_rejected(docs, quality.fit_from(docs.select("doc_id", "text"), spark.read.parquet(f"{sf_dir}/labels.parquet").select("doc_id", "quality")))


def _exact(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of equal texts, the row with the largest doc_id."""
    return exact_dedup.drop_exact_copies(docs)


def _near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of linked documents, the one with the smallest doc_id."""
    return near_dup.one_of_each(docs, Scratch(spark))


def _decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a benchmark window."""
    return decontaminate.decontaminate(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet").select("item_id", "text"))


def _pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The packed pieces of the documents that are left."""
    from evalpipe import _tokenizer_assets

    parts = packing.pieces(docs.select("doc_id", "text"), _tokenizer_assets.path("word_bpe_49k.json"), end_id=0)
    return packing.pack(parts, Scratch(spark))


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("quality_classifier", _quality),
    ("exact_dedup", _exact),
    ("ngram_jaccard_join", _near),
    ("benchmark_decontamination", _decontaminate),
    ("best_fit_packing", _pack),
]

#: SQL can't express the classifier or the packing; tests/llm holds run() against a plain version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    scratch = Scratch(spark)
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = scratch.keep(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
