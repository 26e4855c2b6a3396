"""From raw documents to training sequences: reject, deduplicate, clean, decontaminate, pack.

Each stage is (name, function); a function takes (spark, docs, sf_dir) and returns a DataFrame, which ``run``
writes as Parquet to the shared folder and reads again as the next stage's docs. All but the last return the columns of documents.

Defined cases: a null text counts as empty, and empty texts are scored like any other; repeated rows are copies, of which one stays;
of documents with equal text the one with the smallest doc_id stays, rows without doc_id all stay; an empty table gives no sequences; further columns are
carried to the last stage, whatever they are called, and n_chars follows the text where there is such a column.
"""

from __future__ import annotations

from motif_blocks import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from motif_blocks.llm import op2_packing, op4_decontamination, op6_quality, op8_jaccard_join, op10_suffix_dedup
from motif_blocks.llm.common import delete, free_name, materialize, table


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier accepts; it learns from the labels of documents that are not held out."""
    model = op6_quality.train(docs, table(spark, sf_dir, "labels"))
    return op6_quality.accepted(docs, model)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of similar texts."""
    return op8_jaccard_join.one_of_each(docs)


def repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without passages of 50 words and more that occur elsewhere too; documents of which nothing is left go."""
    had = free_name(docs, "had_text")
    rest = op10_suffix_dedup.cleaned(docs.withColumn(had, F.coalesce(F.length("text") > 0, F.lit(False))))
    rest = rest.filter(~F.col(had) | (F.length("text") > 0)).drop(had)
    return rest.withColumn("n_chars", F.length("text").cast("long")) if "n_chars" in docs.columns else rest


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a passage near any benchmark item."""
    return op4_decontamination.decontaminated(docs, table(spark, sf_dir, "benchmark"))


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of the remaining documents in training sequences."""
    return op2_packing.pack(docs, _tokenizer_assets.path("byte_bpe_50k.json"))


STAGES = [
    ("quality classifier", quality),
    ("n-gram Jaccard join", near_duplicates),
    ("suffix-array dedup", repeated_passages),
    ("benchmark decontamination", decontamination),
    ("packing", packing),
]
ORACLE_SQL = None  # a trained classifier and token ids are beyond SQL; tests hold each stage against brute force


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, last = table(spark, sf_dir, "documents"), None
    for k, (_, stage) in enumerate(STAGES):
        docs, path = materialize(stage(spark, docs, sf_dir), f"pipeline-{k}")
        if last:
            delete(spark, last)
        last = path
    return docs
