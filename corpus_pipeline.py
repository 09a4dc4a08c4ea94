"""A corpus pipeline in five stages over ``documents``: quality classifier, near-duplicate
removal, secret redaction, mixing to target weights, packing into sequences.

Each stage gets the rows its predecessor kept (written as Parquet and read again), decides on
all of them and, but for the last, returns the columns of ``documents``.

Defined results, for every stage: an empty table gives an empty one; a null text counts as
empty; rows with a null or repeated doc_id, null language or source are rows like any other;
texts are read whole, however long; further columns pass through, whatever their names."""
from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ranklists.llm import common, mixing, neardup, packing, quality, secrets

#: Target weights by source; None: by the sources' numbers of documents (mixing.POWER).
WEIGHTS: dict[str, float] | None = None


def quality_classifier(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose posterior of good quality is high enough; the others go. Each row is judged
    on its own, repeated or not; without labels all stay."""
    judged = quality.classify(docs, common.table(spark, sf_dir, "labels"), carry=tuple(docs.columns))
    return judged.where("kept").select(*docs.columns)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies (five-word shingles, similarity 0.8): the one
    with the least doc_id. Rows without a doc_id can't be named as copies and stay."""
    gone = common.settle(neardup.near_duplicates(docs).where("not kept and doc_id is not null").select(F.col("doc_id").alias("_gone")).distinct())
    return docs.join(common.side(gone), F.col("doc_id") == F.col("_gone"), "left_anti")


def secret_scan(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, with every secret replaced by its kind; n_chars follows a changed text, a
    null text stays null."""
    return secrets.redacted(docs)


def source_mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, in the order of the mix: every row once, repeated ones too; a null source
    is the empty one."""
    return mixing.mixed(docs, WEIGHTS)


def sequence_packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of all documents with their places in sequences, which follow the mix. A
    stored table has no order, so the mix of the same rows is drawn again: places follow from
    the rows alone. A null text is its end token alone; each row is packed on its own."""
    return packing.packed(docs, order=mixing.order_of(docs, WEIGHTS), row=mixing.row_hash())


def _apart(stage: Callable[[SparkSession, DataFrame, str], DataFrame]) -> Callable[[SparkSession, DataFrame, str], DataFrame]:
    """The stage with further columns of the table under neutral names meanwhile, so that none
    clashes with a column of an operator."""

    def run_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
        extra = {c: f"_further_{i}" for i, c in enumerate(c for c in docs.columns if c not in common.DOCUMENT_COLUMNS)}
        back = {v: k for k, v in extra.items()}
        out = stage(spark, docs.withColumnsRenamed(extra), sf_dir)
        return out.withColumnsRenamed(back)

    return run_stage


STAGES = [
    ("quality_classifier", _apart(quality_classifier)),
    ("near_duplicates", _apart(near_duplicates)),
    ("secret_scan", _apart(secret_scan)),
    ("source_mixing", _apart(source_mixing)),
    ("sequence_packing", _apart(sequence_packing)),
]

#: The stages train a model, draw signatures and call a tokenizer: SQL can't express them.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.documents(spark, sf_dir)
    for name, stage in STAGES:
        docs = stage(spark, docs, sf_dir)
        if name != STAGES[-1][0]:
            docs = common.settle(docs)
    return docs
