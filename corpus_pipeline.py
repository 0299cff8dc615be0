"""The corpus pipeline: toxic documents go, one document of each group of near
duplicates stays, secrets are masked, sources are mixed to their target weights,
and what is left is packed into training sequences.

Each stage takes (spark, docs, sf_dir) and works on all rows its predecessor kept;
all but the last return the columns of documents, and mixing each row's slot beside
them, by which packing orders its sequences.

Rows: a null or empty text is neither toxic nor a duplicate nor a secret, and packs
as its end token; a null doc_id takes no part in duplicates; rows that share a doc_id
stay or go together; extra columns stay up to the last stage.  An empty table gives
an empty result.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from inclusion_engine.llm import mixing, ngram_join, packing, secrets_scan, toxicity
from inclusion_engine.llm.shared import forget, small_batches, table, written

#: The column of the slots of the schedule.
SLOT = "mix_slot"


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the fitted grammar scores below its threshold."""
    small_batches(spark)
    return toxicity.drop_toxic(docs, toxicity.fit(docs, table(spark, sf_dir, "labels")))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document with the smallest doc_id of each group."""
    small_batches(spark)
    return ngram_join.drop_near_duplicates(docs)


def mask_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, with secrets in their texts replaced by a mark."""
    return secrets_scan.redact(docs, secrets_scan.train(secrets_scan.labelled_findings(spark)))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, in the order of the fair schedule, with their slots in it."""
    return mixing.mixed(docs, slot=SLOT)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of all documents in sequences of 1024 tokens, which follow the schedule where there is one."""
    from inclusion_engine import _tokenizer_assets

    small_batches(spark)
    return packing.packed(docs, _tokenizer_assets.path("byte_bpe_50k.json"), slot=SLOT if SLOT in docs.columns else None)


STAGES = [
    ("toxicity", drop_toxic),
    ("ngram_jaccard_join", drop_near_duplicates),
    ("secret_scan", mask_secrets),
    ("mixing", mix_sources),
    ("packing", pack),
]

#: SQL can't express the fitted grammar, the forest, the schedule or the tokenizer.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        before, docs = docs, written(stage(spark, docs, sf_dir), name)
        forget(before)
    return STAGES[-1][1](spark, docs, sf_dir)
