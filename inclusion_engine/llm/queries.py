"""One query for each operator, over its whole table, and the SQL of those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import context_tree, cover_tree, fingerprints, licenses, mixing, ngram_join, packing, secrets_scan, substrings, toxicity
from .shared import table


def op1_cover_tree_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cover_tree.near_duplicates(table(spark, sf_dir, "embeddings"))


def op2_ngram_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ngram_join.near_duplicates(table(spark, sf_dir, "documents"))


def op3_multiset_fingerprint(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprints.fingerprints(table(spark, sf_dir, "documents"))


def op4_fm_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substrings.remove_repeated(table(spark, sf_dir, "documents"), texts=False).drop("kept_text")


def op5_toxicity_grammar(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return toxicity.scored(docs, toxicity.fit(docs, table(spark, sf_dir, "labels"))).drop("clauses")


def op6_forest_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    forest = secrets_scan.train(secrets_scan.labelled_findings(spark))
    return secrets_scan.findings(table(spark, sf_dir, "documents"), forest)


def op7_patience_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.findings(table(spark, sf_dir, "documents"))


def op8_context_tree_score(spark: SparkSession, sf_dir: str) -> DataFrame:
    return context_tree.scores(table(spark, sf_dir, "documents"))


def op9_fair_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "source", "n_chars")
    return mixing.scheduled(docs)


def op10_hilbert_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from inclusion_engine import _tokenizer_assets

    return packing.packed(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_cover_tree_dedup": op1_cover_tree_dedup,
    "op2_ngram_jaccard_join": op2_ngram_jaccard_join,
    "op3_multiset_fingerprint": op3_multiset_fingerprint,
    "op4_fm_substring_dedup": op4_fm_substring_dedup,
    "op5_toxicity_grammar": op5_toxicity_grammar,
    "op6_forest_secret_scan": op6_forest_secret_scan,
    "op7_patience_license_scan": op7_patience_license_scan,
    "op8_context_tree_score": op8_context_tree_score,
    "op9_fair_mixing": op9_fair_mixing,
    "op10_hilbert_packing": op10_hilbert_packing,
}

ORACLES: dict[str, str] = {
    "op1_cover_tree_dedup": cover_tree.ORACLE,
    "op2_ngram_jaccard_join": ngram_join.ORACLE,
    "op4_fm_substring_dedup": substrings.ORACLE,
}
