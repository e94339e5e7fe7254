"""The queries of the training-data operators: production parameters, whole tables, contract columns."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common as C
from . import mixing, packing, quality, recipes, secrets, simhash, suffix, toxicity, trie_counts, warc
from .oracles import ORACLES


def op1_warc_bundles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Writes every page as a record, reads the bundles back and returns what they hold."""
    root, index = warc.write_archives(C.table(spark, sf_dir, "pages"))
    return warc.read_archives(root, index).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def op2_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return recipes.exact_groups(C.table(spark, sf_dir, "documents").select("doc_id", "text"))


def op3_trie_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return trie_counts.token_counts(C.table(spark, sf_dir, "documents").select("doc_id", "text"))


def op4_simhash_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = C.table(spark, sf_dir, "documents").select("doc_id", "text")
    return simhash.near_duplicates(docs).select("doc_id", "fingerprint", "component_id")


def op5_secret_entropy(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = C.table(spark, sf_dir, "documents").select("doc_id", "text")
    return secrets.scanned(docs).select("doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans")


def op6_cube_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = C.table(spark, sf_dir, "documents").select("doc_id", "text", "source")
    return mixing.mixed(docs).select("doc_id", "size", "source_size", "target", "taken")


def op7_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = C.table(spark, sf_dir, "documents").select("doc_id", "text")
    return quality.judged(docs).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def op8_toxicity_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Probabilities of the chain's categories and the toxic verdict for every document."""
    docs = C.table(spark, sf_dir, "documents").select("doc_id", "text")
    model, _, _ = toxicity.train_chain(docs, C.table(spark, sf_dir, "labels"))
    return toxicity.scored(docs, model).select("doc_id", F.round("p_low_quality", 6).alias("p_low_quality"), F.round("p_toxic", 6).alias("p_toxic"), "toxic")


def op9_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = C.table(spark, sf_dir, "documents").select("doc_id", "text")
    return suffix.without_repeats(docs).select("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256")


def op10_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.packed(C.table(spark, sf_dir, "documents").select("doc_id", "text"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_warc_bundles, op2_exact_dedup, op3_trie_token_counts, op4_simhash_dedup, op5_secret_entropy, op6_cube_mixing, op7_quality_rules, op8_toxicity_chain, op9_suffix_dedup, op10_packing)}


def oracle_sql() -> dict[str, str]:
    return dict(ORACLES)
