"""The queries of this subpackage and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from flatspark.llm import oracles
from flatspark.llm.common import table
from flatspark.llm.decontaminate import find_contamination
from flatspark.llm.language_model import score_documents
from flatspark.llm.mixing import mix
from flatspark.llm.privacy import KINDS, find_personal, joined
from flatspark.llm.quality import judge
from flatspark.llm.secrets import scan_secrets
from flatspark.llm.sentences import remove_repeated_sentences
from flatspark.llm.simhash import near_duplicates
from flatspark.llm.substring import remove_substrings
from flatspark.llm.tokens import count_tokens


def op1_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return remove_substrings(table(spark, sf_dir, "documents"))


def op2_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    judged = judge(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
    return judged.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def op3_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = scan_secrets(table(spark, sf_dir, "documents"))
    return found.select("doc_id", "n_assign", "n_access", "n_hex", F.sha2("base_spans", 256).alias("base_sha256"), "spans", "n_entropy")


def op4_language_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score_documents(table(spark, sf_dir, "documents"))


def op5_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = find_personal(table(spark, sf_dir, "documents"))

    def count(n: int, kind: str) -> Column:
        return F.size(F.filter("base", lambda x: x["kind"] == n)).cast("long").alias(f"n_{kind}")

    return found.select("doc_id", *[count(n, k) for n, k in enumerate(KINDS[:4])], F.sha2(joined(F.col("base")), 256).alias("base_sha256"), joined(F.col("spans")).alias("spans"))


def op6_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = find_contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return found.select("doc_id", "n_words", "n_hit", F.size("items").cast("long").alias("n_items"), F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated"))


def op7_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken")


def op8_simhash_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = near_duplicates(table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def op9_sentence_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return remove_repeated_sentences(table(spark, sf_dir, "documents"))


def op10_token_count(spark: SparkSession, sf_dir: str) -> DataFrame:
    return count_tokens(table(spark, sf_dir, "documents"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_suffix_dedup": op1_suffix_dedup,
        "op2_quality_rules": op2_quality_rules,
        "op3_secret_scan": op3_secret_scan,
        "op4_language_model": op4_language_model,
        "op5_personal_data": op5_personal_data,
        "op6_decontaminate": op6_decontaminate,
        "op7_source_mix": op7_source_mix,
        "op8_simhash_dedup": op8_simhash_dedup,
        "op9_sentence_dedup": op9_sentence_dedup,
        "op10_token_count": op10_token_count,
    }


def oracle_sql() -> dict[str, str]:
    return {"op1_suffix_dedup": oracles.SUBSTRINGS, "op2_quality_rules": oracles.QUALITY, "op6_decontaminate": oracles.LEAKS, "op7_source_mix": oracles.MIX}
