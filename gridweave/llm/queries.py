"""The queries op1 to op10 over the test tables, with their production parameters.

Each gives its operator the whole table and derives the columns of the result from what comes back.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from gridweave.llm.common import table
from gridweave.llm.decontaminate import find_benchmark_windows
from gridweave.llm.language_id import identify_languages
from gridweave.llm.license_scan import scan_licenses
from gridweave.llm.line_dedup import line_report
from gridweave.llm.mixing import mix_sources
from gridweave.llm.oracles import ORACLES  # noqa: F401  registered by the entry module
from gridweave.llm.quality_rules import apply_quality_rules
from gridweave.llm.simhash import near_duplicates
from gridweave.llm.substring_dedup import dedup_substrings
from gridweave.llm.token_counts import count_tokens
from gridweave.llm.warc import archive_pages

#: The public vocabulary that op2 counts by; the operator takes any path of its kind.
VOCABULARY = "byte_bpe_50k.json"


def compact(out: DataFrame, source: DataFrame, per_file: int = 200_000) -> DataFrame:
    """Results of short rows, as many as ``source`` has, dealt to few files instead of a tiny one for each scanning task."""
    return out.repartition(max(1, -(-source.count() // per_file)))


def op1_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fingerprint and near-duplicate component of every document."""
    docs = table(spark, sf_dir, "documents")
    return compact(near_duplicates(docs).select("doc_id", "fingerprint", "component_id"), docs)


def op2_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tokens of every whole text."""
    from gridweave import _tokenizer_assets

    docs = table(spark, sf_dir, "documents")
    return compact(count_tokens(docs, str(_tokenizer_assets.path(VOCABULARY))), docs)


def op3_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bytes of every document that repeat an earlier 100-byte string."""
    docs = table(spark, sf_dir, "documents")
    return compact(dedup_substrings(docs).select("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"), docs)


def op4_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rule counts and the verdict of document and host for every document."""
    docs = table(spark, sf_dir, "documents")
    out = apply_quality_rules(docs).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "host_rejected", "kept")
    return compact(out, docs)


def op5_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Licence phrases, labels and score of every document."""
    docs = table(spark, sf_dir, "documents")
    return compact(scan_licenses(docs), docs)


def op6_warc_archives(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every page as a record of archives that were written and read back, in the order of the merged index."""
    out = archive_pages(table(spark, sf_dir, "pages"))
    return out.select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to", "url_key", "date")


def op7_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Language of every document."""
    docs = table(spark, sf_dir, "documents")
    return compact(identify_languages(docs), docs)


def op8_benchmark_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Benchmark windows of ten words in every document."""
    docs = table(spark, sf_dir, "documents")
    out = find_benchmark_windows(docs, table(spark, sf_dir, "benchmark"))
    return compact(out.select("doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated"), docs)


def op9_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cross-site lines removed from every document."""
    docs = table(spark, sf_dir, "documents")
    return compact(line_report(docs).select("doc_id", "n_lines", "n_removed", "kept_sha256"), docs)


def op10_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words that the mix takes from every document."""
    docs = table(spark, sf_dir, "documents")
    return compact(mix_sources(docs).select("doc_id", "source", "size", "source_size", "target", "taken"), docs)


QUERIES = {
    f.__name__: f
    for f in (
        op1_simhash_near_dedup,
        op2_token_counts,
        op3_substring_dedup,
        op4_quality_rules,
        op5_license_scan,
        op6_warc_archives,
        op7_language_id,
        op8_benchmark_decontamination,
        op9_line_dedup,
        op10_source_mixing,
    )
}
