"""The corpus pipeline: five stages over ``documents``, each written as Parquet and read again by the next.

Each stage works on all that its predecessor kept.  All but the last return the columns of documents;
the last returns the mix: what is taken of every document that is left.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from gridweave.llm.common import discard, store, table
from gridweave.llm.decontaminate import remove_benchmark
from gridweave.llm.language_id import keep_identified
from gridweave.llm.line_dedup import dedup_lines
from gridweave.llm.mixing import mix_sources
from gridweave.llm.similar import drop_near_duplicates


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language the network can tell; the rest goes. Learned from the labels of these documents."""
    return keep_identified(docs)


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines that stand on many sites are cut; every document stays."""
    return dedup_lines(docs)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of similar texts stays: five-word shingles, Jaccard similarity of 0.8 or more."""
    return drop_near_duplicates(docs)


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark window of ten words go."""
    return remove_benchmark(docs, table(spark, sf_dir, "benchmark"))


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Words taken of each document so that the sources meet their target weights."""
    return mix_sources(docs).select("doc_id", "source", "size", "source_size", "target", "taken")


STAGES = [("language_id", language_id), ("line_dedup", line_dedup), ("simhash_near_dedup", near_dedup), ("benchmark_decontamination", decontaminate), ("source_mixing", mix)]

#: Trained and iterative stages are beyond SQL; tests/llm hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents of ``sf_dir``."""
    docs, written = table(spark, sf_dir, "documents"), []
    for name, stage in STAGES[:-1]:
        docs = store(stage(spark, docs, sf_dir), f"stage-{name}")
        discard(*written)  # what came before is in what has just been written
        written = [docs]
    return STAGES[-1][1](spark, docs, sf_dir)
