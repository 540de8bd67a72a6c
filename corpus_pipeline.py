"""Corpus pipeline: stages over documents, each written and read again by whoever runs them one by one.

All stages but the last return the columns of documents; where a stage changes a text, n_chars follows. What becomes of
nulls, empty texts, ties and repeated rows is said by each operator. ORACLE_SQL is None: near-duplicates and
tokenising are beyond SQL, and tests hold the stages against brute force instead.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treecast.llm import bagminhash, bpe, common, entry, lines, packing, pii, rules


def _safely(df: DataFrame, stage: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """Run a stage with all columns but doc_id and text under names that clash with none of its own. The stage may
    change the text."""
    inside = [c if c in ("doc_id", "text") else f"column_{i}" for i, c in enumerate(df.columns)]
    out = stage(df.toDF(*inside)).select(*inside).toDF(*df.columns)
    if "n_chars" not in df.columns:
        return out
    return out.withColumn("n_chars", F.length("text").cast(df.schema["n_chars"].dataType))


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that policy 2 rejects go."""
    return _safely(docs, lambda df: rules.ledger(df).filter(rules.passes(2)))


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Later copies of lines go, also of single ones, and so do documents that have no word left for it."""
    return _safely(docs, lambda df: lines.remove_runs(df, run=1).filter(r"n_removed = 0 OR text RLIKE '[^\\x20\\x09-\\x0D]'"))


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of near-duplicates stays."""
    return bagminhash.keep_first(docs)


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Spans of personal data are replaced by their kind."""
    return _safely(docs, lambda df: pii.find(df).withColumn("text", pii.masked()))


def best_fit_packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents become pieces in sequences of at most 1024 tokens."""
    content = entry.read_file(entry.PLAIN_JSON)
    return packing.pack_documents(docs.select("doc_id", "text"), bpe.Vocabulary.from_json(content, entry.pattern()), special=bpe.added_tokens(content))


STAGES = [
    ("quality_rules", quality_rules),
    ("line_dedup", line_dedup),
    ("near_dedup", near_dedup),
    ("personal_data", personal_data),
    ("best_fit_packing", best_fit_packing),
]
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = common.cut(stage(spark, docs, sf_dir), name)
    return docs
