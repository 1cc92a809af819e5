"""Corpus pipeline: quality rules, near-duplicates, secrets, mixing and tokens, each stage written before the next.

Defined cases, for every stage: nulls in any column, empty and very long texts are handled as their operator says;
ties and repeated rows give the same rows however they are dealt to tasks; an empty table gives an empty one; extra
columns are carried, and names that clash with an operator's own raise.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from edgemine.llm import mixing, near_dup, pieces, quality, secrets
from edgemine.session import table, written


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that fail the base rule or lie beyond their group's fences go.

    A null or empty text has no words and goes; a null language or source is a group of its own; repeated rows stay together or go together.
    """
    return quality.accepted(docs)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies stays (five-word shingles, similarity 0.8 or more).

    Texts without words stay, each row of its own id and text; documents that share a doc_id, or have none, are told
    apart by their texts; of rows equal in both the least by all columns stays.
    """
    return near_dup.deduplicated(docs, n=5, percent=80)


def secret_scan(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Secrets are masked; every document stays, a null text as null; ``n_chars`` follows the new text."""
    return secrets.redacted(docs)


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents occur as often as the mix of sources uses them: not at all, once or twice.

    A text without words has no size and is not used; rows equal in every column share what the plan gives them.
    """
    return mixing.repeated(docs)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document with its token ids; a null or empty text has none."""
    return pieces.encoded(docs)


STAGES = [
    ("quality rules", quality_rules),
    ("near-dedup", near_dedup),
    ("secret scan", secret_scan),
    ("mix", mix),
    ("encode", encode),
]
#: Set similarity over components, a trained forest and a tokenizer have no SQL form; the tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = written(docs, f"stage-{name.replace(' ', '-')}")
    return docs
