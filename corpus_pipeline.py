"""From raw documents to token digests: quality rules, line dedup, near-dedup, decontamination, tokenizing.

Each stage reads what its predecessor kept, as a Parquet table in the shared folder, and all but the last return the
columns of documents, extra ones included.

Defined results: null, empty and wordless texts fail the word rule and go with the first stage. Line dedup may empty a text
and keeps its document; near-dedup counts all wordless texts as alike. Of documents of equal text the one of smallest id
stays (one without an id only where there is no other), and of rows that repeat an id and text one. Texts as long as the
input has are read whole. Empty tables give empty results; an empty benchmark removes nothing.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from boxcrack.llm import decontaminate, line_dedup, quality_rules, sentencepiece_bpe, simhash
from boxcrack.llm.common import drop_read, drop_stored, stored, table
from boxcrack.llm.queries import TOKENIZER


def rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the standard policy rejects go."""
    return quality_rules.keep_good(docs)


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Line chunks that an earlier document has go; every document stays, with what is left of its text."""
    return line_dedup.cleaned(docs)


def copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near copies (five-word shingles, similarity 0.8 or more) the document of smallest id stays."""
    return simhash.keep_one(docs)


def leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with a benchmark window go."""
    return decontaminate.drop_contaminated(docs, table(spark, sf_dir, "benchmark"))


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token counts and digests."""
    return sentencepiece_bpe.digests(docs, TOKENIZER)


STAGES = [
    ("quality rules", rules),
    ("line dedup", lines),
    ("near-dedup", copies),
    ("decontamination", leaks),
    ("tokens", tokens),
]
#: The line and near-copy stages hash and iterate in ways that SQL has no functions for; tests use brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for _, stage in STAGES[:-1]:
        before, made = docs, stage(spark, docs, sf_dir)
        docs = stored(made)
        drop_stored(before)
        drop_read(made)
    return STAGES[-1][1](spark, docs, sf_dir)
