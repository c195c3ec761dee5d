"""A corpus pipeline of five stages, each one text operator over all that the stage before it kept.

Each function takes (spark, docs, sf_dir) and returns a DataFrame; each result is written to the shared folder and read
back as the next one's ``docs``. All but the last return the columns of ``documents``, whatever their names.

In all stages null and empty texts are texts without words: they aren't toxic, have no line to lose, are copies of each
other (the smallest doc_id stays), hold no test item, and have no tokens. Rows with a null doc_id stay in every stage; rows
that repeat a doc_id are judged together where documents are compared. An empty table gives an empty one.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from taxotime.llm import bpe, decontaminate, linedup, simhash, toxicity
from taxotime.llm.common import staged, table
from taxotime.llm.queries import tokenizer_path


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the lexicon rejects go. It is learned from the labelled rows of the given table."""
    lexicon = toxicity.learn(table(spark, sf_dir, "documents", "doc_id", "text"), table(spark, sf_dir, "labels", "doc_id", "toxic"))
    return toxicity.keep_clean(docs, lexicon)


def drop_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines that match an earlier line, of any length, go; every document stays."""
    return linedup.without_later_lines(docs)


def drop_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near-duplicates, by five-word shingles and a similarity of 0.8, one document stays."""
    return simhash.keep_one(docs, words=5, similarity=0.8)


def drop_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a test item go."""
    return decontaminate.without_leaks(docs, table(spark, sf_dir, "benchmark"))


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of what is left, with the decoded text."""
    return bpe.encode(docs, tokenizer_path())


STAGES = [
    ("toxicity", drop_toxic),
    ("line dedup", drop_lines),
    ("near-dedup", drop_copies),
    ("decontamination", drop_leaks),
    ("encoding", encode),
]

#: Not expressible in SQL as a whole (learned lexicon, tokenizer); tested against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = staged(stage(spark, docs, sf_dir), f"stage-{name.replace(' ', '-')}")
    return docs
