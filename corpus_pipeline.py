"""A training corpus from ``documents``: quality, near duplicates, repeated passages, benchmark copies, sequences.

Every stage takes (spark, docs, sf_dir) and gives a DataFrame; all but the last keep the columns of ``documents``. Stages
are written as Parquet and read again, so each one works on what the one before it kept. The folders that a stage has
written for itself go when the next one begins, unless its ``docs`` still read them.

An empty table stays empty and gives no sequences; columns beyond those of ``documents`` pass through the first four stages
whatever their names. Null, empty and blank texts: the classifier scores them as empty; those that it keeps are one group, of which
one stays; it holds no passages or copies and gives a piece of the end id (and of its blanks) alone.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import wraps

from pyspark.sql import DataFrame, SparkSession

from graphkw.llm.common import discard, materialise, table
from graphkw.llm.decontaminate import keep_clean
from graphkw.llm.near_dups import keep_first
from graphkw.llm.packing import pack_documents
from graphkw.llm.quality import keep_good
from graphkw.llm.suffix_dedup import remove_repeats
from graphkw.session import discard_unread, written

#: bytes from which a repeated passage is taken out; short enough for passages of fifty words, too long for stock phrases
PASSAGE_BYTES = 100

#: folders that the latest stage has written
_left: set[str] = set()


def _stage(f: Callable[[SparkSession, DataFrame, str], DataFrame]):
    """A stage that first frees what the one before it has left, and then notes what it leaves itself."""

    @wraps(f)
    def run_stage(spark, docs, sf_dir):
        discard_unread(docs, _left & written())
        before = written()
        out = f(spark, docs, sf_dir)
        _left.clear()
        _left.update(written() - before)
        return out

    return run_stage


@_stage
def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents that the quality classifier rejects."""
    return keep_good(docs, table(spark, sf_dir, "labels"))


@_stage
def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the document with the smallest doc_id of each group of near duplicates."""
    return keep_first(docs)


@_stage
def repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Takes passages out of every document but the first that has them."""
    return remove_repeats(docs, PASSAGE_BYTES)


@_stage
def benchmark_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents that hold a benchmark passage, edited or not."""
    return keep_clean(docs, table(spark, sf_dir, "benchmark"))


@_stage
def sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Packs the token pieces of what is left into sequences."""
    return pack_documents(docs)


STAGES = [
    ("quality", quality),
    ("near_duplicates", near_duplicates),
    ("repeated_passages", repeated_passages),
    ("benchmark_copies", benchmark_copies),
    ("sequences", sequences),
]

#: no stage can be said in SQL (a trained model, fingerprints, suffix orders, alignments, bin packing)
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES[:-1]):
        kept = materialise(stage(spark, docs, sf_dir))
        if k:
            discard(docs)
        docs = kept
    return STAGES[-1][1](spark, docs, sf_dir)
