"""A training corpus from raw documents: language, lines, near-duplicates, secrets, packing.

Each stage takes (spark, docs, sf_dir), works on all that the one before it kept, and returns a
DataFrame; what it returns is written and read again as the next one's docs.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import wraps

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from eventrules.llm import language, linedup, neardup, packing, secretscan
from eventrules.llm.common import load, materialize, sweep, written

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")

#: Confidence under which a document's language counts as not identified.
LEAST_SCORE = 0.5

#: Near-duplicates link at a similarity of 0.8; a pair there shares no region once in 100,000 times.
NEAR = neardup.Forest(percent=80, least_depth=3)


def _own(docs: DataFrame) -> DataFrame:
    """The columns of documents alone, so that no other one can clash."""
    return docs.select(*COLUMNS)


#: What the last stage wrote on its way.
_WROTE: list[str] = []


def _stage(work: Callable[[SparkSession, DataFrame, str], DataFrame]) -> Callable[[SparkSession, DataFrame, str], DataFrame]:
    """A stage that begins once the result of the one before it has been stored: what that one wrote
    on its way goes, but for tables that ``docs`` reads.  The first stage removes nothing."""

    @wraps(work)
    def run(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
        if work is not language_id.__wrapped__:
            sweep(spark, _WROTE, keep=docs)
        before = len(written())
        out = work(spark, docs, sf_dir)
        _WROTE[:] = written(before)
        return out

    return run


@_stage
def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents without an identifiable language: no letter, or no clear winner."""
    docs = _own(docs)
    model = language.train(docs.where(~F.coalesce(language.held_out(), F.lit(False))))
    if not model.languages:
        return docs.where(F.col("text").rlike(r"\p{L}"))
    judged = language.predict(docs, model, *COLUMNS)
    return judged.where((F.col("lang_pred") != language.UNKNOWN) & (F.col("score") >= LEAST_SCORE)).select(*COLUMNS)


@_stage
def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Removes lines seen before in the corpus; documents of which no word is left go."""
    cleaned = linedup.clean(_own(docs))
    emptied = (F.col("n_removed") > 0) & ~F.coalesce(F.col("text").rlike(r"[^\x20\x09-\x0D]"), F.lit(False))
    size = F.when(F.col("n_removed") > 0, F.length("text")).otherwise(F.col("n_chars")).cast(docs.schema["n_chars"].dataType)
    return cleaned.where(~emptied).withColumn("n_chars", size).select(*COLUMNS)


@_stage
def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-duplicates stays: the smallest doc_id, a null one last."""
    return neardup.distinct_documents(_own(docs), NEAR)


@_stage
def secret_scan(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Replaces live secrets; every document stays."""
    return secretscan.redact(_own(docs))


@_stage
def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of documents in sequences of up to 1024 tokens."""
    return packing.pack(docs)


STAGES = [
    ("language_id", language_id),
    ("line_dedup", line_dedup),
    ("near_dedup", near_dedup),
    ("secret_scan", secret_scan),
    ("packing", pack),
]

#: The stages hash, sort and tokenise beyond what SQL expresses; tests hold them against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stages over ``documents``, each result stored for the next."""
    docs = load(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
