"""A corpus pipeline of five stages; each takes all that the one before it kept.

Every stage but the last returns the columns of documents. A stage's own working tables are removed when the next
one begins, as its result has been written by then.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from linkrules.llm import mixing, neardup, packing, pii, quality
from linkrules.plans.scratch import Scratch

_open: list[Scratch] = []


def _scratch(spark: SparkSession, name: str) -> Scratch:
    while _open:
        last = _open.pop()
        if last.spark is spark:
            last.clear()
    _open.append(Scratch(spark, name))
    return _open[-1]


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality rules keep, without the lines that a host repeats too often."""
    return quality.apply(spark, docs, scratch=_scratch(spark, "stage-quality"))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates."""
    return neardup.apply(spark, docs, scratch=_scratch(spark, "stage-neardup"))


def pseudonyms(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, with pseudonyms for validated numbers and dates."""
    _scratch(spark, "stage-pii")
    return pii.apply(docs, pii.session_key(spark))


def source_mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The mixture of sources: a document appears once for each pass that takes words of it."""
    return mixing.apply(spark, docs, scratch=_scratch(spark, "stage-mixing"))


def packing_plan(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of all documents and their places in sequences of at most 1024 tokens."""
    return packing.pack(spark, docs, scratch=_scratch(spark, "stage-packing"))


STAGES = [
    ("quality_rules", quality_rules),
    ("minmax_neardup", near_duplicates),
    ("format_preserving_pii", pseudonyms),
    ("source_mixing", source_mixture),
    ("configuration_packing", packing_plan),
]

ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents; each result but the last is written to the shared folder and read again."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    between = Scratch(spark, "pipeline")
    for name, stage in STAGES[:-1]:
        docs = between.keep(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)


query = run
