"""A corpus pipeline: each stage works on all that the one before it kept.

Every stage reads the Parquet that its predecessor wrote. STAGES lists them in order. All but the last
return the columns of their input, whatever else these are named. An empty table gives an empty one at every stage."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from relgraph.llm import dedup, mixing, packing, quality_crf, quality_rules
from relgraph.llm.queries import learnable_labels
from relgraph.plans.storage import cut
from relgraph.sources.tables import table


def quality_rules_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the repetition rules reject go.

    A null or empty text has too few words and goes; very long texts are judged whole; repeated rows are judged, and stay, each by
    itself; ties and other columns play no part."""
    return quality_rules.filter_documents(docs)


def quality_classifier_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the conditional random field scores below one half go.

    It learns from the whole table's labelled rows: the rules have removed much of what it must know. A null or empty text
    scores the sample's share of good documents; without labels every text scores 0.5 and stays; very long texts are scored whole;
    repeated rows get one score; a score of just one half stays; rows without doc_id are scored like others."""
    field = quality_crf.fit(table(spark, sf_dir, "documents", "doc_id", "text"), learnable_labels(spark, sf_dir))
    return quality_crf.filter_documents(docs, field)


def near_duplicate_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group stays, that of the smallest doc_id.

    A null or empty text is alike to nothing; rows that repeat doc_id and text stay once; different texts under one doc_id
    both stay if it is the smallest of its group; rows without doc_id stay; very long texts are compared whole."""
    return dedup.keep_one(docs)


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as often as the entropy-balanced mix of sources takes it.

    A null or empty text has no words and is taken once; a null source is a source of its own; repeated rows and rows without
    doc_id are mixed as rows, of equal ones as many as the target needs; a very long text counts with all its words."""
    return mixing.take(docs)


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents in sequences of at most 1024 tokens.

    A null or empty text is the closing id alone; a very long text is cut into pieces; repeated rows, which the mix makes, and rows
    without doc_id are packed each; pieces of equal length are ordered by task and turn. Columns: see ``packing.pack``."""
    return packing.pack(docs)


STAGES = [
    ("quality_rules", quality_rules_stage),
    ("quality_classifier", quality_classifier_stage),
    ("near_duplicates", near_duplicate_stage),
    ("mixing", mixing_stage),
    ("packing", packing_stage),
]

#: SQL has neither the classifier's training nor the tokenizer; tests/llm/test_pipeline.py compares with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages on ``documents``; each result but the last is written to the shared folder and read again."""
    docs = table(spark, sf_dir, "documents")
    for at, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if at < len(STAGES) - 1:
            docs = cut(docs)
    return docs
