"""The corpus pipeline: toxicity, line dedup, near-dedup, mixing, packing.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame that is written as Parquet and reread as the next
stage's ``docs``; all but the last return the columns of ``documents``. The classifier, the shingle hashes and the
tokenizer are beyond SQL, so there is no ORACLE_SQL: the tests hold line dedup, near-dedup, mixing and packing against
brute force on their own input, toxicity against labels and a plain forward pass, and ``run`` against its stages.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from localfirst.llm import line_dedup, mixing, near_dedup, packing, toxicity
from localfirst.llm.common import materialize, read


def keep_civil(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the toxicity classifier rejects go; all others stay as they are."""
    return toxicity.drop_toxic(docs, read(spark, sf_dir, "labels"))


def drop_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines repeated across documents stay in one document; no document goes, not even one left empty."""
    return line_dedup.drop_repeated_lines(docs)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies stays (five-word shingles, similarity of 0.8 and more)."""
    return near_dedup.drop_near_copies(docs, shingle=5, percent=80)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as often as its source's target asks; the last one of a source is cut at its budget."""
    return mixing.mixed_documents(docs)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of documents with their sequences and offsets."""
    return packing.pack(docs)


STAGES = [
    ("toxicity", keep_civil),
    ("line_dedup", drop_lines),
    ("near_dedup", drop_near_copies),
    ("mixing", mix_sources),
    ("packing", pack_sequences),
]

ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir), f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
