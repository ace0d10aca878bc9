"""A corpus pipeline of five stages; each is written as Parquet and read again before the next."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from axiscube.llm import decontaminate, line_dedup, mixing, simhash, toxicity
from axiscube.llm.common import discard, materialise
from axiscube.llm.queries import MAX_EPOCHS, TOXIC_AT, WEIGHTS, domain_of, table

LINE_DOCS = 2  # documents from which a line counts as repeated


def toxicity_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose toxicity score is under the threshold."""
    model = toxicity.fit_toxicity(docs, table(spark, sf_dir, "labels"))
    return toxicity.score_toxicity(docs, model).where(F.col("toxic_score") < TOXIC_AT).select(*docs.columns)


def line_dedup_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, less the lines found in LINE_DOCS or more but for the first, which stays in the document of the smallest id; n_chars follows the text."""
    out = line_dedup.drop_repeated_lines(docs, min_docs=LINE_DOCS, keep="first")
    return out.withColumn("n_chars", F.length("text").cast("long")).select(*docs.columns)


def near_dedup_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents less those whose five-word shingles are to four fifths those of one of a smaller id; by three SimHash fingerprints at three differing bits, then by prefixes of the shingles, which miss no pair."""
    return simhash.drop_near_copies(docs, similarity=0.8, shingle=5, radius=3)


def decontamination_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a window of ten words of a benchmark item."""
    return decontaminate.drop_contaminated(docs, table(spark, sf_dir, "benchmark"), window=10)


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents taken for the target weights, with how often and how far each is read."""
    return mixing.mix(docs, domain_of(F.col("source")), WEIGHTS, max_epochs=MAX_EPOCHS)


STAGES = [
    ("toxicity", toxicity_stage),
    ("line_dedup", line_dedup_stage),
    ("simhash_near_dedup", near_dedup_stage),
    ("benchmark_decontamination", decontamination_stage),
    ("mixing", mixing_stage),
]
#: A trained model is no SQL: tests/llm/test_queries.py holds every stage against plain code on what the one before kept, and the last against SQL.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        done, docs = docs, materialise(stage(spark, docs, sf_dir), name)
        discard(done)
    return STAGES[-1][1](spark, docs, sf_dir)
