"""Training-corpus pipeline: filter, deduplicate, decontaminate and order a document table.

Each stage takes (spark, docs, sf_dir) and returns a frame; run() writes every stage's result as Parquet
in the shared scratch folder and hands the reread table to the next stage. All stages but the last return
the columns of documents; the last returns a row for each copy that the training order takes.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from winjoin.llm import curriculum_mix, decontaminate, quality_mil, runtime, substring_dedup, superminhash


def quality_filter(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose quality score reaches the acceptance threshold; the model learns from the labels table."""
    model = quality_mil.fit_quality(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    scored = quality_mil.score_quality(docs, model, score_col="__score")
    return scored.where(F.col("__score") >= quality_mil.THRESHOLD).select(*[F.col(f"`{c}`") for c in docs.columns])


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies: five-word shingles, similarity 0.8 or more."""
    return superminhash.keep_one_of_each(docs, k=5, percent=80)


def repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Passages of fifty words or more that an earlier document holds are cut."""
    return substring_dedup.cut_repeats(docs)


def benchmark_overlap(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents of which a twentieth or more lies in benchmark windows go."""
    return decontaminate.drop_contaminated(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def curriculum(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The training order: every copy the mix takes, with its time and words, range-sorted by time."""
    return curriculum_mix.training_order(curriculum_mix.curriculum_mix(docs))


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("quality classifier", quality_filter),
    ("MinHash near-dedup", near_duplicates),
    ("substring dedup", repeated_passages),
    ("benchmark decontamination", benchmark_overlap),
    ("mixing sources to target weights", curriculum),
]

#: The classifier and the fuzzy stages have no SQL form; tests compare run() with brute force.
ORACLE_SQL: str | None = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for n, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if n < len(STAGES) - 1:
            docs = runtime.materialise(docs, name.split()[0].lower())
    return docs
