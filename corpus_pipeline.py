"""A corpus pipeline of five stages, each over all that the stage before kept.

Quality rules drop repetitive texts, the quality classifier drops junk, the n-gram join keeps
one document of each group of near-duplicates (five words, similarity 0.8), mixing takes each
source to its target, and packing lays what was taken into sequences. A stage's result is
written as Parquet in the folder that the cluster shares and reread, so a lost executor or a
failed stage never repeats the stages before it. Once a stage's result is written, the result of
the stage before it is deleted.

All stages but the last return the columns of their input, whatever else it has; an empty table
stays empty, and texts of any length are read whole.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from toptree.llm import mixing, ngram_join, ordinal, packing, quality_rules, storage

#: A text stays if its probability of the upper quality grade is at least this.
GOOD_FROM = 0.5


def rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every row is judged for itself, repeated rows alike; null and wordless texts go, null ids stay."""
    return quality_rules.keep(docs)


def classifier(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Learned from the graded documents of the corpus itself, applied to every row it gets.

    Repeated rows are judged alike; null texts count as empty and get the thresholds alone; null
    ids are carried and never learned from. Labels outside the grades are an error.
    """
    graded = spark.read.parquet(f"{sf_dir}/documents.parquet").select(F.col("doc_id"), "text")
    model = ordinal.fit(graded, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return ordinal.keep(docs, model, 1, GOOD_FROM)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group the smallest id stays; rows without an id stay, of repeated rows one; wordless texts link with none."""
    return ngram_join.keep_one(docs, ngram_join.Threshold(5, 80, 100))


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each row as often as its source's target says; repeated rows draw alike; a null source is a source, null texts have size 0."""
    return mixing.mix(docs)


def sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """A row per piece; null and empty texts are the separator alone; null ids are carried."""
    return packing.pack(docs)


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("quality rules", rules),
    ("quality classifier", classifier),
    ("n-gram Jaccard join", near_duplicates),
    ("mixing sources to target weights", mixture),
    ("packing", sequences),
]

#: Learned weights and token ids are beyond SQL; tests compare the stages with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    before = None
    for _, stage in STAGES:
        docs = storage.written(stage(spark, docs, sf_dir))
        if before is not None:
            storage.discard(before)
        before = docs
    return docs
