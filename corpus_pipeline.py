"""From raw documents to a training mixture, in five stages.

Each stage takes what its predecessor kept and is written as Parquet. The first
four return the columns of documents: the quality classifier drops what it
rejects, near-duplicate groups shrink to one document, passages repeated across
documents are cut out, documents that hold a benchmark passage go. The last
returns the mixture: every drawn document with its text, source, epoch and the
turn of its block.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from matchcast.llm import decontaminate, mixing, quality, simhash, substring
from matchcast.llm.queries import table
from matchcast.llm.store import shared_folder


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return quality.keep_good(docs, quality.fit(docs, table(spark, sf_dir, "labels")))


def near_duplicate_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return simhash.deduplicate(docs)


def substring_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return substring.remove_repeats(docs)


def decontamination_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontaminate.clean(docs, table(spark, sf_dir, "benchmark"))


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    drawn = mixing.mix(docs).drop("source")
    texts = docs.where("doc_id is not null").select("doc_id", "source", "lang", "text")
    return drawn.join(texts, "doc_id")


STAGES = [
    ("quality classifier", quality_stage),
    ("near duplicates", near_duplicate_stage),
    ("substring dedup", substring_stage),
    ("benchmark decontamination", decontamination_stage),
    ("source mixing", mixing_stage),
]

#: The classifier is trained with random numbers, so SQL cannot give the rows of run(); the tests compare each stage with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents; each stage's rows are written to the shared folder and read again."""
    import uuid

    folder = f"{shared_folder(spark)}/pipeline-{uuid.uuid4().hex}"
    docs = table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        stage(spark, docs, sf_dir).write.parquet(f"{folder}/{k}")
        docs = spark.read.parquet(f"{folder}/{k}")
    return docs
