"""Documents to packed sequences: toxicity, near-duplicates, benchmark overlap, personal data, packing.

Every stage reads what the one before kept. All but the last return the columns of documents."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from starloom.llm import decontaminate, packing, pii, simhash, toxicity
from starloom.llm.common import cut, shared_dir, table


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose score stays under the threshold; the classifier learns from labelled rows that aren't held out."""
    net, _ = toxicity.train(docs, table(spark, sf_dir, "labels"))  # its thresholds by language are where the score is 0.3
    return toxicity.score(docs.select(*docs.columns), net).where(F.col("score") < toxicity.THRESHOLD).select(*docs.columns)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document with the smallest id of each class of near-duplicates (five-word shingles, similarity of 0.8 or more)."""
    return simhash.first_of_each(docs)


def drop_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that cover less than half of every test item."""
    bad = decontaminate.overlaps(docs, table(spark, sf_dir, "benchmark")).select("doc_id").distinct()
    return docs.join(cut(bad), "doc_id", "left_anti").select(*docs.columns)


def redact_personal(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal data replaced by its kind; no document goes."""
    return pii.redact(docs)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of every document in sequences of at most 2048 tokens."""
    return packing.pack(cut(packing.pieces(docs)))


STAGES = [("toxicity", drop_toxic), ("simhash", drop_near_copies), ("benchmark", drop_benchmark), ("personal", redact_personal), ("packing", pack)]
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    folder = f"{shared_dir(spark)}/pipeline-{uuid.uuid4().hex}"
    for name, stage in STAGES:
        stage(spark, docs, sf_dir).write.parquet(f"{folder}/{name}")
        docs = spark.read.parquet(f"{folder}/{name}")
    return docs
