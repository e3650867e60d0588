"""Corpus pipeline: quality, near-duplicates, decontamination, mixing, sharding.

Each stage takes what its predecessor kept and returns the columns of `documents`; the last adds the shard.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bsp_graph.llm import decontamination, mixing, quality, sharding, simhash
from bsp_graph.llm.common import columns_of, fresh, shared_dir, table
from bsp_graph.llm.queries import SHARDS

#: Near-duplicates in the pipeline: shingles of five words, the widest distance for which the index of fingerprints is
#: selective, and the similarity of texts that are linked beyond it.
WORDS, DISTANCE, SIMILARITY = 5, 4, 0.8


def by_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier takes as good."""
    model = quality.train(docs, table(spark, sf_dir, "labels"))
    (good,) = fresh(docs, "line_quality")
    return quality.score(docs, model, good).where(F.col(good) >= 0.5).select(*columns_of(docs))


def without_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate group: the one with the least id."""
    return simhash.without_copies(docs, WORDS, DISTANCE, SIMILARITY)


def without_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no benchmark item."""
    return decontamination.clean(docs, table(spark, sf_dir, "benchmark"))


def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix takes them."""
    return mixing.repeated(docs)


def sharded(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with the slot and shard of their id."""
    return sharding.assign(docs, SHARDS)


STAGES = [
    ("quality classifier", by_quality),
    ("SimHash near-dedup", without_copies),
    ("benchmark decontamination", without_benchmark),
    ("mixing sources to target weights", mixed),
    ("sharding", sharded),
]

#: The classifier cannot be said in SQL.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages; each is written and read again."""
    docs = table(spark, sf_dir, "documents")
    folder = f"{shared_dir(spark)}/pipeline-{uuid.uuid4().hex}"
    for k, (_, stage) in enumerate(STAGES):
        stage(spark, docs, sf_dir).write.parquet(f"{folder}/{k}")
        docs = spark.read.parquet(f"{folder}/{k}")
    return docs
