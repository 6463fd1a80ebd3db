"""A training corpus from raw documents, in five stages of the llm operators.

Each stage takes the documents that its predecessor kept and returns those that it keeps, with
all their columns; the last one returns the placement of every remaining document in a shard.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from partialgraph.llm import decontamination, mixing, near_dedup, quality, sharding
from partialgraph.llm.common import read

#: The mix and the near-duplicate groups depend on 64-bit hashes that SQL engines do not share.
ORACLE_SQL = None


def good_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return quality.keep_good(docs, read(spark, sf_dir, "labels"))


def without_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return near_dedup.keep_one_each(docs)


def decontaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontamination.keep_clean(docs, read(spark, sf_dir, "benchmark"))


def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixing.mix(docs, mixing.PIPELINE, epoch=None)


def sharded(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return sharding.digest(docs)


STAGES = [
    ("quality", good_quality),
    ("near_dedup", without_near_duplicates),
    ("decontamination", decontaminated),
    ("mixing", mixed),
    ("sharding", sharded),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The shards of what the stages keep of ``documents``: the columns of sharding.digest.

    Null and empty texts are scored like any other and usually rejected; rows without doc_id and
    rows that repeat one are judged as each stage's operator says.  Without usable labels every
    text has the same score, below the threshold, and nothing is kept; without benchmark items
    nothing is contaminated.  Empty documents give no rows.
    """
    docs = read(spark, sf_dir, "documents")
    for _, stage in STAGES:
        docs = stage(spark, docs, sf_dir)
    return docs
