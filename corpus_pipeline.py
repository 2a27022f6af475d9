"""A corpus pipeline: what is toxic goes, one document of each near-duplicate group stays, benchmark passages go, sources are
mixed to target weights, and what is left is dealt into shards."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from listpack.llm import alike, decontaminate, mixing, sharding, toxicity
from listpack.llm.common import discard, stored, table


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return toxicity.civil(docs, table(spark, sf_dir, "labels"))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """SimHash links, verified at Jaccard 0.8 of five-word shingles and completed by an exact join, see alike."""
    return alike.one_of_each(docs)


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontaminate.clean(docs, table(spark, sf_dir, "benchmark"))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixing.mix(docs)


def deal_shards(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The columns of documents, shard and slot."""
    return sharding.shard(docs)


STAGES = [
    ("toxicity", drop_toxic),
    ("near_duplicates", drop_near_duplicates),
    ("decontamination", drop_contaminated),
    ("mixing", mix_sources),
    ("sharding", deal_shards),
]

#: The near-duplicate groups and the classifier are not expressible in SQL; tests/llm compares each stage with a plain version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for i, (name, stage) in enumerate(STAGES):
        kept = stored(stage(spark, docs, sf_dir), f"pipeline-{name}")
        if i:
            discard(docs)
        docs = kept
    return docs
