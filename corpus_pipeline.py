"""The corpus pipeline: five stages, each one operator of treejoin.llm at work on what the stage before has kept."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from treejoin.llm import common, decontaminate, mixing, quality, sharding, simhash


def keep_good(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality rules keep."""
    return quality.keep(docs)


def one_of_each(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document with the least id of each SimHash component."""
    return simhash.keep_one(docs)


def without_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no benchmark item, edited in a fifth of its words at most."""
    return decontaminate.keep_clean(docs, common.load(spark, sf_dir, "benchmark"))


def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as their mixing rates say; a rate is 1 where the targets ask for no change."""
    return mixing.draw(docs, common.load(spark, sf_dir, "labels"))


def to_shards(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents in eight shards of equal size, each in random order."""
    return sharding.shard(docs)


STAGES = [("quality rules", keep_good), ("simhash near-dedup", one_of_each), ("benchmark decontamination", without_benchmark), ("mixing to target weights", mixed), ("sharding", to_shards)]

#: The mixing rates are iterated floating-point sums, which SQL can't express.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents, each stage's rows written once as Parquet in the shared folder and read by the next."""
    docs = common.load(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES, 1):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES):
            docs = common.stored(docs, f"pipeline-stage{k}")
    return docs
