"""The training-data pipeline: five stages over documents, each written as Parquet and read again by the next."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from autok.llm import decontam, langid, mixing, ngram_join, sharding
from autok.llm.common import new_path
from autok.session import ship_package


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with a predicted language stay, mixed ones among them, and have it as their ``lang`` from here on; those without a letter go.

    Null, empty and letterless texts go; null ids and repeated rows stay as the rows they are; with no
    labelled row to learn from nothing can be predicted and nothing stays; an empty table stays empty.
    """
    ship_package(spark)
    return langid.filtered(docs, langid.train(docs))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of documents linked at a Jaccard similarity of 0.8 over five-word shingles, the smallest id stays.

    Null and empty texts link with nothing and stay, as do rows with a null id; rows that repeat an id are
    that one document and stay or go together; an empty table stays empty.
    """
    ship_package(spark)
    return ngram_join.one_of_each(docs, words=5, percent=80)


def benchmark_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents into which no benchmark item leaks stay.

    Null and empty texts and items match nothing; a row with a null id is judged by no item and stays;
    rows that repeat an id go if an item leaks into any of them; without items all stay.
    """
    return decontam.decontaminated(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as often as the mix takes it; every language of a source gets its share of the source's copies.

    A null source is a source of its own, last in order; a null text has no words, so nothing is taken
    for it but the copies its source's rate gives; null ids and repeated rows are documents each; a null language is one of its own; ties
    of size and hash are broken by id; an empty table stays empty.
    """
    return mixing.mix(docs, stratum_col="lang")


def shards(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Uniformly shuffled into 24 shards; adds shard and slot.

    Null texts, null ids and repeated rows are rows as all others; ties of hashes are broken by id; columns
    named shard or slot in the input are replaced; an empty table stays empty.
    """
    return sharding.sharded(docs, 24)


STAGES = [("language", language), ("near_duplicates", near_duplicates), ("benchmark_leaks", benchmark_leaks), ("mixture", mixture), ("shards", shards)]

#: The stages use models, tries and hashes that SQL cannot express; tests hold them against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        path = new_path(spark, name)
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    return docs
