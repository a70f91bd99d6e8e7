"""Documents through four corpus operators, one written stage after another."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from grovejoin.llm import common, packing, quality, queries, simhash, toxicity


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the toxicity network, fitted on these documents and their labels, doesn't reject."""
    return toxicity.filter_documents(docs, queries.table(spark, sf_dir, "labels"))


def drop_poor(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that neither the base rule nor line frequency rejects, their texts without the lines above limits."""
    return quality.clean_documents(docs, length_column="n_chars")


def keep_one_of_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies."""
    return simhash.keep_one(docs)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of windows of 4096 tokens."""
    return packing.pack_documents(docs, queries.tokenizer_file())


STAGES = [("toxicity", drop_toxic), ("quality", drop_poor), ("near duplicates", keep_one_of_near_copies), ("packing", pack)]

#: The network and the 64-bit fingerprints aren't expressible; tests hold run() against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stages applied to documents; what each returns is written and read back as the next one's input."""
    docs = queries.table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = common.durable(stage(spark, docs, sf_dir), "stage-" + name.replace(" ", "-"))
    return docs
