"""A corpus pipeline of five stages; each works on all rows its predecessor kept."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from utilseq.llm import lsm_dedup, mixing, simhash_trie, suffix_decontam, toxicity_knn
from utilseq.llm.common import keep_rows
from utilseq.session import scratch_path, ship


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the neighbour vote does not call toxic.

    A null text is judged as an empty one, equal texts alike, a null doc_id has no label; an empty table stays empty.
    """
    ship(spark)
    return toxicity_knn.drop_toxic(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def drop_exact_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of every group of equal texts: the one with the largest doc_id.

    Null and empty texts are equal. In a table whose doc_ids repeat or are null, rows are numbered instead and the row of
    the largest number stays.
    """
    ship(spark)
    return keep_rows(docs, lambda rows: lsm_dedup.deduplicate(rows, keep="max"))


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of every group of texts whose five-word shingles are similar (0.8 or more): the smallest doc_id.

    Null and empty texts are one group; repeated or null doc_ids are told apart by row, and one row stays.
    """
    ship(spark)

    def decide(rows: DataFrame) -> DataFrame:
        return simhash_trie.similar_documents(rows, 0.8, 5).select("doc_id", (F.col("doc_id") == F.col("component_id")).alias("kept"))

    return keep_rows(docs, decide)


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that share no window with the benchmark.

    Null and empty texts share none; repeated rows are judged alike; an empty benchmark drops nothing.
    """
    ship(spark)
    return suffix_decontam.decontaminate(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The training mix: every leaf's token prefix, one row per epoch a document is taken in.

    A null language or source is a leaf 'none', a null text has no tokens, rows that share a doc_id go together.
    """
    ship(spark)
    return mixing.mix(docs)


STAGES = [
    ("toxicity", drop_toxic),
    ("exact_dedup", drop_exact_copies),
    ("near_dedup", drop_near_copies),
    ("decontamination", drop_contaminated),
    ("mixing", mix_sources),
]

#: Nearest-neighbour votes and fingerprints have no SQL form; the stages are tested against brute force instead.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``; each result is written to the shared folder and read back."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            path = scratch_path(spark, f"pipeline-{name}")
            docs.write.parquet(path)
            docs = spark.read.parquet(path)
    return docs
