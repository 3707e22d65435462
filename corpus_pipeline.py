"""The corpus pipeline: language ID, near duplicates, decontamination, mixing, token files.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame that is written as Parquet and read again as
the next stage's docs. All but the last keep the columns of documents; mixing repeats a
document as often as it is taken. A stage works on all rows its predecessor kept.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from blameflow.llm import decontaminate, jaccard, language_id, mixing, token_files
from blameflow.llm.common import stored


def keep_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose text has a language: null texts and texts without a letter go. Repeated rows are judged alike."""
    return language_id.with_language(docs)


def keep_one_of_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of linked documents, the one of smallest id. Null ids stay, and so do all rows of the id that stays;
    documents without a word are linked with nothing and stay."""
    copies = jaccard.classes(docs).filter("component_id < doc_id").select("doc_id")
    return docs.join(copies, "doc_id", "left_anti")


def drop_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a test item; null and empty texts hold none. Without test items all stay."""
    return decontaminate.without_items(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Whole copies of documents, so that sources meet their targets: a row for each copy. Null ids and repeated rows are
    documents like others; a document of rate 0 goes; no rows give none."""
    return mixing.mixed(docs)


def write_token_files(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token files of all rows, null texts as empty ones, in ascending id order, null ids first; what they hold, read back."""
    return token_files.tokenise(docs)


STAGES = [
    ("language_id", keep_language),
    ("near_duplicates", keep_one_of_near_duplicates),
    ("decontamination", drop_benchmark),
    ("mixing", mix_sources),
    ("token_files", write_token_files),
]

#: Learned automata, balanced rates and byte-pair encoding have no SQL; tests hold each stage against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = stored(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
