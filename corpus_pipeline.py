"""Corpus pipeline: quality rules, near duplicates, benchmark decontamination, mixing, token files.

Each stage takes (spark, docs, sf_dir) and returns the rows for the next one, with the columns of ``docs``; the last
returns what the token files hold. Between stages rows are written as Parquet and read again, so a lost executor costs one
stage at most; what a stage has written besides is deleted then.

Defined cases: null or empty text has fewer words than the base rule asks for, so the first stage drops it; rows without an
id are kept by the stages that go by ids; repeated rows (same id and text) stay together; an empty table gives an empty
result at every stage; extra columns pass to the last stage, which returns its own four, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from gridjoin.llm.decontamination import drop_contaminated
from gridjoin.llm.mixing import mixed_documents
from gridjoin.llm.near_dedup import drop_near_duplicates
from gridjoin.llm.quality_rules import filter_documents
from gridjoin.llm.storage import drop_tables, stored, tables_so_far
from gridjoin.llm.token_files import token_output


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return filter_documents(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return drop_near_duplicates(docs)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return drop_contaminated(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixed_documents(docs)


def token_files(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return token_output(spark, docs)


STAGES = [
    ("quality_rules", quality_rules),
    ("near_duplicates", near_duplicates),
    ("decontamination", decontamination),
    ("mixing", mixing),
    ("token_files", token_files),
]

ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, before = spark.read.parquet(f"{sf_dir}/documents.parquet"), tables_so_far()
    for name, stage in STAGES[:-1]:
        docs = stored(stage(spark, docs, sf_dir), f"stage-{name}")
        drop_tables(spark, before)
    return STAGES[-1][1](spark, docs, sf_dir)
