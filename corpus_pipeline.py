"""Corpus preparation: quality rules, near copies, repeated passages, source mixture, encoding.

Each stage takes (spark, docs, sf_dir), works on all that the stage before kept, and is written as Parquet and read again."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from timelink.llm import byte_pairs, near_copies, quality_rules, repeated_passages, source_mixture
from timelink.llm.shared import Workspace, read_table, ship_package

STAGES = [
    ("line quality rules", quality_rules.stage),
    ("near copies", near_copies.stage),
    ("repeated passages", repeated_passages.stage),
    ("source mixture", source_mixture.stage),
    ("byte-pair encoding", byte_pairs.stage),
]

#: Suffix sorting and BPE have no SQL form; tests/llm compares the rows with a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    ship_package(spark)
    work = Workspace(spark, "pipeline")
    docs = read_table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        docs = work.write(stage(spark, docs, sf_dir), f"stage{k}")
        if k:
            work.drop(f"stage{k - 1}")
    return docs
