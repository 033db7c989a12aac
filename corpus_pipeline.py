"""The corpus pipeline: raw documents to packed batches in five stages.

Each stage takes (spark, docs, sf_dir) and works on all that its predecessor kept.  Between stages the
documents are written as Parquet to the cluster's shared folder and read again, so a lost executor costs
a stage at most and no lineage grows.

Null, empty and wordless texts fail the base rules and go in the first stage.  Null ids: such rows are judged like
others, stay in near duplicates and lose no passages.  Rows that repeat an id: all rows of a kept id stay, so exact
repetitions of a whole row do too.  Very long texts are read whole.  Ties: the smallest id stays, the earliest passage
stays.  Extra columns are carried through to the last stage, whatever their names.  Empty table: no rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from rangeguide.llm import length_buckets, near_duplicates, pii, quality_rules, runtime, substring_dedup

STAGES = [
    ("quality_rules", quality_rules.stage),
    ("near_duplicates", near_duplicates.stage),
    ("substring_dedup", substring_dedup.stage),
    ("pii", pii.stage),
    ("length_buckets", length_buckets.stage),
]

# No stage list that holds expectation-maximisation, component search and boosted trees is one SQL statement;
# tests/llm/test_brute.py compares run() with plain versions of its stages.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The last stage's rows for all of documents."""
    docs = runtime.documents(spark, sf_dir)
    folder = runtime.scratch_folder(spark, "pipeline")
    for name, stage in STAGES:
        with runtime.freeing(spark):
            stage(spark, docs, sf_dir).write.parquet(f"{folder}/{name}")
        docs = spark.read.parquet(f"{folder}/{name}")
    return docs
