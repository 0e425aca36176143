"""Training-data pipeline over ``documents``: five stages, each written as Parquet and read again.

quality rules -> line dedup -> n-gram Jaccard join -> benchmark decontamination -> mixing.
All stages but the last return the columns of documents.  A stage sees only what its
predecessor kept; its decisions take effect in what it returns.

* quality_rules: documents beyond the base rules or their group's fences go.
* line_dedup: repeated and nearly repeated lines go, one occurrence stays; documents that
  had words and have none left go with them.
* ngram_join: shingles of five words, Jaccard 0.8 or more; of every group the document
  with the smallest id stays.
* decontamination: documents with a benchmark window go.
* mixing: documents are repeated by Poisson draws towards equal weights of the sources and
  come in shuffled order, with ``copy`` and ``shuffle_key``.

Null columns, empty texts and empty tables are handled as each operator states.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from focal.llm import cells, decontaminate, line_dedup, mixing, ngram_join, quality_rules

WIDTH, PERCENT = 5, 80


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return quality_rules.filter_documents(docs)


def line_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return line_dedup.dedup_lines(docs, drop_emptied=True)


def near_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return ngram_join.keep_one(docs, WIDTH, PERCENT)


def benchmark_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontaminate.drop_contaminated(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixing.replicate(docs)


STAGES = [
    ("quality_rules", quality_stage),
    ("line_dedup", line_stage),
    ("ngram_join", near_stage),
    ("decontamination", benchmark_stage),
    ("mixing", mixing_stage),
]
#: Line groups (SimHash) have no SQL form; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES:
        docs = cells.saved(stage(spark, docs, sf_dir), spark)
    return docs
