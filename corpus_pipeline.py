"""The corpus pipeline: five stages over ``documents``, each written and read again before the next.

Every stage sees all rows its predecessor kept. The first four return the columns of
``documents``; the last returns each document's ids digest beside its doc_id.

Defined results: a null or empty text has no words and fails the quality rules, so it goes in the
first stage; rows without a doc_id are judged each by its own text, are nobody's duplicate to be
dropped, and go through; rows that repeat an id with one text stay or go together, and of an id
with several texts all stay unless a smaller id is linked with one of them; further columns are
carried along, but for the names ``_stat``, ``_kept``, ``_base``, ``_spans`` and ``_changed``, which
stages use; an empty table, or
empty ``labels`` or ``benchmark``, gives an empty or unfiltered table. A stage's table is deleted
once the next one is written.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from keyweave.llm import bpe_automaton, decontaminate, jaccard_join, quality_rules, secret_scan
from keyweave.llm._shared import shared_dir, table


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the learned decision list keeps."""
    judged = quality_rules.judge(docs, table(spark, sf_dir, "labels"))
    return judged.where("_kept").select(*docs.columns)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group whose five-word shingle sets are linked at a similarity of 0.8 or more."""
    return jaccard_join.one_of_each(docs, k=5, num=80, den=100).select(*docs.columns)


def benchmark_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without parts of benchmark items."""
    return decontaminate.clean(docs, table(spark, sf_dir, "benchmark")).select(*docs.columns)


def secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, secrets in them replaced by a mark; n_chars follows the text where it changed."""
    scanned = secret_scan.scan(docs)
    changed = F.size("_spans") > 0
    marked = secret_scan.redacted(scanned.withColumn("_changed", changed))
    n = F.when(F.col("_changed"), F.length("text").cast("long")).otherwise(F.col("n_chars"))
    return marked.withColumn("n_chars", n).select(*docs.columns)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256) of every document left."""
    from keyweave import _tokenizer_assets

    return bpe_automaton.digest(docs, _tokenizer_assets.path("word_bpe_49k.json"))


STAGES = [("quality rules", quality), ("near duplicates", near_duplicates), ("benchmark leaks", benchmark_leaks), ("secrets", secrets), ("token ids", tokens)]

#: SQL can express neither the learned rules nor the tokenizer; tests/llm/test_pipeline_brute.py holds every stage against plain Python.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, before = table(spark, sf_dir, "documents"), None
    for _, stage in STAGES:
        path = shared_dir(spark, "pipeline")
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
        if before:
            old = spark._jvm.org.apache.hadoop.fs.Path(before)
            old.getFileSystem(spark._jsc.hadoopConfiguration()).delete(old, True)
        before = path
    return docs
