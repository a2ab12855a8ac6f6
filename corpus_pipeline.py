"""From raw documents to packed training sequences: five stages, each over all that the one before kept."""

from __future__ import annotations

from functools import wraps

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from topgrove.llm.common import only, release, scratch, settle, table
from topgrove.llm.op2_substring_dedup import remove_repeats
from topgrove.llm.op3_benchmark_decontamination import leaks
from topgrove.llm.op5_minhash_near_dedup import near_duplicates
from topgrove.llm.op7_quality_classifier import keep_good, train_quality
from topgrove.llm.op8_best_fit_packing import best_fit_packing


def modest(stage):
    """Small Arrow batches for everything that a stage runs, now or when its result is written: workers of several stages share
    an executor, and what one of them once needed is not given back by the next."""

    @wraps(stage)
    def run(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "500")
        spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(4 << 20))
        release(spark)
        return stage(spark, docs, sf_dir)

    return run


@modest
def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier accepts."""
    return keep_good(docs, train_quality(docs, table(spark, sf_dir, "labels")))


@modest
def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate class (five-word shingles, 80 %)."""
    with scratch(spark) as kept:
        gone = settle(near_duplicates(docs).where("not kept").select("doc_id").distinct())
        kept.append(gone)
    return only(docs, gone, how="left_anti")


@modest
def substring_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without words that a 20-word window repeats from an earlier place; a text that loses all its words goes."""
    found = remove_repeats(docs, keep_layout=True).where("n_removed = 0 or n_removed < n_words")
    columns = [F.col("doc_id") if c == "doc_id" else F.col("text") if c == "text" else F.length("text").cast("long").alias(c) if c == "n_chars" else F.col(f"rest.`{c}`").alias(c) for c in docs.columns]
    return found.select(*columns)


@modest
def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a benchmark item."""
    with scratch(spark) as kept:
        gone = settle(leaks(docs, table(spark, sf_dir, "benchmark")).select("doc_id").distinct())
        kept.append(gone)
    return only(docs, gone, how="left_anti")


@modest
def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token pieces placed in sequences."""
    return best_fit_packing(docs)


STAGES = [
    ("quality classifier", quality),
    ("MinHash near-dedup", near_dedup),
    ("substring dedup", substring_dedup),
    ("benchmark decontamination", decontaminate),
    ("best-fit packing", pack),
]

#: SQL can't express the classifier, the latent retrieval or the tokenizer.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for i, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i < len(STAGES) - 1:
            docs = settle(docs)
    return docs
