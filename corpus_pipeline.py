"""Cleaning pipeline over documents: quality, lines, near copies, benchmark passages, packing.

Every stage takes (spark, docs, sf_dir) and works on all that its predecessor kept. The first four return the
columns of documents, with n_chars counted anew where the text changed; the last returns the pieces of the
packed sequences.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from foldtrace.functions.ship import ship
from foldtrace.llm.common import frozen, table
from foldtrace.llm.decontam import decontaminate
from foldtrace.llm.forest import link_near_duplicates
from foldtrace.llm.graph import unplaced
from foldtrace.llm.lines import drop_boilerplate
from foldtrace.llm.packing import pack
from foldtrace.llm.perplexity import classify

#: SQL has no n-gram model, no forest and no tokenizer: the pipeline is tested stage by stage instead.
ORACLE_SQL = None

BROADCAST_IDS = 2_000_000


def _recounted(docs: DataFrame, like: DataFrame) -> DataFrame:
    if "n_chars" not in like.columns:
        return docs
    return docs.withColumn("n_chars", F.char_length("text").cast(like.schema["n_chars"].dataType)).select(*like.columns)


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose perplexity under the model of trusted text is within their language's limit."""
    ship(spark)
    verdict = classify(docs.select("doc_id", "text", "lang"), table(spark, sf_dir, "labels"), with_key=True)
    bad = verdict.filter(~F.col("kept")).select(F.col("doc_id").alias("__id"), F.col("text_key").alias("__key"))
    bad = frozen(bad.distinct())  # null ids too: a verdict is that of a row's id and text
    same = F.col("doc_id").eqNullSafe(F.col("__id")) & (F.xxhash64("text") == F.col("__key"))
    left = docs.join(F.broadcast(bad) if bad.count() <= BROADCAST_IDS else bad, same, "left_anti")
    return left.filter(F.col("text").isNotNull() & (F.col("text") != "")).select(*docs.columns)


def _without(docs: DataFrame, ids: DataFrame) -> DataFrame:
    """docs whose doc_id isn't in ids: ids are broadcast up to a count, else joined."""
    ids = frozen(ids.filter("doc_id is not null").distinct())
    side = F.broadcast(ids) if ids.count() <= BROADCAST_IDS else unplaced(ids, "doc_id")
    return docs.join(side, "doc_id", "left_anti").select(*docs.columns)


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without their source's boilerplate lines."""
    return _recounted(drop_boilerplate(docs, report=False), docs)


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The first document of each class of near copies (five words, 0.8); one row of rows that repeat an id and text."""
    ship(spark)
    classes = link_near_duplicates(docs.select("doc_id", "text"))
    left = _without(docs, classes.filter(~F.col("kept")).select("doc_id"))
    again = left.groupBy("doc_id", F.xxhash64("text").alias("k")).agg(F.count("*").alias("n")).filter("n > 1 and doc_id is not null")
    if again.isEmpty():
        return left
    known = F.col("doc_id").isNotNull()
    return left.filter(known).dropDuplicates(["doc_id", "text"]).unionByName(left.filter(~known))


def benchmark_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without passages of test items; documents that are mostly such passages go."""
    ship(spark)
    return _recounted(decontaminate(docs, table(spark, sf_dir, "benchmark")), docs)


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All remaining documents in windows of 2048 tokens."""
    ship(spark)
    return pack(docs)


STAGES = [
    ("quality", quality),
    ("lines", lines),
    ("near_copies", near_copies),
    ("benchmark_passages", benchmark_passages),
    ("packing", packing),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """documents, through all stages. Each stage's rows are fixed before the next one reads them."""
    docs = table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k + 1 < len(STAGES):
            docs = frozen(docs)
    return docs
