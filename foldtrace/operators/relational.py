"""Relational operators that users of traces need beside the methods."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def run_lengths(calls: DataFrame) -> DataFrame:
    """rank, first_seq, func, n: runs of one function, by gaps and islands."""
    by_rank = Window.partitionBy("rank").orderBy("seq")
    by_func = Window.partitionBy("rank", "func").orderBy("seq")
    marked = calls.select("rank", "seq", "func", (F.row_number().over(by_rank) - F.row_number().over(by_func)).alias("island"))
    return marked.groupBy("rank", "func", "island").agg(F.min("seq").alias("first_seq"), F.count("*").alias("n")).drop("island")


def top_k(counts: DataFrame, k: int, by: str, value: str, tie: str) -> DataFrame:
    """The k largest of each group; ties by name."""
    nth = F.row_number().over(Window.partitionBy(by).orderBy(F.desc(value), tie))
    return counts.withColumn("nth", nth).filter(F.col("nth") <= k)


def broadcast_if_small(small: DataFrame, rows: int = 1_000_000) -> DataFrame:
    """A side to broadcast, if a count finds it small enough; otherwise as it is, for a shuffle join."""
    return F.broadcast(small) if small.limit(rows + 1).count() <= rows else small
