"""Shared storage for cut lineage, and dense numbering without a one-task window."""

from __future__ import annotations

import tempfile

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def cut(df: DataFrame) -> DataFrame:
    """df, computed once into the cluster's checkpoint folder (spark.checkpoint.dir; a local one only where a session has none)."""
    spark = df.sparkSession
    sc = spark.sparkContext
    if not spark.conf.get("spark.checkpoint.dir", None) and sc._jsc.sc().getCheckpointDir().isEmpty():
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="checkpoints-"))
    return df.checkpoint()


def numbered(df: DataFrame, name: str, *order: str) -> DataFrame:
    """df with a dense number from 0 in the order of the given columns (unique together): a range sort, the
    partitions' counts, and a broadcast of one offset a partition."""
    rows = cut(df.repartitionByRange(*order).sortWithinPartitions(*order))
    rows = rows.withColumns({"_part": F.spark_partition_id(), "_in": F.monotonically_increasing_id().bitwiseAND((1 << 33) - 1)})
    counts = rows.groupBy("_part").agg(F.count("*").alias("_n"))
    before = Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)  # one row a partition
    base = counts.select("_part", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_base"))
    return rows.join(F.broadcast(base), "_part").withColumn(name, F.col("_base") + F.col("_in")).drop("_part", "_in", "_base", "_n")
