"""Helpers that the operators share: tables, shared storage, text basics."""

from __future__ import annotations

import gc
import itertools
import math
import tempfile
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def filled(text: str | Column) -> Column:
    """The text, or the empty string for null."""
    return F.coalesce(F.col(text) if isinstance(text, str) else text, F.lit(""))


_calls = itertools.count(1)


def _tidy(sc, every: int = 3) -> None:
    """Spark's cleaner removes shuffle and checkpoint files once the driver has collected what refers to them, which
    by itself it does every half hour: in a chain of many jobs it is asked to now and then."""
    if next(_calls) % every == 0:
        gc.collect()
        sc._jvm.System.gc()


def as_row(docs: DataFrame) -> Column:
    """All columns as one: what operators add can't clash with them."""
    return F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("__row")


def from_row(docs: DataFrame, **changed: Column) -> list[Column]:
    """The columns of docs out of as_row(), those given by name replaced."""
    return [(changed[c] if c in changed else F.col("__row").getField(c)).alias(c) for c in docs.columns]


def frozen(df: DataFrame) -> DataFrame:
    """df, computed once and kept in the cluster's shared checkpoint folder (lost executors don't
    matter; Spark's cleaner removes the files once nothing refers to them). The folder is the one in
    spark.checkpoint.dir; only where a session has none (tests) a local one is set.

    A checkpointed table keeps the size that was estimated for its plan, and each inner join multiplies estimates:
    after some rounds of an iteration they are numbers of millions of digits, with which the driver does nothing else.
    So the table is taken up anew as a plain one, without estimates and without its partitioning."""
    spark = df.sparkSession
    sc = spark.sparkContext
    _tidy(sc)
    if not spark.conf.get("spark.checkpoint.dir", None) and sc._jsc.sc().getCheckpointDir().isEmpty():
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="checkpoints-"))
    done = df.checkpoint()._jdf
    rdd = done.queryExecution().analyzed().rdd()
    plain = type(df)(spark._jsparkSession.internalCreateDataFrame(rdd, done.schema(), False), spark)
    return _gathered(plain, rdd)


def _gathered(df: DataFrame, rdd, least: int = 24, part_bytes: int = 16 << 20) -> DataFrame:
    """A checkpointed table, read by no more tasks than its size is worth: many jobs over small tables would
    otherwise write a shuffle file for every small part each time."""
    parts = rdd.getNumPartitions()
    if parts <= 2 * least or rdd.getCheckpointFile().isEmpty():
        return df
    path = df.sparkSession._jvm.org.apache.hadoop.fs.Path(rdd.getCheckpointFile().get())
    size = path.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).getContentSummary(path).getLength()
    want = max(least, -(-size // part_bytes))
    return df.coalesce(int(want)) if 2 * want <= parts else df


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def rows_with(docs: DataFrame, ids: DataFrame, block_ids: int = 2_000_000, max_blocks: int = 16) -> DataFrame:
    """docs whose doc_id is in ids (unique doc_id), without a shuffle of texts: the ids are broadcast in ranges of
    about block_ids each, one pass over that range of the documents for each. Beyond max_blocks ranges, a shuffle join."""
    n = ids.count()
    blocks = math.ceil(n / block_ids)
    if blocks > max_blocks:
        return docs.join(ids, "doc_id", "left_semi")
    if blocks <= 1:
        return docs.join(F.broadcast(ids), "doc_id", "left_semi")
    edges = ids.agg(F.percentile_approx("doc_id", [k / blocks for k in range(1, blocks)], 10000).alias("q")).head()["q"]
    out = None
    for lo, hi in zip([None, *edges], [*edges, None], strict=True):
        inside = (F.lit(True) if lo is None else F.col("doc_id") > lo) & (F.lit(True) if hi is None else F.col("doc_id") <= hi)
        part = docs.filter(inside).join(F.broadcast(ids.filter(inside)), "doc_id", "left_semi")
        out = part if out is None else out.unionByName(part)
    return out


def in_slices(batches: Iterator[pa.RecordBatch], rows: int = 128) -> Iterator[pa.RecordBatch]:
    """Arrow batches hold up to ten thousand texts; Python's copies of a slice of one are small."""
    for batch in batches:
        for at in range(0, batch.num_rows, rows):
            yield batch.slice(at, rows)
