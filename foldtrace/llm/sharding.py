"""Contiguous, byte-balanced shards from global prefix sums. DataFrame functions only.

Rows are ordered by (id, checksum, size). The id range is cut into buckets at approximate quantiles;
bucket totals give each bucket its global offset, a window inside each bucket gives each row its own.
A shard is the interval of an equal share of all bytes in which the middle of a row lies. No window
spans more than one bucket; the only rows gathered are the bucket totals and the quantiles.

Defined cases: a null text has size 1 and the checksum of the empty string; null ids sort first and
are split by their checksum;
rows that are equal in id, checksum and size are interchangeable; an id that alone fills several
quantiles is split further by its checksum; an empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import filled, partitions


def assign_shards(docs: DataFrame, n_shards: int = 16, id_col: str = "doc_id", text_col: str = "text", n_buckets: int | None = None) -> DataFrame:
    """doc_id, size, text_crc32, shard, slot: slot counts from 0 without gaps inside each shard."""
    spark = docs.sparkSession
    n_buckets = n_buckets or max(partitions(spark), 4 * n_shards)
    ids = docs.select(F.col(id_col).cast("long").alias("doc_id"))
    cuts = [i / n_buckets for i in range(1, n_buckets)]
    found = ids.agg(F.percentile_approx("doc_id", cuts, 10000).alias("q")).head()["q"] or []
    bounds = sorted(set(found))
    heavy = sorted(v for v in bounds if found.count(v) > 1)

    text = filled(text_col)
    rows = docs.select(
        F.col(id_col).cast("long").alias("doc_id"),
        (F.octet_length(text) + 1).cast("long").alias("size"),
        F.crc32(text).alias("text_crc32"),
    )
    edges = F.array(*[F.lit(int(v)) for v in bounds]) if bounds else F.array().cast("array<bigint>")
    rows = rows.withColumn("bucket", F.size(F.filter(edges, lambda e: e < F.coalesce("doc_id", F.lit(-(2**63))))))
    byte = F.shiftright("text_crc32", 24)
    part = F.when(F.col("doc_id").isNull(), byte - 256)  # null ids come first in the first bucket
    rows = rows.withColumn("part", (part.when(F.col("doc_id").isin(heavy), byte + 1) if heavy else part).otherwise(0))
    # an id inside the bucket of a heavy one that is smaller than it comes first: the heavy id is the bucket's largest
    per_bucket = rows.groupBy("bucket", "part").agg(F.sum("size").alias("b_bytes"), F.count("*").alias("b_rows"))
    before = Window.orderBy("bucket", "part").rowsBetween(Window.unboundedPreceding, -1)
    offsets = per_bucket.select(
        "bucket",
        "part",
        F.coalesce(F.sum("b_bytes").over(before), F.lit(0)).alias("byte_base"),
        F.coalesce(F.sum("b_rows").over(before), F.lit(0)).alias("row_base"),
        F.sum("b_bytes").over(Window.partitionBy()).alias("total"),
    )
    inside = Window.partitionBy("bucket", "part").orderBy("doc_id", "text_crc32", "size")
    placed = (
        rows.withColumn("upto", F.sum("size").over(inside.rowsBetween(Window.unboundedPreceding, 0)))
        .withColumn("nth", F.row_number().over(inside).cast("long"))
        .join(F.broadcast(offsets), ["bucket", "part"])  # at most buckets x 513 rows
        .withColumn("middle", 2 * (F.col("byte_base") + F.col("upto")) - F.col("size"))
        .withColumn("shard", F.least(F.lit(n_shards - 1), F.expr(f"(middle * {n_shards}) div (2 * total)")).cast("int"))
        .withColumn("row_no", F.col("row_base") + F.col("nth"))
    )
    first = placed.groupBy("shard").agg(F.min("row_no").alias("first_no"))
    return placed.join(F.broadcast(first), "shard").select(  # one row a shard
        "doc_id", "size", "text_crc32", "shard", (F.col("row_no") - F.col("first_no")).alias("slot")
    )
