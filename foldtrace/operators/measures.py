"""Sizes, ratios and errors, each as a DataFrame."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.columns import varint_len


def cst_bytes(cst: DataFrame) -> DataFrame:
    """Rows and bytes of a signature table: the signature in UTF-8 and its terminal and count as varints."""
    size = F.octet_length("sig") + varint_len(F.col("term")) + varint_len(F.col("n_calls"))
    return cst.agg(F.count("*").alias("rows"), F.coalesce(F.sum(size), F.lit(0)).cast("long").alias("bytes"))


def grammar_bytes(unique: DataFrame) -> DataFrame:
    return unique.agg(F.count("*").alias("rows"), F.coalesce(F.sum(F.octet_length("grammar")), F.lit(0)).cast("long").alias("bytes"))


def trace_bytes(cst: DataFrame, unique: DataFrame) -> DataFrame:
    """part, rows, bytes of a folded trace."""
    return cst_bytes(cst).select(F.lit("cst").alias("part"), "*").unionByName(grammar_bytes(unique).select(F.lit("cfg").alias("part"), "*"))


def ratio(encoded: DataFrame, *by: str) -> DataFrame:
    """Raw bytes over coded bytes of value buffers."""
    return encoded.groupBy(*by).agg((8 * F.sum("n") / F.sum(F.octet_length("payload"))).alias("ratio"))


def ratio_total(first: Column, second: Column) -> Column:
    """Ratio of two streams of equal raw size together: the harmonic mean."""
    return 2 / (1 / first + 1 / second)


def psnr(pairs: DataFrame, *by: str) -> DataFrame:
    """pairs (raw, value): peak signal-to-noise ratio in dB over the range of raw; null if nothing differs."""
    mse = F.avg(F.pow(F.col("raw") - F.col("value"), 2))
    out = pairs.groupBy(*by).agg((F.max("raw") - F.min("raw")).alias("range"), mse.alias("mse"))
    return out.select(*by, F.when((F.col("mse") > 0) & (F.col("range") > 0), 20 * F.log10("range") - 10 * F.log10("mse")).alias("psnr"))


def max_error(pairs: DataFrame, *by: str) -> DataFrame:
    rel = F.when(F.col("raw") != 0, F.abs(F.col("value") - F.col("raw")) / F.abs("raw")).otherwise(F.abs("value"))
    return pairs.groupBy(*by).agg(F.max(rel).alias("relative"), F.max(F.abs(F.col("value") - F.col("raw"))).alias("absolute"))


def io_model(rows: DataFrame) -> DataFrame:
    """codec, ratio, io seconds -> raw_io (uncompressed, time in proportion to bytes) and saved seconds."""
    raw = F.col("ratio") * F.col("io")
    return rows.select("codec", F.round(raw, 2).alias("raw_io"), F.round(raw - F.col("io"), 2).alias("saved"))


def diff(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.exceptAll(b).unionByName(b.exceptAll(a)).agg(F.count("*").alias("differing"))
