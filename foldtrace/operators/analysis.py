"""Analyses: on grammars where the answer is in the rules, else on calls."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import sequitur as sq
from ..functions.storage import cut


def term_counts(grammars: DataFrame) -> DataFrame:
    """rank, term, n: how often each terminal comes, by weights handed down the rules."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = [(rank, t, n) for rank, data in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True) for t, n in sq.weights(sq.unpack(data)).items()]
            cols = list(zip(*rows, strict=True)) or [[]] * 3
            yield pa.RecordBatch.from_arrays([pa.array(list(c), pa.int64()) for c in cols], names=["rank", "term", "n"])

    return grammars.select("rank", "grammar").mapInArrow(run, "rank bigint, term bigint, n bigint")


def counts(grammars: DataFrame, cst: DataFrame, *by: str) -> DataFrame:
    """Calls by columns of the signature table (func if none are given), decoded from rules alone."""
    by = by or ("func",)
    terms = term_counts(grammars).groupBy("term").agg(F.sum("n").alias("n"))
    return terms.join(cst, "term").groupBy(*by).agg(F.sum("n").cast("long").alias("n_calls"))


def counts_shared(unique: DataFrame, owners: DataFrame, cst: DataFrame) -> DataFrame:
    """The same from different grammars and how many processes own each: work for each grammar once."""
    owned = owners.groupBy("gid").agg(F.sum("n").alias("owners"))
    terms = term_counts(unique.select(F.col("gid").alias("rank"), "grammar")).withColumnRenamed("rank", "gid").join(owned, "gid")
    terms = terms.groupBy("term").agg(F.sum(F.col("n") * F.col("owners")).alias("n"))
    return terms.join(cst, "term").groupBy("func").agg(F.sum("n").cast("long").alias("n_calls"))


def matrix(calls: DataFrame, peer: str = "peer", size: str = "size") -> DataFrame:
    """src, dst, bytes, n_calls of calls with a peer and a size."""
    return calls.groupBy(F.col("rank").alias("src"), F.col(peer).cast("long").alias("dst")).agg(F.sum(F.col(size).cast("long")).alias("bytes"), F.count("*").alias("n_calls"))


def unique_by_func(cst: DataFrame) -> DataFrame:
    return cst.groupBy("func").agg(F.count("*").alias("n_signatures"), F.sum("n_calls").alias("n_calls"))


def match_requests(starts: DataFrame, ends: DataFrame) -> DataFrame:
    """Starts (rank, req, t) with the first end (rank, req, t) at or after them that comes before the next start of
    the same request: rank, req, t_start, t_end (null: never completed). One sort by (rank, req, t)."""
    rows = starts.select("rank", "req", "t", F.lit(0).alias("is_end")).unionByName(ends.select("rank", "req", "t", F.lit(1).alias("is_end")))
    nxt = F.lead(F.struct("is_end", "t")).over(Window.partitionBy("rank", "req").orderBy("t", "is_end"))
    rows = rows.withColumn("nxt", nxt).filter("is_end = 0")
    return rows.select("rank", "req", F.col("t").alias("t_start"), F.when(F.col("nxt.is_end") == 1, F.col("nxt.t")).alias("t_end"))


def match_p2p(sends: DataFrame, recvs: DataFrame, how: str = "full") -> DataFrame:
    """The k-th send of (src, dst, tag) with the k-th receive; unmatched ones of either side stay with how='full'."""
    key = Window.partitionBy("src", "dst", "tag").orderBy("seq")
    s = sends.select("src", "dst", "tag", F.row_number().over(key).cast("long").alias("k"), F.col("seq").alias("send_seq"))
    r = recvs.select("src", "dst", "tag", F.row_number().over(key).cast("long").alias("k"), F.col("seq").alias("recv_seq"))
    return s.join(r, ["src", "dst", "tag", "k"], how)


def skew(calls: DataFrame) -> DataFrame:
    """func, k, ranks, spread_us: how far apart processes arrive at their k-th call of a function."""
    nth = F.row_number().over(Window.partitionBy("rank", "func").orderBy("seq"))
    return calls.withColumn("k", nth.cast("long")).groupBy("func", "k").agg(F.count("*").alias("ranks"), (F.max("t_start_us") - F.min("t_start_us")).alias("spread_us"))


def growth(points: DataFrame) -> DataFrame:
    """series, slope: exponent of y over x (regression of logs): about 0 constant, 1 linear; with what it is called;
    both are null if a series has one point."""
    slope = F.regr_slope(F.log("y"), F.log("x"))
    name = F.when(F.col("slope").isNull(), F.lit(None)).when(F.col("slope") < 0.05, "constant").when(F.col("slope") < 0.3, "logarithmic").when(F.col("slope") < 0.85, "sublinear").otherwise("linear")
    return points.groupBy("series").agg(slope.alias("slope")).withColumn("growth", name)


def by_processes(encoded: DataFrame) -> DataFrame:
    """series (calls, functions, signatures), x, y: how many there are in the first x processes, x doubling up to all of
    them. Each function and signature counts where its first process is, so calls are grouped once and only one row a
    doubling is added up."""
    known = encoded.filter("rank >= 0")
    level = F.when(F.col("rank") > 0, F.length(F.bin("rank"))).otherwise(0)  # the smallest with rank < 2 ** level
    series = {"calls": known.select("rank")}
    for name, key in (("functions", "func"), ("signatures", "sig")):
        series[name] = known.groupBy(key).agg(F.min("rank").alias("rank"))
    steps = None
    for name, rows in series.items():
        made = rows.groupBy(level.alias("level")).agg(F.count("*").alias("n"), F.max("rank").alias("top")).select(F.lit(name).alias("series"), "*")
        steps = made if steps is None else steps.unionByName(made)
    steps = cut(steps)
    top = steps.agg(F.max("top")).head()[0]
    levels = encoded.sparkSession.range(0 if top is None else int(top).bit_length() + 1).withColumnRenamed("id", "upto")
    counted = steps.join(F.broadcast(levels), F.col("level") <= F.col("upto")).groupBy("series", "upto").agg(F.sum("n").cast("double").alias("y"))  # at most 64 rows each
    return counted.select("series", F.least(F.pow(F.lit(2.0), "upto"), F.lit(float((top or 0) + 1))).alias("x"), "y")


def duration_histogram(calls: DataFrame, eps: float = 0.1) -> DataFrame:
    """func, bin, n over exponential bins of durations."""
    from ..functions.columns import bin_encode

    return calls.groupBy("func", bin_encode(F.col("dur"), eps).alias("bin")).agg(F.count("*").alias("n"))


def first_calls(calls: DataFrame, n: int = 150) -> DataFrame:
    """The first n calls of each function in each process."""
    nth = F.row_number().over(Window.partitionBy("rank", "func").orderBy("seq"))
    return calls.withColumn("k", nth).filter(F.col("k") <= n)
