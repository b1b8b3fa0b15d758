"""Call signatures, signature tables and terminal strings."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.storage import numbered
from .relational import broadcast_if_small

#: Parts of a signature; a null value differs from an empty one.
PART, NULL = "\x1f", "\x00"


def text_of(func: Column, tid: Column, params: Column) -> Column:
    vals = F.transform(params, lambda p: F.concat(p["name"], F.lit("="), F.coalesce(p["val"], F.lit(NULL))))
    return F.concat_ws(PART, func, tid, F.array_join(vals, PART))


def compose(calls: DataFrame) -> DataFrame:
    """encoded: rank, seq, func, tid, sig, sig_hash, t_start_us, dur. tid is the thread symbol if there is one."""
    tid = F.col("tid").cast("string") if "tid" in calls.columns else F.lit("0")
    sig = text_of(F.col("func"), tid, F.col("params"))
    return calls.select("rank", "seq", "func", tid.alias("tid"), sig.alias("sig"), F.xxhash64(sig).alias("sig_hash"), "t_start_us", "dur")


def local_cst(encoded: DataFrame) -> DataFrame:
    """Per process, a terminal for each signature in order of first use."""
    found = encoded.groupBy("rank", "sig").agg(F.min("seq").alias("first_seq"), F.count("*").alias("n_calls"), F.first("func").alias("func"), F.first("tid").alias("tid"))
    term = F.row_number().over(Window.partitionBy("rank").orderBy("first_seq")) - 1
    return found.select("rank", term.cast("long").alias("term"), "func", "tid", "sig", "n_calls", "first_seq")


def merge_hash(encoded: DataFrame) -> DataFrame:
    """cst: one row a signature over all processes, numbered by first use (process, then call): one shuffle of
    partial sums, then a range sort for the numbers."""
    dur = F.col("dur").cast("decimal(38,6)")
    found = encoded.groupBy("sig").agg(
        F.min(F.struct("rank", "seq")).alias("at"),
        F.count("*").alias("n_calls"),
        F.first("func").alias("func"),
        F.first("tid").alias("tid"),
        (F.sum(dur) / F.count("dur")).cast("double").alias("dur_mean"),
    )
    found = found.select("sig", "func", "tid", "n_calls", "dur_mean", F.col("at.rank").alias("first_rank"), F.col("at.seq").alias("first_seq"))
    return numbered(found, "term", "first_rank", "first_seq").select("term", "func", "tid", "sig", "n_calls", "dur_mean", "first_rank", "first_seq")


def merge_pairwise(encoded: DataFrame) -> DataFrame:
    """The same table in phases: in each, neighbouring groups of processes join their tables; log2 of the processes."""
    top = encoded.agg(F.max("rank").alias("m")).head()["m"] or 0
    now = encoded.groupBy(F.col("rank").alias("group"), "sig").agg(
        F.min(F.struct("rank", "seq")).alias("at"), F.count("*").alias("n_calls"), F.first("func").alias("func"), F.first("tid").alias("tid"),
        F.sum(F.col("dur").cast("decimal(38,6)")).alias("dur"), F.count("dur").alias("n_dur"))
    for _ in range(max(1, int(top).bit_length())):
        now = now.groupBy((F.shiftright("group", 1)).alias("group"), "sig").agg(
            F.min("at").alias("at"), F.sum("n_calls").alias("n_calls"), F.first("func").alias("func"), F.first("tid").alias("tid"),
            F.sum("dur").alias("dur"), F.sum("n_dur").alias("n_dur"))
    found = now.select("sig", "func", "tid", "n_calls", (F.col("dur") / F.col("n_dur")).cast("double").alias("dur_mean"), F.col("at.rank").alias("first_rank"), F.col("at.seq").alias("first_seq"))
    return numbered(found, "term", "first_rank", "first_seq").select("term", "func", "tid", "sig", "n_calls", "dur_mean", "first_rank", "first_seq")


def symbolise(encoded: DataFrame, cst: DataFrame) -> DataFrame:
    """symbols: rank, seq, term. With a per-process table the process is part of the key. A table over all processes is
    broadcast if a count finds it small enough; else both sides are dealt by signature, and adaptive execution splits
    the calls of a hot one."""
    keys = ["rank", "sig"] if "rank" in cst.columns else ["sig"]
    side = cst.select(*keys, "term")
    return encoded.join(side if "rank" in keys else broadcast_if_small(side), keys).select("rank", "seq", "term")


def to_local(merged: DataFrame, local: DataFrame) -> DataFrame:
    """rank, local term, global term: what relabels a process's grammar after the merge."""
    return local.select("rank", F.col("term").alias("local_term"), "sig").join(merged.select("sig", F.col("term").alias("global_term")), "sig").drop("sig")


def parse(sig: Column) -> Column:
    """The parameters out of a signature: list of (name, val)."""
    parts = F.filter(F.slice(F.split(sig, PART), 3, 1_000_000), lambda x: x != "")
    name = lambda x: F.substring_index(x, "=", 1)
    value = lambda x: F.substr(x, F.instr(x, "=") + 1)
    return F.transform(parts, lambda x: F.struct(name(x).alias("name"), F.nullif(value(x), F.lit(NULL)).alias("val")))
