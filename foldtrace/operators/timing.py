"""Durations and intervals: streams, bins, codecs and rebuilding of start times."""

from __future__ import annotations

import json
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import sequitur as sq
from ..functions.codecs import CODECS, huffman_lengths
from ..functions.columns import bin_decode, bin_encode

BUFFER = 131_072  # doubles in one megabyte
SHIFT = 2_000_000  # bins as terminals


def streams(encoded: DataFrame, kind: str = "duration_interval", end_to_start: bool = False) -> DataFrame:
    """rank, seq, sig, dur, ivl: ivl is the time since the last call of the process with the same signature (start to
    start, or from its end); the first has none and keeps its offset from the process's first call in ``offset``.
    kind="start_end" gives start and end of each call instead."""
    if kind == "start_end":
        return encoded.select("rank", "seq", F.col("t_start_us").alias("start"), (F.col("t_start_us") + F.col("dur")).alias("end"))
    if kind != "duration_interval":
        raise ValueError(f"unknown kind {kind!r}")
    own = Window.partitionBy("rank", "sig").orderBy("seq")
    since = F.lag(F.col("t_start_us") + (F.col("dur") if end_to_start else F.lit(0))).over(own)
    zero = F.min("t_start_us").over(Window.partitionBy("rank"))
    return encoded.select("rank", "seq", "sig", "dur", (F.col("t_start_us") - since).cast("double").alias("ivl"), F.when(since.isNull(), F.col("t_start_us") - zero).alias("offset"), "t_start_us")


def mean(encoded: DataFrame) -> DataFrame:
    """The default mode: sig, n_calls, dur_mean."""
    d = F.col("dur").cast("decimal(38,6)")
    return encoded.groupBy("sig").agg(F.count("*").alias("n_calls"), (F.sum(d) / F.count("dur")).cast("double").alias("dur_mean"))


def binned(values: DataFrame, value: str, eps: float = 0.1, eps_by_func: DataFrame | None = None) -> DataFrame:
    """Adds bin; eps_by_func (func, eps) overrides eps for its functions."""
    if eps_by_func is None:
        return values.withColumn("bin", bin_encode(F.col(value), eps))
    joined = values.join(eps_by_func, "func", "left").withColumn("eps", F.coalesce("eps", F.lit(eps)))
    return joined.withColumn("bin", bin_encode(F.col(value), F.col("eps")))


def reconstruct(stream: DataFrame) -> DataFrame:
    """rank, seq, start: start times from intervals and offsets, relative to the process's first call."""
    own = Window.partitionBy("rank", "sig").orderBy("seq").rowsBetween(Window.unboundedPreceding, 0)
    return stream.select("rank", "seq", F.sum(F.coalesce("offset", "ivl").cast("decimal(38,6)")).over(own).cast("double").alias("start"))


def align(calls: DataFrame, offsets: DataFrame) -> DataFrame:
    """Start times on a common clock: offsets (node, offset_us), calls with their node."""
    return calls.join(offsets, "node", "left").withColumn("t_start_us", F.col("t_start_us") + F.coalesce("offset_us", F.lit(0)))


# buffers --------------------------------------------------------------------------------------------


def buffers(values: DataFrame, doubles: int = BUFFER) -> DataFrame:
    """rank, buffer_no, n: how many values each buffer of a process takes."""
    return values.groupBy("rank", F.floor(F.col("seq") / doubles).alias("buffer_no")).agg(F.count("*").alias("n"))


def encode(values: DataFrame, codec: str, param: float = 0.1, clustered: bool = False, doubles: int = BUFFER) -> DataFrame:
    """values (rank, seq, key, value; seq dense) -> rank, buffer_no, codec, n, payload, meta. Buffers of a fixed number
    of values are coded when full; clustered, a buffer's values stand by key (then seq) before coding."""
    if codec not in CODECS:
        raise ValueError(f"unknown codec {codec!r}")
    names = ["rank", "buffer_no", "codec", "n", "payload", "meta"]
    meta = json.dumps({"param": param, "clustered": clustered, "doubles": doubles})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        code = CODECS[codec][0]
        now, held = None, []  # (key, value) arrays of the open buffer

        def close():
            key, value = (np.concatenate(c) for c in zip(*held, strict=True))
            if clustered:
                value = value[np.argsort(key, kind="stable")]
            return pa.RecordBatch.from_arrays([pa.array([x], t) for x, t in zip((*now, codec, len(value), code(value, param), meta), (pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.binary(), pa.string()), strict=True)], names=names)

        for batch in batches:
            rank, part, key, value = (batch.column(k).to_numpy(zero_copy_only=False) for k in (0, 1, 3, 4))
            if not len(rank):
                continue
            edge = np.flatnonzero((np.diff(rank) != 0) | (np.diff(part) != 0)) + 1
            for a, b in zip([0, *edge.tolist()], [*edge.tolist(), len(rank)], strict=True):
                if held and (rank[a], part[a]) != now:
                    yield close()
                    held = []
                now = (int(rank[a]), int(part[a]))
                held.append((key[a:b], value[a:b].astype(np.float64)))
        if held:
            yield close()

    rows = values.select("rank", F.floor(F.col("seq") / doubles).alias("buffer_no"), "seq", F.xxhash64("key").alias("key"), F.col("value").cast("double").alias("value"))
    dealt = rows.repartition("rank", "buffer_no").sortWithinPartitions("rank", "buffer_no", "seq")
    return dealt.mapInArrow(run, "rank bigint, buffer_no bigint, codec string, n bigint, payload binary, meta string")


def decode(encoded: DataFrame, keys: DataFrame, clustered: bool = False, doubles: int = BUFFER) -> DataFrame:
    """rank, seq, value. keys (rank, seq, key) is the decoded call string; a cluster order follows from it, so it costs
    no bytes in the buffers."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for rank, part, codec, n, payload in zip(*(batch.column(k).to_pylist() for k in range(5)), strict=True):
                value = CODECS[codec][1](payload, n)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(n, rank)), pa.array(np.full(n, part)), pa.array(np.arange(1, n + 1)), pa.array(value)], names=["rank", "buffer_no", "at", "value"])

    plain = encoded.select("rank", "buffer_no", "codec", "n", "payload").mapInArrow(run, "rank bigint, buffer_no bigint, at bigint, value double")
    order = ["key", "seq"] if clustered else ["seq"]
    own = Window.partitionBy("rank", "buffer_no").orderBy(*order)
    where = keys.select("rank", "seq", F.xxhash64("key").alias("key"), F.floor(F.col("seq") / doubles).alias("buffer_no")).withColumn("at", F.row_number().over(own).cast("long"))
    return where.join(plain, ["rank", "buffer_no", "at"]).select("rank", "seq", "value")


# histogram codec ---------------------------------------------------------------------------------------


def hist_dictionary(values: DataFrame, k: int = 8, first: int = 100, scope: str = "signature") -> DataFrame:
    """rank, key, bin, code: the 2**k most frequent bins among the first samples of each scope (ties: smaller bin).
    values: rank, seq, key, bin. With scope="stream" a process has one dictionary."""
    keys = _scope(scope)
    nth = F.row_number().over(Window.partitionBy(*keys).orderBy("seq"))
    seen = _scoped(values, scope).withColumn("nth", nth).filter(F.col("nth") <= first).groupBy(*keys, "bin").agg(F.count("*").alias("n"))
    code = F.row_number().over(Window.partitionBy(*keys).orderBy(F.desc("n"), "bin")) - 1
    return seen.withColumn("code", code).filter(F.col("code") < 2**k).select(*keys, "bin", "code")


def _scope(scope: str) -> list[str]:
    if scope not in ("signature", "stream"):
        raise ValueError(f"unknown scope {scope!r}")
    return ["rank", "key"]


def _scoped(values: DataFrame, scope: str) -> DataFrame:
    return values if scope == "signature" else values.withColumn("key", F.lit("").cast(values.schema["key"].dataType))


def hist_encode(values: DataFrame, dictionary: DataFrame, scope: str = "signature") -> DataFrame:
    """Adds code (null: a miss)."""
    return _scoped(values, scope).join(dictionary, ["rank", "key", "bin"], "left")


def hist_bits(coded: DataFrame, dictionary: DataFrame, k: int = 8, escape: str = "raw") -> DataFrame:
    """n, hits, misses, entries, bits: a flag bit and k bits for a hit; a flag bit and the value (64 bits, or 16 for its
    bin) for a miss; 16 bits for each dictionary entry."""
    miss = {"raw": 65, "bin": 17}[escape]
    data = coded.agg(F.count("*").alias("n"), F.count("code").alias("hits"))
    entries = dictionary.agg(F.count("*").alias("entries"))
    bits = F.col("hits") * (k + 1) + (F.col("n") - F.col("hits")) * miss + F.col("entries") * 16
    return data.crossJoin(entries).select("n", "hits", (F.col("n") - F.col("hits")).alias("misses"), "entries", bits.alias("bits"))  # one row each


def hist_decode(coded: DataFrame, value: str, eps: float = 0.1) -> DataFrame:
    """rank, seq, value: a hit gives its bin's value, a miss what was stored unchanged."""
    return coded.select("rank", "seq", F.when(F.col("code").isNotNull(), bin_decode(F.col("bin"), eps)).otherwise(F.col(value)).alias("value"))


def pack_hist(coded: DataFrame, value: str, k: int = 8) -> DataFrame:
    """rank, n, payload: flags, codes and escaped values of each process as bits, in call order."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for codes, raws in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                c = np.array([-1 if x is None else x for x in codes], dtype=np.int64)
                hit = c >= 0
                planes = (c[hit][:, None] >> np.arange(k)[None, :]) & 1
                out.append(np.packbits(hit).tobytes() + np.packbits(planes.astype(np.uint8)).tobytes() + np.array(raws, dtype="<f8")[~hit].tobytes())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([len(x) for x in batch.column(1).to_pylist()], pa.int64()), pa.array(out, pa.binary())], names=["rank", "n", "payload"])

    part = F.floor(F.col("seq") / BUFFER)
    rows = coded.groupBy("rank", part.alias("part")).agg(F.array_sort(F.collect_list(F.struct("seq", "code", F.col(value).alias("v")))).alias("xs"))
    return rows.select("rank", F.transform("xs", lambda x: x["code"]).alias("c"), F.transform("xs", lambda x: x["v"]).alias("v")).mapInArrow(run, "rank bigint, n bigint, payload binary")


# grammar codec, entropy codes ----------------------------------------------------------------------------


def grammar_encode(bins: DataFrame) -> DataFrame:
    """bins (rank, seq, bin) in call order -> rank, grammar, n_calls, peak."""
    from .grammar import induce

    return induce(bins.select("rank", "seq", (F.col("bin") + SHIFT).cast("long").alias("term")))


def grammar_decode(grammars: DataFrame) -> DataFrame:
    from .grammar import expand

    return expand(grammars).select("rank", "seq", (F.col("term") - SHIFT).cast("int").alias("bin"))


def entropy(bins: DataFrame, *by: str) -> DataFrame:
    """Shannon bits a value of the bins' distribution: what an entropy code comes close to."""
    n = bins.groupBy(*by, "bin").agg(F.count("*").alias("n"))
    total = F.sum("n").over(Window.partitionBy(*by))
    p = F.col("n") / F.col("total")
    return n.withColumn("total", total).groupBy(*by).agg((-F.sum(p * F.log2(p))).alias("bits"), F.sum("n").alias("n"))


def huffman(bins: DataFrame) -> DataFrame:
    """bin, n, bits: Huffman code lengths over all values; there are few bins (a few hundred), so codes are made on the driver."""
    counts = {r["bin"]: r["n"] for r in bins.groupBy("bin").agg(F.count("*").alias("n")).collect()}
    lengths = huffman_lengths(counts) if counts else {}
    return bins.sparkSession.createDataFrame([(b, counts[b], lengths[b]) for b in sorted(counts)], "bin int, n bigint, bits int")


def loop_keys(grammars: DataFrame) -> DataFrame:
    """rank, seq, key: the place in the grammar that a call comes from, to cluster by loop instead of signature."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for rank, data in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                keys = [k for _, k in sq.paths(sq.unpack(data))]
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(keys), rank)), pa.array(np.arange(len(keys))), pa.array(keys, pa.int64())], names=["rank", "seq", "key"])

    return grammars.select("rank", "grammar").mapInArrow(run, "rank bigint, seq bigint, key bigint")


def error(pairs: DataFrame) -> Column:
    """Relative error of value against raw, 0 where raw is 0 and kept."""
    return F.when(F.col("raw") == 0, F.abs(F.col("value"))).otherwise(F.abs(F.col("value") - F.col("raw")) / F.abs(F.col("raw")))


