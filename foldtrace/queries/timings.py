"""Timing streams, their codecs and measures."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions.columns import NO_BIN, bin_decode, bin_encode
from ..functions.storage import cut
from ..operators import analysis, measures, signature, timing
from ..plans.fold import fold
from ..sources import adapters as src
from . import sql
from .registry import query

EPS = 0.1
_BIN = f"CASE WHEN {{0}} > 0 THEN CAST(ceil(ln({{0}}) / ln(1.1) - 1e-9) AS INT) ELSE {NO_BIN} END"


def _plain(spark, sf):
    """Events without their parameter: five functions, so a process calls the same signature often."""
    spec = src.Spec(**{**src.EVENTS.__dict__, "params": ()})
    return src.as_calls(src.read(spark, sf, "events"), spec)


def _streams(spark, sf):
    return timing.streams(signature.compose(_plain(spark, sf)))


_IVL = f"(SELECT *, CAST(t - lag(t) OVER (PARTITION BY rank, func ORDER BY seq) AS DOUBLE) AS ivl, min(t) OVER (PARTITION BY rank) AS zero FROM {sql.EVENTS})"


@query("cst_mean_duration", f"SELECT func, count(*) AS n_calls, round(CAST(avg(CAST(dur AS DECIMAL(38, 6))) AS DOUBLE), 4) AS dur_mean FROM {sql.EVENTS} GROUP BY func")
def cst_mean_duration(spark, sf):
    found = timing.mean(signature.compose(_plain(spark, sf)))
    return found.select(F.split("sig", signature.PART)[0].alias("func"), "n_calls", F.round("dur_mean", 4).alias("dur_mean"))


@query("timing_streams", f'SELECT rank, seq, dur, ivl, CASE WHEN ivl IS NULL THEN t - zero END AS "offset" FROM {_IVL}')
def timing_streams(spark, sf):
    return _streams(spark, sf).select("rank", "seq", "dur", "ivl", "offset")


@query("start_end_streams", f'SELECT rank, seq, t AS start, CAST(floor(t + dur) AS BIGINT) AS "end" FROM {sql.EVENTS}')
def start_end_streams(spark, sf):
    found = timing.streams(signature.compose(_plain(spark, sf)), kind="start_end")
    return found.select("rank", "seq", "start", F.floor("end").cast("long").alias("end"))


@query("rebuilt_starts_exact", f"SELECT rank, seq, CAST(t - zero AS BIGINT) AS start FROM {_IVL}")
def rebuilt_starts_exact(spark, sf):
    return timing.reconstruct(_streams(spark, sf)).select("rank", "seq", F.col("start").cast("long").alias("start"))


@query("aligned_starts", f"SELECT rank, seq, t + (rank % 4) * 250 AS t_start_us FROM {sql.EVENTS}")
def aligned_starts(spark, sf):
    nodes = spark.createDataFrame([(k, k * 250) for k in range(4)], "node bigint, offset_us bigint")
    calls = _plain(spark, sf).withColumn("node", F.col("rank") % 4)
    return timing.align(calls, nodes).select("rank", "seq", "t_start_us")


@query("timing_bins", f"SELECT rank, seq, {_BIN.format('dur')} AS dur_bin, {_BIN.format('ivl')} AS ivl_bin FROM {_IVL}")
def timing_bins(spark, sf):
    s = _streams(spark, sf)
    return s.select("rank", "seq", bin_encode(F.col("dur"), EPS).alias("dur_bin"), bin_encode(F.col("ivl"), EPS).alias("ivl_bin"))


@query("timing_bins_by_function", f"SELECT rank, seq, CAST(ceil(ln(dur) / ln(CASE func WHEN 'click' THEN 1.5 WHEN 'view' THEN 1.01 ELSE 1.1 END) - 1e-9) AS INT) AS bin FROM {sql.EVENTS} WHERE dur > 0")
def timing_bins_by_function(spark, sf):
    eps = spark.createDataFrame([("click", 0.5), ("view", 0.01)], "func string, eps double")
    return timing.binned(_plain(spark, sf).filter("dur > 0"), "dur", EPS, eps).select("rank", "seq", "bin")


@query("bin_relative_error_max", f"SELECT round(max(abs(pow(1.1, ceil(ln(dur) / ln(1.1) - 1e-9)) - dur) / dur), 6) AS worst, max(abs(pow(1.1, ceil(ln(dur) / ln(1.1) - 1e-9)) - dur) / dur) <= 0.1 + 1e-9 AS bounded FROM {sql.EVENTS} WHERE dur > 0")
def bin_relative_error_max(spark, sf):
    s = _plain(spark, sf).filter("dur > 0").select(F.col("dur").alias("raw"), bin_decode(bin_encode(F.col("dur"), EPS), EPS).alias("value"))
    return measures.max_error(s).select(F.round("relative", 6).alias("worst"), (F.col("relative") <= EPS + 1e-9).alias("bounded"))


@query("lossless_roundtrip", f"SELECT rank, seq, dur AS value FROM {sql.EVENTS}")
def lossless_roundtrip(spark, sf):
    v = _plain(spark, sf).select("rank", "seq", F.col("func").alias("key"), F.col("dur").alias("value"))
    return timing.decode(timing.encode(v, "lossless"), v)


@query("lossless_clustered_roundtrip", f"SELECT rank, seq, dur AS value FROM {sql.EVENTS}")
def lossless_clustered_roundtrip(spark, sf):
    v = _plain(spark, sf).select("rank", "seq", F.col("func").alias("key"), F.col("dur").alias("value"))
    return timing.decode(timing.encode(v, "lossless", clustered=True, doubles=16), v, clustered=True, doubles=16)


@query("timing_grammar_roundtrip", f"SELECT rank, seq, {_BIN.format('dur')} AS dur_bin, {_BIN.format('ivl')} AS ivl_bin FROM {_IVL}")
def timing_grammar_roundtrip(spark, sf):
    s = cut(timing_bins(spark, sf))
    back = [timing.grammar_decode(timing.grammar_encode(s.select("rank", "seq", F.col(c).alias("bin")))).withColumnRenamed("bin", c) for c in ("dur_bin", "ivl_bin")]
    return back[0].join(back[1], ["rank", "seq"])


def _hist_values(spark, sf):
    s = _streams(spark, sf)
    return s.select("rank", "seq", F.col("sig").alias("key"), F.col("dur"), bin_encode(F.col("dur"), EPS).alias("bin"))


_DICT = f"""(SELECT rank, func, bin, n, row_number() OVER (PARTITION BY rank, func ORDER BY n DESC, bin) - 1 AS code FROM (
  SELECT rank, func, bin, count(*) AS n FROM (SELECT *, {_BIN.format('dur')} AS bin, row_number() OVER (PARTITION BY rank, func ORDER BY seq) AS nth FROM {sql.EVENTS}) WHERE nth <= 100 GROUP BY ALL))"""


@query("hist_dictionary", f"SELECT rank, func, bin, code FROM {_DICT} WHERE code < 8")
def hist_dictionary(spark, sf):
    d = timing.hist_dictionary(_hist_values(spark, sf), 3)
    return d.select("rank", F.split("key", signature.PART)[0].alias("func"), "bin", F.col("code").cast("long").alias("code"))


def _hist(spark, sf, k):
    values = cut(_hist_values(spark, sf))
    d = cut(timing.hist_dictionary(values, k))
    return timing.hist_encode(values, d), d


_CODED = f"(SELECT e.*, d.code FROM (SELECT *, {_BIN.format('dur')} AS bin FROM {sql.EVENTS}) e LEFT JOIN (SELECT * FROM {_DICT} WHERE code < {{0}}) d USING (rank, func, bin))"


def _hist_bits_sql(k):
    return f"""SELECT count(*) AS n, count(code) AS hits, count(*) - count(code) AS misses, (SELECT count(*) FROM {_DICT} WHERE code < {2**k}) AS entries,
      count(code) * {k + 1} + (count(*) - count(code)) * 65 + (SELECT count(*) FROM {_DICT} WHERE code < {2**k}) * 16 AS bits FROM {_CODED.format(2**k)}"""


@query("hist_bits", _hist_bits_sql(8))
def hist_bits(spark, sf):
    return timing.hist_bits(*_hist(spark, sf, 8), k=8)


@query("hist_bits_k3", _hist_bits_sql(3))
def hist_bits_k3(spark, sf):
    return timing.hist_bits(*_hist(spark, sf, 3), k=3)


@query("hist_decode", f"SELECT rank, seq, round(CASE WHEN code IS NULL THEN dur WHEN bin = {NO_BIN} THEN 0 ELSE pow(1.1, bin) END, 4) AS value FROM {_CODED.format(8)}")
def hist_decode(spark, sf):
    coded, _ = _hist(spark, sf, 3)
    return timing.hist_decode(coded, "dur", EPS).select("rank", "seq", F.round("value", 4).alias("value"))


@query("hist_ratio", f"SELECT round(64.0 * n / bits, 4) AS ratio FROM ({_hist_bits_sql(3)})")
def hist_ratio(spark, sf):
    return timing.hist_bits(*_hist(spark, sf, 3), k=3).select(F.round(64.0 * F.col("n") / F.col("bits"), 4).alias("ratio"))


_TIES = "(SELECT l_suppkey AS rank, CAST(l_linenumber AS VARCHAR) AS key, l_tax AS v, row_number() OVER (PARTITION BY l_suppkey ORDER BY l_shipdate, l_orderkey, l_linenumber, l_partkey, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus) - 1 AS seq FROM lineitem)"


@query("hist_favourable_ratio", f"""WITH b AS (SELECT *, {_BIN.format('v')} AS bin FROM {_TIES}),
  c AS (SELECT rank, key, bin, count(*) AS n FROM (SELECT *, row_number() OVER (PARTITION BY rank, key ORDER BY seq) AS nth FROM b) WHERE nth <= 100 GROUP BY ALL),
  d AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY rank, key ORDER BY n DESC, bin) - 1 AS code FROM c) WHERE code < 8),
  x AS (SELECT count(*) AS n, count(code) AS hits FROM b LEFT JOIN d USING (rank, key, bin))
  SELECT round(64.0 * n / (hits * 4 + (n - hits) * 65 + (SELECT count(*) FROM d) * 16), 4) AS ratio FROM x""")
def hist_favourable_ratio(spark, sf):
    """A stream of a few values over and over: what the codec is made for."""
    spec = src.Spec(**{**src.LINEITEM.__dict__, "func": "cast(l_linenumber as string)", "params": (), "duration": "l_tax"})
    calls = src.as_calls(src.read(spark, sf, "lineitem"), spec)
    values = cut(calls.select("rank", "seq", F.col("func").alias("key"), "dur", bin_encode(F.col("dur"), EPS).alias("bin")))
    d = cut(timing.hist_dictionary(values, 3))
    return timing.hist_bits(timing.hist_encode(values, d), d, k=3).select(F.round(64.0 * F.col("n") / F.col("bits"), 4).alias("ratio"))


@query("cluster_order", f"SELECT rank, seq, row_number() OVER (PARTITION BY rank, seq // 16 ORDER BY func, seq) AS place FROM {sql.EVENTS}")
def cluster_order(spark, sf):
    """Where clustering by function puts each value of a buffer of 16."""
    from pyspark.sql import Window

    own = Window.partitionBy("rank", "buffer").orderBy("func", "seq")
    return _plain(spark, sf).withColumn("buffer", F.floor(F.col("seq") / 16)).select("rank", "seq", F.row_number().over(own).cast("long").alias("place"))


@query("buffer_counts", f"SELECT rank, seq // 16 AS buffer_no, count(*) AS n FROM {sql.EVENTS} GROUP BY 1, 2")
def buffer_counts(spark, sf):
    return timing.buffers(_plain(spark, sf), 16)


@query("bin_entropy", f"WITH b AS (SELECT func, {_BIN.format('dur')} AS bin, count(*) AS n FROM {sql.EVENTS} GROUP BY ALL), p AS (SELECT func, n, n / sum(n) OVER (PARTITION BY func) AS p FROM b) SELECT func, round(-sum(p * log2(p)), 4) AS bits, CAST(sum(n) AS BIGINT) AS n FROM p GROUP BY func")
def bin_entropy(spark, sf):
    bins = _plain(spark, sf).select("func", bin_encode(F.col("dur"), EPS).alias("bin"))
    return timing.entropy(bins, "func").select("func", F.round("bits", 4).alias("bits"), "n")


@query("huffman_bits")
def huffman_bits(spark, sf):
    """Average code length against the entropy it comes close to."""
    bins = cut(_plain(spark, sf).select(bin_encode(F.col("dur"), EPS).alias("bin")))
    code = timing.huffman(bins).agg((F.sum(F.col("n") * F.col("bits")) / F.sum("n")).alias("huffman"))
    return code.crossJoin(timing.entropy(bins).select(F.col("bits").alias("shannon")))  # one row each


@query("psnr_bins", f"""WITH p AS (SELECT dur AS raw, pow(1.1, ceil(ln(dur) / ln(1.1) - 1e-9)) AS v FROM {sql.EVENTS} WHERE dur > 0)
  SELECT round(20 * log10(max(raw) - min(raw)) - 10 * log10(avg(pow(raw - v, 2))), 3) AS psnr FROM p""")
def psnr_bins(spark, sf):
    s = _plain(spark, sf).filter("dur > 0").select(F.col("dur").alias("raw"), bin_decode(bin_encode(F.col("dur"), EPS), EPS).alias("value"))
    return measures.psnr(s).select(F.round("psnr", 3).alias("psnr"))


@query("codec_matrix")
def codec_matrix(spark, sf):
    """stream, codec, clustered, ratio, psnr, relative and absolute error of all lossy codecs, tight and loose."""
    s = cut(_streams(spark, sf).withColumn("ivl", F.coalesce("ivl", F.col("offset").cast("double"))))
    out = None

    def row(stream, name, clustered, ratio, pairs):
        nonlocal out
        p = cut(pairs)
        made = measures.psnr(p).crossJoin(measures.max_error(p)).crossJoin(ratio)  # one row each
        made = made.select(F.lit(stream).alias("stream"), F.lit(name).alias("codec"), F.lit(clustered).alias("clustered"), "ratio", "psnr", "relative", "absolute")
        out = made if out is None else out.unionByName(made)

    for stream, tight, loose in (("dur", 10.0, 1000.0), ("ivl", 10.0, 10000.0)):
        v = cut(s.select("rank", "seq", F.col("sig").alias("key"), F.col(stream).alias("value")))
        raw = v.select("rank", "seq", F.col("value").alias("raw"))
        for codec, param, label in (("predictive", EPS, "predictive"), ("block", tight, "block_tight"), ("block", loose, "block_loose")):
            for clustered in (False, True):
                coded = cut(timing.encode(v, codec, param, clustered))
                row(stream, label, clustered, measures.ratio(coded), timing.decode(coded, v, clustered).join(raw, ["rank", "seq"]))
        b = cut(v.withColumn("bin", bin_encode(F.col("value"), EPS)))
        for k in (3, 8):
            d = cut(timing.hist_dictionary(b, k))
            coded = cut(timing.hist_encode(b, d))
            bits = timing.hist_bits(coded, d, k).select((64.0 * F.col("n") / F.col("bits")).alias("ratio"))
            row(stream, f"hist_k{k}", True, bits, timing.hist_decode(coded, "value", EPS).join(raw, ["rank", "seq"]))
        g = cut(timing.grammar_encode(b.select("rank", "seq", "bin")))
        ratio = g.agg((8 * F.sum("n_calls") / F.sum(F.octet_length("grammar"))).alias("ratio"))
        row(stream, "grammar", False, ratio, timing.grammar_decode(g).select("rank", "seq", bin_decode(F.col("bin"), EPS).alias("value")).join(raw, ["rank", "seq"]))
    return out


@query("loop_clustered_ratio")
def loop_clustered_ratio(spark, sf):
    """Intervals clustered by place in the grammar, by signature, or not at all (not in the paper's codecs; it names it as work to come)."""
    calls = _plain(spark, sf)
    folded = fold(calls)
    loops = cut(timing.loop_keys(folded.grammars))
    s = timing.streams(signature.compose(calls)).select("rank", "seq", F.xxhash64("sig").alias("sig"), F.coalesce("ivl", F.col("offset").cast("double")).alias("value"))
    s = cut(s.join(loops.withColumnRenamed("key", "loop"), ["rank", "seq"]))
    out = None
    for name, key, clustered in (("none", "sig", False), ("signature", "sig", True), ("loop", "loop", True)):
        coded = timing.encode(s.select("rank", "seq", F.col(key).alias("key"), "value"), "predictive", EPS, clustered)
        made = measures.ratio(coded).select(F.lit(name).alias("clustered_by"), "ratio")
        out = made if out is None else out.unionByName(made)
    return out


@query("duration_histogram", f"SELECT func, {_BIN.format('dur')} AS bin, count(*) AS n FROM {sql.EVENTS} GROUP BY ALL")
def duration_histogram(spark, sf):
    return analysis.duration_histogram(_plain(spark, sf), EPS)


@query("first_m_sample", f"SELECT rank, seq, func, dur FROM (SELECT *, row_number() OVER (PARTITION BY rank, func ORDER BY seq) AS kk FROM {sql.EVENTS}) WHERE kk <= 5")
def first_m_sample(spark, sf):
    return analysis.first_calls(_plain(spark, sf), 5).select("rank", "seq", "func", "dur")


def _coded(spark, sf):
    """stream, codec, raw, coded: bytes of the events' durations and intervals, plain and by each codec."""
    s = cut(_streams(spark, sf).withColumn("ivl", F.coalesce("ivl", F.col("offset").cast("double"))))
    raw, out = (8 * F.sum("n")).alias("raw"), None
    for stream in ("dur", "ivl"):
        v = cut(s.select("rank", "seq", F.col("sig").alias("key"), F.col(stream).alias("value"), bin_encode(F.col(stream), EPS).alias("bin")))
        made = {}
        for codec, param in (("block", 10.0), ("predictive", EPS)):
            for clustered in (False, True):
                coded = timing.encode(v, codec, param, clustered)
                made[codec + " clustered" * clustered] = coded.agg(raw, F.sum(F.octet_length("payload")).alias("coded"))
        d = cut(timing.hist_dictionary(v, 3))
        made["histogram"] = timing.hist_bits(timing.hist_encode(v, d), d, 3).select((8 * F.col("n")).alias("raw"), (F.col("bits") / 8).alias("coded"))
        made["grammar"] = timing.grammar_encode(v.select("rank", "seq", "bin")).agg((8 * F.sum("n_calls")).alias("raw"), F.sum(F.octet_length("grammar")).alias("coded"))
        for codec, row in made.items():
            row = row.select(F.lit(stream).alias("stream"), F.lit(codec).alias("codec"), F.col("raw").cast("double").alias("raw"), F.col("coded").cast("double").alias("coded"))
            out = row if out is None else out.unionByName(row)
    return out


WRITTEN = 1e6  # bytes a second that the model's disk takes


@query("io_saved_model")
def io_saved_model(spark, sf):
    """Seconds saved by each codec on the events' times if writing takes time in proportion to bytes."""
    both = _coded(spark, sf).groupBy("codec").agg(F.sum("raw").alias("raw"), F.sum("coded").alias("coded"))
    return measures.io_model(both.select("codec", (F.col("raw") / F.col("coded")).alias("ratio"), (F.col("coded") / WRITTEN).alias("io")))


@query("published_ratio_check")
def published_ratio_check(spark, sf):
    """Each codec's ratio over both streams of the events' times is the harmonic mean of the streams' ratios."""
    of = lambda stream: F.sum(F.when(F.col("stream") == stream, F.col("raw") / F.col("coded")))
    df = _coded(spark, sf).groupBy("codec").agg(of("dur").alias("d"), of("ivl").alias("i"), (F.sum("raw") / F.sum("coded")).alias("t"))
    total = measures.ratio_total(F.col("d"), F.col("i"))
    return df.select("codec", F.round(total, 2).alias("total"), (F.abs(total - F.col("t")) < 0.006).alias("agrees"))
