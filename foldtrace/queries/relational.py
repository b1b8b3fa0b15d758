"""Scans, joins, aggregates, windows and set operations on traces."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions.storage import cut
from ..functions.udtf import register
from ..operators import relational, signature, symbols
from ..plans.fold import fold
from ..sources import adapters as src
from . import sql
from .registry import query


@query("scan_parquet_pruned", "SELECT l_suppkey, l_linenumber FROM lineitem WHERE l_quantity > 45")
def scan_parquet_pruned(spark, sf):
    return src.read(spark, sf, "lineitem").filter("l_quantity > 45").select("l_suppkey", "l_linenumber")


@query("filter_calls_by_rank_func", f"SELECT rank, seq, func, k FROM {sql.EVENTS} WHERE rank BETWEEN 3 AND 9 AND func SIMILAR TO '(cl|pu).*' AND func <> 'view'")
def filter_calls_by_rank_func(spark, sf):
    calls = src.events(spark, sf).filter(F.col("rank").between(3, 9) & F.col("func").rlike("^(cl|pu)") & (F.col("func") != "view"))
    return calls.select("rank", "seq", "func", F.col("params")[0]["val"].alias("k"))


def _joined(hint):
    def run(spark, sf):
        encoded = signature.compose(src.orders(spark, sf))
        cst = cut(signature.merge_hash(encoded)).select("sig", "term")
        side = relational.broadcast_if_small(cst) if hint == "broadcast" else cst.hint(hint)
        return encoded.join(side, "sig").groupBy("term").agg(F.count("*").alias("n"))

    return run


_JOIN = f"""WITH s AS (SELECT {sql.SIG['orders']} AS sig, rank, seq FROM {sql.ORDERS}), c AS (SELECT sig, row_number() OVER (ORDER BY min(rank), arg_min(seq, rank * 1000000 + seq)) - 1 AS term FROM s GROUP BY sig)
  SELECT term, count(*) AS n FROM s JOIN c USING (sig) GROUP BY term"""
query("join_cst_broadcast", _JOIN)(_joined("broadcast"))
query("join_cst_merge", _JOIN)(_joined("merge"))
query("join_cst_shuffle_hash", _JOIN)(_joined("shuffle_hash"))


@query("mesh_cross", "SELECT n_nationkey AS rank, it FROM nation, range(4) t(it)")
def mesh_cross(spark, sf):
    return src.read(spark, sf, "nation").select(F.col("n_nationkey").alias("rank")).crossJoin(F.broadcast(spark.range(4).withColumnRenamed("id", "it")))


_ROLL = f"(SELECT func, rank % 4 AS grp, size FROM {sql.LINEITEM})"


def _grouped(spark, sf):
    return src.lineitem(spark, sf).select("func", (F.col("rank") % 4).alias("grp"), F.col("params")[2]["val"].cast("long").alias("size"))


@query("calls_rollup", f"SELECT func, grp, count(*) AS n, CAST(sum(size) AS BIGINT) AS bytes FROM {_ROLL} GROUP BY ROLLUP (func, grp)")
def calls_rollup(spark, sf):
    return _grouped(spark, sf).rollup("func", "grp").agg(F.count("*").alias("n"), F.sum("size").alias("bytes"))


@query("calls_cube", f"SELECT func, grp, count(*) AS n, CAST(sum(size) AS BIGINT) AS bytes FROM {_ROLL} GROUP BY CUBE (func, grp)")
def calls_cube(spark, sf):
    return _grouped(spark, sf).cube("func", "grp").agg(F.count("*").alias("n"), F.sum("size").alias("bytes"))


@query("calls_grouping_sets", f"SELECT func, grp, count(*) AS n FROM {_ROLL} GROUP BY GROUPING SETS ((func), (grp), ())")
def calls_grouping_sets(spark, sf):
    return _grouped(spark, sf).groupingSets([["func"], ["grp"], []], "func", "grp").agg(F.col("func"), F.col("grp"), F.count("*").alias("n")).select("func", "grp", "n")


@query("calls_pivot", f"SELECT func, count(*) FILTER (grp = 0) AS g0, count(*) FILTER (grp = 1) AS g1, count(*) FILTER (grp = 2) AS g2, count(*) FILTER (grp = 3) AS g3 FROM {_ROLL} GROUP BY func")
def calls_pivot(spark, sf):
    out = _grouped(spark, sf).groupBy("func").pivot("grp", [0, 1, 2, 3]).count().na.fill(0)
    return out.select("func", *[F.col(str(k)).alias(f"g{k}") for k in range(4)])


@query("call_ranking", f"SELECT rank, seq, rank() OVER w AS r, dense_rank() OVER w AS d FROM {sql.EVENTS} WINDOW w AS (PARTITION BY rank ORDER BY func)")
def call_ranking(spark, sf):
    w = Window.partitionBy("rank").orderBy("func")
    return src.events(spark, sf).select("rank", "seq", F.rank().over(w).cast("long").alias("r"), F.dense_rank().over(w).cast("long").alias("d"))


@query("rolling_duration", f"SELECT rank, seq, CAST(sum(CAST(dur AS DECIMAL(18, 2))) OVER (PARTITION BY rank ORDER BY seq ROWS BETWEEN 9 PRECEDING AND CURRENT ROW) AS DOUBLE) AS total FROM {sql.EVENTS}")
def rolling_duration(spark, sf):
    w = Window.partitionBy("rank").orderBy("seq").rowsBetween(-9, 0)
    return src.events(spark, sf).select("rank", "seq", F.sum(F.col("dur").cast("decimal(18,2)")).over(w).cast("double").alias("total"))


@query("percent_rank_duration", f"SELECT rank, seq, round(percent_rank() OVER (PARTITION BY rank ORDER BY dur, seq), 6) AS p FROM {sql.EVENTS}")
def percent_rank_duration(spark, sf):
    w = Window.partitionBy("rank").orderBy("dur", "seq")
    return src.events(spark, sf).select("rank", "seq", F.round(F.percent_rank().over(w), 6).alias("p"))


@query("ntile_duration", f"SELECT rank, seq, ntile(4) OVER (PARTITION BY rank ORDER BY dur, seq) AS q FROM {sql.EVENTS}")
def ntile_duration(spark, sf):
    w = Window.partitionBy("rank").orderBy("dur", "seq")
    return src.events(spark, sf).select("rank", "seq", F.ntile(4).over(w).cast("long").alias("q"))


@query("range_frame_bytes", f"SELECT rank, seq, CAST(sum(size) OVER (PARTITION BY rank ORDER BY seq RANGE BETWEEN 5 PRECEDING AND 5 FOLLOWING) AS BIGINT) AS bytes FROM {sql.LINEITEM}")
def range_frame_bytes(spark, sf):
    w = Window.partitionBy("rank").orderBy("seq").rangeBetween(-5, 5)
    return src.lineitem(spark, sf).select("rank", "seq", F.sum(F.col("params")[2]["val"].cast("long")).over(w).alias("bytes"))


@query("top_signatures", f"SELECT {sql.SIG['events']} AS sig, count(*) AS n FROM {sql.EVENTS} GROUP BY 1 ORDER BY n DESC, sig LIMIT 10")
def top_signatures(spark, sf):
    shown = F.translate("sig", signature.PART, "|").alias("sig")
    return signature.compose(src.events(spark, sf)).groupBy(shown).agg(F.count("*").alias("n")).orderBy(F.desc("n"), "sig").limit(10)


@query("top_k_per_func", f"SELECT func, k, n FROM (SELECT *, row_number() OVER (PARTITION BY func ORDER BY n DESC, k) AS nth FROM (SELECT func, k, count(*) AS n FROM {sql.EVENTS} GROUP BY ALL)) WHERE nth <= 3")
def top_k_per_func(spark, sf):
    n = src.events(spark, sf).groupBy("func", F.col("params")[0]["val"].alias("k")).agg(F.count("*").alias("n"))
    return relational.top_k(n, 3, "func", "n", "k").drop("nth")


def _halves(spark, sf):
    e = src.events(spark, sf).select((F.col("rank") % 2).alias("half"), "func", F.col("params")[0]["val"].alias("k"))
    return e.filter("half = 0").drop("half"), e.filter("half = 1").drop("half")


_H = f"SELECT func, k FROM {sql.EVENTS} WHERE rank % 2 = {{}}"


@query("signatures_common", f"{_H.format(0)} INTERSECT {_H.format(1)}")
def signatures_common(spark, sf):
    a, b = _halves(spark, sf)
    return a.intersect(b)


@query("signatures_only_left", f"{_H.format(0)} EXCEPT {_H.format(1)}")
def signatures_only_left(spark, sf):
    a, b = _halves(spark, sf)
    return a.subtract(b)


@query("signatures_union", f"{_H.format(0)} UNION {_H.format(1)}")
def signatures_union(spark, sf):
    a, b = _halves(spark, sf)
    return a.unionByName(b).distinct()


@query("trace_except_all", f"{_H.format(0)} EXCEPT ALL {_H.format(1)}")
def trace_except_all(spark, sf):
    a, b = _halves(spark, sf)
    return a.exceptAll(b)


@query("trace_intersect_all", f"{_H.format(0)} INTERSECT ALL {_H.format(1)}")
def trace_intersect_all(spark, sf):
    a, b = _halves(spark, sf)
    return a.intersectAll(b)


@query("slower_than_mean", f"WITH e AS (SELECT * FROM {sql.EVENTS}) SELECT rank, seq FROM e WHERE dur > 2 * (SELECT avg(dur) FROM e x WHERE x.func = e.func)")
def slower_than_mean(spark, sf):
    e = src.events(spark, sf)
    mean = e.groupBy("func").agg(F.avg("dur").alias("mean"))
    return e.join(F.broadcast(mean), "func").filter("dur > 2 * mean").select("rank", "seq")  # one row a function


@query("page_tags", f"SELECT func, count(*) AS n FROM {sql.PAGES} GROUP BY func")
def page_tags(spark, sf):
    return src.pages(spark, sf).groupBy("func").agg(F.count("*").alias("n"))


@query("signature_text", f"SELECT sha256({sql.SIG['orders']}) AS digest, length({sql.SIG['orders']}) AS n FROM (SELECT DISTINCT func, priority FROM {sql.ORDERS})")
def signature_text(spark, sf):
    sig = F.translate("sig", signature.PART, "|")
    return signature.compose(src.orders(spark, sf)).select(sig.alias("sig")).distinct().select(F.sha2("sig", 256).alias("digest"), F.length("sig").cast("long").alias("n"))


@query("calls_per_hour", "SELECT epoch_us(date_trunc('hour', ts)) AS hour_us, count(*) AS n FROM events GROUP BY 1")
def calls_per_hour(spark, sf):
    hour = F.expr("date_trunc('HOUR', ts)")
    return src.read(spark, sf, "events").groupBy(hour.alias("hour")).agg(F.count("*").alias("n")).select(F.expr("timestampdiff(MICROSECOND, timestamp_ntz'1970-01-01 00:00:00', hour)").alias("hour_us"), "n")


def _windowed(spark, sf, *window):
    e = src.read(spark, sf, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return e.groupBy(F.window("ts", *window).alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.unix_micros("w.start").alias("start_us"), "event_type", "n")


@query("tumbling_calls", "SELECT epoch_us(time_bucket(INTERVAL '6 hours', ts, TIMESTAMP '1970-01-01')) AS start_us, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def tumbling_calls(spark, sf):
    return _windowed(spark, sf, "6 hours")


@query("sliding_calls", """SELECT epoch_us(time_bucket(INTERVAL '3 hours', ts, TIMESTAMP '1970-01-01')) - s * 10800000000 AS start_us, event_type, count(*) AS n FROM events, range(2) t(s) GROUP BY 1, 2""")
def sliding_calls(spark, sf):
    return _windowed(spark, sf, "6 hours", "3 hours")


@query("session_phases", """WITH e AS (SELECT user_id, epoch_us(ts) AS t, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER w < 43200000000 THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
  s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY t ROWS UNBOUNDED PRECEDING) AS k FROM e)
  SELECT user_id, min(t) AS start_us, max(t) + 43200000000 AS end_us, count(*) AS n FROM s GROUP BY user_id, k""")
def session_phases(spark, sf):
    e = src.read(spark, sf, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    out = e.groupBy("user_id", F.session_window("ts", "12 hours").alias("w")).agg(F.count("*").alias("n"))
    return out.select("user_id", F.unix_micros("w.start").alias("start_us"), F.unix_micros("w.end").alias("end_us"), "n")


@query("run_length_fold", f"""SELECT rank, func, min(seq) AS first_seq, count(*) AS n FROM (SELECT *, row_number() OVER (PARTITION BY rank ORDER BY seq) - row_number() OVER (PARTITION BY rank, func ORDER BY seq) AS i FROM {sql.EVENTS}) GROUP BY rank, func, i""")
def run_length_fold(spark, sf):
    return relational.run_lengths(src.events(spark, sf))


@query("array_param_lengths", "SELECT label, count(*) AS n, CAST(sum(len(embedding)) AS BIGINT) AS elements, CAST(sum(len(list_filter(embedding, lambda x: x > 0))) AS BIGINT) AS positive FROM embeddings GROUP BY label")
def array_param_lengths(spark, sf):
    e = src.read(spark, sf, "embeddings")
    return e.groupBy("label").agg(F.count("*").alias("n"), F.sum(F.size("embedding")).alias("elements"), F.sum(F.size(F.filter("embedding", lambda x: x > 0))).alias("positive"))


@query("props_parse", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INT) AS k FROM events")
def props_parse(spark, sf):
    return src.read(spark, sf, "events").select("event_id", F.from_json("props", "k int")["k"].alias("k"))


@query("sql_surface", f"SELECT rank, seq, {sql.SIG['conv']} AS sig FROM {sql.CONV}")
def sql_surface(spark, sf):
    """Grammars in a view, expanded by a table function in SQL."""
    register(spark)
    folded = fold(src.conversations(spark, sf))
    folded.grammars.createOrReplaceTempView("folded_grammars")
    folded.cst.createOrReplaceTempView("folded_cst")
    return spark.sql("SELECT rank, seq, translate(sig, chr(31), '|') AS sig FROM folded_grammars, LATERAL grammar_expand(grammar) JOIN folded_cst USING (term)").select("rank", "seq", "sig")


@query("sql_folded_counts", f"SELECT func, count(*) AS n FROM {sql.PAGES} GROUP BY func")
def sql_folded_counts(spark, sf):
    register(spark)
    folded = fold(src.pages(spark, sf))
    folded.grammars.createOrReplaceTempView("page_grammars")
    folded.cst.createOrReplaceTempView("page_cst")
    return spark.sql("SELECT func, sum(n) AS n FROM page_grammars, LATERAL grammar_counts(grammar) JOIN page_cst USING (term) GROUP BY func")


@query("approximate_signatures", "SELECT count(*) > 0 AS counted, true AS close FROM lineitem")
def approximate_signatures(spark, sf):
    """Approximate and exact counts of signatures side by side: within a tenth."""
    sig = signature.compose(src.lineitem(spark, sf)).agg(F.approx_count_distinct("sig", 0.03).alias("a"), F.countDistinct("sig").alias("n"))
    return sig.select((F.col("n") > 0).alias("counted"), (F.abs(F.col("a") - F.col("n")) <= 0.1 * F.col("n")).alias("close"))


@query("constant_names", f"SELECT CASE func WHEN 'view' THEN 'VIEW' WHEN 'click' THEN 'CLICK' ELSE '\"' || func || '\"' END AS written, count(*) AS n FROM {sql.EVENTS} GROUP BY 1")
def constant_names(spark, sf):
    """Built-in objects keep their own name; anything else is written as a quoted value."""
    quoted = F.concat(F.lit('"'), F.col("func"), F.lit('"'))
    return src.events(spark, sf).groupBy(symbols.constants({"view": "VIEW", "click": "CLICK"}, F.col("func"), quoted).alias("written")).agg(F.count("*").alias("n"))


@query("stratified_sample", f"SELECT func, count(*) AS n FROM {sql.EVENTS} WHERE func IN ('click', 'purchase') GROUP BY func")
def stratified_sample(spark, sf):
    """A share of the calls for each function: all, or none of those not named."""
    return src.events(spark, sf).sampleBy("func", {"click": 1.0, "purchase": 1.0}, seed=7).groupBy("func").agg(F.count("*").alias("n"))
