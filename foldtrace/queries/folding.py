"""Signatures, grammars, their merge and what is answered on the folded form."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from ..functions.storage import cut
from ..operators import analysis, grammar, merge, signature
from ..plans.fold import calls_of, fold
from ..sources import adapters as src
from ..sources import store
from . import sql
from .registry import query

def _sig():
    return F.translate("sig", signature.PART, "|").alias("sig")


def _calls(spark, sf, name):
    return src.TRACES[name](spark, sf)


def _shown(symbols, cst):
    return symbols.join(cst, "term").select("rank", "seq", _sig())


@query("signatures", f"SELECT {sql.SIG['events']} AS sig, count(*) AS n_calls FROM {sql.EVENTS} GROUP BY 1")
def signatures(spark, sf):
    return signature.compose(_calls(spark, sf, "events")).groupBy("sig").agg(F.count("*").alias("n_calls")).select(_sig(), "n_calls")


@query(
    "local_cst",
    f"""SELECT rank, row_number() OVER (PARTITION BY rank ORDER BY first_seq) - 1 AS term, sig, n_calls, first_seq FROM (
    SELECT rank, {sql.SIG['events']} AS sig, count(*) AS n_calls, min(seq) AS first_seq FROM {sql.EVENTS} GROUP BY 1, 2)""",
)
def local_cst(spark, sf):
    return signature.local_cst(signature.compose(_calls(spark, sf, "events"))).select("rank", "term", _sig(), "n_calls", "first_seq")


_MERGED = """SELECT row_number() OVER (ORDER BY r, s) - 1 AS term, sig, n_calls, dur_mean FROM (
  SELECT sig, count(*) AS n_calls, min(rank) AS r, arg_min(seq, rank * 1000000 + seq) AS s, round(CAST(avg(CAST(dur AS DECIMAL(38, 6))) AS DOUBLE), 4) AS dur_mean FROM (
  SELECT {sig} AS sig, rank, seq, dur FROM {trace}) GROUP BY sig)"""


@query("merged_cst", _MERGED.format(sig=sql.SIG["orders"], trace=sql.ORDERS))
def merged_cst(spark, sf):
    return signature.merge_hash(signature.compose(_calls(spark, sf, "orders"))).select("term", _sig(), "n_calls", F.round("dur_mean", 4).alias("dur_mean"))


@query("merged_cst_pairwise", _MERGED.format(sig=sql.SIG["orders"], trace=sql.ORDERS))
def merged_cst_pairwise(spark, sf):
    return signature.merge_pairwise(signature.compose(_calls(spark, sf, "orders"))).select("term", _sig(), "n_calls", F.round("dur_mean", 4).alias("dur_mean"))


@query(
    "terminal_strings",
    f"""WITH t AS {sql.ORDERS}, s AS (SELECT *, {sql.SIG['orders']} AS sig FROM t),
    c AS (SELECT sig, row_number() OVER (ORDER BY min(rank), arg_min(seq, rank * 1000000 + seq)) - 1 AS term FROM s GROUP BY sig)
    SELECT rank, seq, term FROM s JOIN c USING (sig)""",
)
def terminal_strings(spark, sf):
    encoded = signature.compose(_calls(spark, sf, "orders"))
    return signature.symbolise(encoded, signature.merge_hash(encoded))


def _roundtrip(name, runs=True):
    def run(spark, sf):
        folded = fold(_calls(spark, sf, name), runs)
        return _shown(folded.symbols(), folded.cst)

    return run


for _name in ("events", "lineitem", "orders", "conv", "pages", "docs"):
    query(f"grammar_roundtrip_{_name}", f"SELECT rank, seq, {sql.SIG[_name]} AS sig FROM {sql.TRACES[_name]}")(_roundtrip(_name))
query("grammar_plain_roundtrip", f"SELECT rank, seq, {sql.SIG['conv']} AS sig FROM {sql.CONV}")(_roundtrip("conv", runs=False))


@query("grammar_slice", f"SELECT rank, seq, {sql.SIG['lineitem']} AS sig FROM {sql.LINEITEM} WHERE seq BETWEEN 100 AND 119")
def grammar_slice(spark, sf):
    folded = fold(_calls(spark, sf, "lineitem"))
    return _shown(grammar.window(folded.grammars, 100, 120), folded.cst)


@query("grammar_stats")
def grammar_stats(spark, sf):
    return grammar.stats(fold(_calls(spark, sf, "pages")).grammars)


@query("grammar_violations", "SELECT 'conv' AS trace, 0 AS violations UNION ALL SELECT 'orders', 0 UNION ALL SELECT 'pages', 0")
def grammar_violations(spark, sf):
    out = None
    for name in ("conv", "orders", "pages"):
        found = grammar.check(grammar.rules_of(fold(_calls(spark, sf, name)).grammars)).agg(F.count("*").cast("int").alias("violations"))
        found = found.select(F.lit(name).alias("trace"), "violations")
        out = found if out is None else out.unionByName(found)
    return out


@query("relabelled_roundtrip", f"SELECT rank, seq, {sql.SIG['orders']} AS sig FROM {sql.ORDERS}")
def relabelled_roundtrip(spark, sf):
    """Per-process tables and grammars first, merged and relabelled afterwards."""
    encoded = signature.compose(_calls(spark, sf, "orders"))
    local, cst = cut(signature.local_cst(encoded)), cut(signature.merge_hash(encoded))
    grammars = grammar.induce(signature.symbolise(encoded, local))
    return _shown(grammar.expand(merge.relabel(grammars, signature.to_local(cst, local))), cst)


def _distinct_sequences(trace: str, sig: str) -> str:
    return f"SELECT count(DISTINCT s) AS unique_grammars, count(*) AS ranks FROM (SELECT rank, string_agg({sig}, chr(30) ORDER BY seq) AS s FROM {trace} GROUP BY rank)"


def _unique(name):
    def run(spark, sf):
        grammars = fold(_calls(spark, sf, name)).grammars
        return grammars.agg(F.countDistinct("grammar").alias("unique_grammars"), F.count("*").alias("ranks"))

    return run


for _name in ("conv", "pages", "docs", "events"):
    query(f"unique_grammar_count_{_name}", _distinct_sequences(sql.TRACES[_name], sql.SIG[_name]))(_unique(_name))

_ONE_STRING = f"SELECT row_number() OVER (ORDER BY rank, seq) - 1 AS seq, {sql.SIG['conv']} AS sig FROM {sql.CONV}"


def _merged(check):
    def run(spark, sf):
        folded = fold(_calls(spark, sf, "conv"))
        one = merge.pairwise(folded.grammars, check)
        return _shown(grammar.expand(one), folded.cst).drop("rank")

    return run


query("merged_roundtrip", _ONE_STRING)(_merged(True))
query("merged_nocheck_roundtrip", _ONE_STRING)(_merged(False))


@query("merged_offsets_roundtrip", _ONE_STRING)
def merged_offsets_roundtrip(spark, sf):
    folded = fold(_calls(spark, sf, "conv"))
    unique = folded.unique()
    rules = merge.offsets(unique, merge.rank_map(folded.grammars, unique))
    return _shown(grammar.expand(grammar.from_rules(rules.withColumn("scope", F.lit("0")))), folded.cst).drop("rank")


@query("final_pass_roundtrip", f"SELECT rank, seq, {sql.SIG['pages']} AS sig FROM {sql.PAGES}")
def final_pass_roundtrip(spark, sf):
    folded = fold(_calls(spark, sf, "pages"))
    unique = folded.unique()
    again = merge.parts(merge.final_pass(unique, buckets=4))
    return _shown(merge.decode(again, merge.owners(folded.grammars, unique)), folded.cst)


@query("final_pass_sizes")
def final_pass_sizes(spark, sf):
    """Bytes before and after the last pass, serial and in buckets."""
    unique = fold(_calls(spark, sf, "pages")).unique()
    out = None
    for buckets in (1, 4, 16):
        row = merge.final_pass(unique, buckets=buckets).agg(F.sum("bytes_before").alias("bytes_before"), F.sum(F.length("grammar")).alias("bytes_after"))
        row = row.select(F.lit(buckets).alias("buckets"), "*")
        out = row if out is None else out.unionByName(row)
    return out


@query("extract_rank", f"SELECT rank, seq, {sql.SIG['conv']} AS sig FROM {sql.CONV} WHERE rank IN (3, 7)")
def extract_rank(spark, sf):
    folded = fold(_calls(spark, sf, "conv"))
    unique = folded.unique()
    return _shown(merge.decode(unique, merge.owners(folded.grammars, unique), [3, 7]), folded.cst)


@query("decode_calls", f"SELECT rank, seq, func, CAST(peer AS VARCHAR) AS peer, CAST(tag AS VARCHAR) AS tag, CAST(size AS VARCHAR) AS size FROM {sql.LINEITEM}")
def decode_calls(spark, sf):
    folded = fold(_calls(spark, sf, "lineitem"))
    value = lambda k: F.element_at("params", k)["val"]
    return calls_of(folded.symbols(), folded.cst).select("rank", "seq", "func", value(1).alias("peer"), value(2).alias("tag"), value(3).alias("size"))


@query("chunked_roundtrip", f"SELECT rank, seq, {sql.SIG['lineitem']} AS sig FROM {sql.LINEITEM}")
def chunked_roundtrip(spark, sf):
    encoded = signature.compose(_calls(spark, sf, "lineitem"))
    cst = cut(signature.merge_hash(encoded))
    return _shown(grammar.expand(grammar.induce_chunked(signature.symbolise(encoded, cst), 64)), cst)


@query("udaf_fold_roundtrip", f"SELECT rank, seq, {sql.SIG['conv']} AS sig FROM {sql.CONV}")
def udaf_fold_roundtrip(spark, sf):
    encoded = signature.compose(_calls(spark, sf, "conv"))
    cst = cut(signature.merge_hash(encoded))
    folded = signature.symbolise(encoded, cst).groupBy("rank").agg(grammar.fold_sequence()(F.col("seq"), F.col("term")).alias("grammar"))
    return _shown(grammar.expand(folded), cst)


@query("folded_call_counts", f"SELECT func, count(*) AS n_calls FROM {sql.EVENTS} GROUP BY func")
def folded_call_counts(spark, sf):
    folded = fold(_calls(spark, sf, "events"))
    return analysis.counts(folded.grammars, folded.cst)


@query("folded_call_counts_shared", f"SELECT func, count(*) AS n_calls FROM {sql.PAGES} GROUP BY func")
def folded_call_counts_shared(spark, sf):
    folded = fold(_calls(spark, sf, "pages"))
    unique = folded.unique()
    return analysis.counts_shared(unique, merge.owners(folded.grammars, unique), folded.cst)


@query("unique_by_func", f"SELECT func, count(DISTINCT k) AS n_signatures, count(*) AS n_calls FROM {sql.EVENTS} GROUP BY func")
def unique_by_func(spark, sf):
    return analysis.unique_by_func(signature.merge_hash(signature.compose(_calls(spark, sf, "events"))))


@query("roundtrip_diff_count", "SELECT 0 AS differing")
def roundtrip_diff_count(spark, sf):
    """Rows in one of trace and decoded trace only, both ways."""
    folded = fold(_calls(spark, sf, "orders"))
    back = _shown(folded.symbols(), folded.cst)
    there = signature.compose(_calls(spark, sf, "orders")).select("rank", "seq", _sig())
    return back.exceptAll(there).unionByName(there.exceptAll(back)).agg(F.count("*").cast("int").alias("differing"))


@query("rank_ranges", f"""WITH q AS (SELECT rank, string_agg(func, chr(30) ORDER BY seq) AS s FROM {sql.CONV} GROUP BY rank),
  n AS (SELECT *, row_number() OVER (ORDER BY rank) AS i, row_number() OVER (PARTITION BY s ORDER BY rank) AS j FROM q)
  SELECT min(rank) AS rank_lo, max(rank) AS rank_hi, count(*) AS n FROM n GROUP BY s, i - j""")
def rank_ranges(spark, sf):
    folded = fold(_calls(spark, sf, "conv"))
    return merge.rank_map(folded.grammars, folded.unique()).select("rank_lo", "rank_hi", "n")


@query("store_roundtrip", f"SELECT rank, seq, {sql.SIG['conv']} AS sig FROM {sql.CONV}")
def store_roundtrip(spark, sf):
    """Written to shared storage as tables and read back. The folder lies beside the checkpoints."""
    folded = fold(_calls(spark, sf, "conv"))
    path = f"{spark.sparkContext._jsc.sc().getCheckpointDir().get()}/trace-{uuid.uuid4().hex}"
    store.write(folded, path)
    return store.decoded(spark, path).select("rank", "seq", _sig())
