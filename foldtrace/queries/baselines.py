"""Baselines and sizes."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions.storage import cut
from ..operators import baselines, grammar, measures, signature
from ..plans import workloads as w
from ..plans.fold import fold
from ..sources import adapters as src
from . import sql
from .registry import query
from .workloads import REL


@query("raw_bytes", f"SELECT count(*) AS n_calls, CAST(sum(16 + strlen(func) + strlen(CAST(peer AS VARCHAR)) + strlen(CAST(tag AS VARCHAR)) + strlen(CAST(size AS VARCHAR))) AS BIGINT) AS bytes FROM {sql.LINEITEM}")
def raw_bytes(spark, sf):
    return baselines.raw(src.lineitem(spark, sf))


@query("profile_baseline", f"SELECT func, count(*) AS n_calls, min(dur) AS dur_min, max(dur) AS dur_max, round(avg(dur), 4) AS dur_avg, round(stddev_pop(dur), 4) AS dur_std FROM {sql.EVENTS} GROUP BY func")
def profile_baseline(spark, sf):
    p = baselines.profile(src.events(spark, sf))
    return p.withColumns({c: F.round(c, 4) for c in ("dur_avg", "dur_std")})


def _projected(tool, tags=False):
    def run(spark, sf):
        calls = baselines.project(src.lineitem(spark, sf), tool, ("AF", "RF", "NO"), tags)
        return signature.merge_hash(signature.compose(calls)).agg(F.count("*").alias("n_signatures"))

    return run


query("profile_p_signatures", f"SELECT count(DISTINCT (func, peer, tag, size)) AS n_signatures FROM {sql.LINEITEM} WHERE func IN ('AF', 'RF', 'NO')")(_projected("P"))
query("profile_q_signatures", f"SELECT count(DISTINCT (func, peer, size)) AS n_signatures FROM {sql.LINEITEM} WHERE func IN ('AF', 'RF', 'NO')")(_projected("Q"))
query("profile_q_signatures_tags", f"SELECT count(DISTINCT (func, peer, tag, size)) AS n_signatures FROM {sql.LINEITEM} WHERE func IN ('AF', 'RF', 'NO')")(_projected("Q", True))


@query("loopfold_roundtrip", f"SELECT rank, seq, {sql.SIG['pages']} AS sig FROM {sql.PAGES}")
def loopfold_roundtrip(spark, sf):
    encoded = signature.compose(src.pages(spark, sf))
    cst = cut(signature.merge_hash(encoded))
    back = grammar.expand(baselines.loop_fold(signature.symbolise(encoded, cst)))
    return back.join(cst, "term").select("rank", "seq", F.translate("sig", signature.PART, "|").alias("sig"))


@query("per_rank_cst_rows", f"SELECT count(*) AS rows, CAST(sum(n) AS BIGINT) AS n_calls FROM (SELECT rank, func, k, count(*) AS n FROM {sql.EVENTS} GROUP BY ALL)")
def per_rank_cst_rows(spark, sf):
    return baselines.per_rank(signature.local_cst(signature.compose(src.events(spark, sf))))


@query("cst_bytes", f"""WITH c AS (SELECT {sql.SIG['orders']} AS sig, count(*) AS n, min(rank) AS r, arg_min(seq, rank * 1000000 + seq) AS s FROM {sql.ORDERS} GROUP BY 1),
  t AS (SELECT sig, n, row_number() OVER (ORDER BY r, s) - 1 AS term FROM c)
  SELECT count(*) AS rows, CAST(sum(strlen(sig) + greatest(1, ceil(length(ltrim(bin(term), '0')) / 7.0)) + greatest(1, ceil(length(ltrim(bin(n), '0')) / 7.0))) AS BIGINT) AS bytes FROM t""")
def cst_bytes(spark, sf):
    return measures.cst_bytes(signature.merge_hash(signature.compose(src.orders(spark, sf))))


@query("trace_bytes")
def trace_bytes(spark, sf):
    """Signature table and grammars of each trace, in our own encoding, beside the uncompressed trace."""
    out = None
    for name in ("conv", "pages", "orders", "lineitem"):
        calls = src.TRACES[name](spark, sf)
        folded = fold(calls)
        rows = measures.trace_bytes(folded.cst, folded.unique()).unionByName(baselines.raw(calls).select(F.lit("raw").alias("part"), F.col("n_calls").alias("rows"), "bytes"))
        rows = rows.select(F.lit(name).alias("trace"), "*")
        out = rows if out is None else out.unionByName(rows)
    return out


@query("exponents_against_plain")
def exponents_against_plain(spark, sf):
    """Symbols and rules of a mesh's grammars with and without exponents, over iterations."""
    out = None
    for iters in (10, 100, 1000):
        for runs in (True, False):
            folded = fold(REL(w.mesh2d(w.processes(spark, sf, "nation"), 5, 5, iters)), runs)
            row = grammar.stats(folded.grammars).agg(F.sum("rules").alias("rules"), F.sum("symbols").alias("symbols"))
            row = row.select(F.lit(iters).alias("iterations"), F.lit(runs).alias("exponents"), "*")
            out = row if out is None else out.unionByName(row)
    return out
