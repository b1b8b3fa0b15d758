"""Generated programs and their replay."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions.storage import cut
from ..operators import catalogue, merge, signature, skeleton
from ..plans import workloads as w
from ..plans.fold import fold
from ..sources import adapters as src
from . import sql
from .registry import query
from .workloads import REL


@query("decoded_cst")
def decoded_cst(spark, sf):
    folded = fold(REL(w.mesh2d(w.processes(spark, sf, "nation"), 5, 5)))
    known = skeleton.decode_cst(folded.cst, catalogue.load(spark))
    return known.select("term", "func", "family", "completion", F.size("params").alias("n_params"))


@query("rule_index_lengths", f"""SELECT user_id AS rank, count(*) AS calls FROM events GROUP BY user_id""")
def rule_index_lengths(spark, sf):
    """Calls of each process from the rule index: the length of its grammar's first rule."""
    folded = fold(src.events(spark, sf))
    unique = folded.unique()
    lengths = skeleton.expanded_lengths(skeleton.rule_index(unique)).filter("rule = 0").select("gid", F.col("length").alias("calls"))
    return merge.owners(folded.grammars, unique).select("gid", F.explode("ranks").alias("rank")).join(lengths, "gid").select("rank", "calls")


def _lines(name):
    def run(spark, sf):
        folded = fold(src.TRACES[name](spark, sf))
        unique = folded.unique()
        lines = skeleton.generate(unique, folded.cst)
        return lines.unionByName(skeleton.main_lines(merge.rank_map(folded.grammars, unique)))

    return run


query("skeleton_lines")(_lines("conv"))


@query("skeleton_lines_c")
def skeleton_lines_c(spark, sf):
    folded = fold(REL(w.mesh2d(w.processes(spark, sf, "nation"), 5, 5)))
    unique = folded.unique()
    return skeleton.generate(unique, folded.cst, "c").unionByName(skeleton.main_lines(merge.rank_map(folded.grammars, unique), "c"))


@query("naive_lines", f"SELECT rank, count(*) AS lines FROM {sql.CONV} GROUP BY rank")
def naive_lines(spark, sf):
    return skeleton.naive(src.conversations(spark, sf)).groupBy("rank").agg(F.count("*").alias("lines"))


@query("skeleton_size")
def skeleton_size(spark, sf):
    """Lines of generated programs against symbols of the grammars behind them, and calls of the trace."""
    from ..operators import grammar

    out = None
    for name in ("conv", "pages", "orders"):
        folded = fold(src.TRACES[name](spark, sf))
        unique = folded.unique()
        lines = skeleton.generate(unique, folded.cst).agg(F.count("*").alias("lines"))
        size = grammar.stats(unique.select(F.col("gid").alias("rank"), "grammar", "n_calls", F.lit(0).cast("long").alias("peak"))).agg(F.sum("symbols").alias("symbols"))
        row = lines.crossJoin(size).crossJoin(folded.grammars.agg(F.sum("n_calls").alias("calls")))  # one row each
        row = row.select(F.lit(name).alias("trace"), "*")
        out = row if out is None else out.unionByName(row)
    return out


@query("variable_scope")
def variable_scope(spark, sf):
    return skeleton.variable_scope(fold(src.conversations(spark, sf)).unique())


def _replay(name):
    def run(spark, sf):
        folded = fold(src.TRACES[name](spark, sf))
        unique = folded.unique()
        return skeleton.replay(folded.grammars, unique, folded.cst).withColumn("sig", F.translate("sig", signature.PART, "|"))

    return run


query("replay_roundtrip", f"SELECT rank, seq, {sql.SIG['conv']} AS sig FROM {sql.CONV}")(_replay("conv"))
query("replay_roundtrip_orders", f"SELECT rank, seq, {sql.SIG['orders']} AS sig FROM {sql.ORDERS}")(_replay("orders"))


@query("replay_suite", "SELECT 0 AS differing, 11 AS programs")
def replay_suite(spark, sf):
    """One small trace for each family of functions, folded, generated, replayed and compared."""
    n25 = w.processes(spark, sf, "nation")
    cases = [
        w.mesh2d(n25, 5, 5, 3), w.mesh2d(n25, 5, 5, 3, wrap=True), w.mesh2d(n25, 5, 5, 3, blocking=True), w.micro(n25, "latency", 5), w.micro(n25, "bandwidth", 9),
        w.micro(n25, "collective", 4), w.collectives(n25, 6), w.sweep(n25, 5, 5, 3), w.transpose(n25, 5, 3), w.tree(n25, 25, 2), w.multilevel(n25, 25, 2),
    ]
    calls = None
    for k, case in enumerate(cases):
        case = case.withColumn("rank", F.col("rank") + 1000 * k)
        calls = case if calls is None else calls.unionByName(case)
    calls = cut(calls)
    folded = fold(calls)
    made = skeleton.replay(folded.grammars, folded.unique(), folded.cst)
    there = signature.compose(calls).select("rank", "seq", "sig")
    return made.exceptAll(there).unionByName(there.exceptAll(made)).agg(F.count("*").cast("int").alias("differing")).withColumn("programs", F.lit(len(cases)))


_ND = f"""WITH e AS (SELECT rank, seq, func, count(*) FILTER (func = 'view') OVER (PARTITION BY rank ORDER BY seq ROWS UNBOUNDED PRECEDING) AS tk FROM {sql.EVENTS}),
  b AS (SELECT rank, tk, min(seq) AS seq, coalesce(string_agg(CASE WHEN func <> 'view' THEN func END, ',' ORDER BY seq), '') AS between_ FROM e WHERE tk > 0 GROUP BY rank, tk),
  c AS (SELECT *, tk - row_number() OVER (PARTITION BY rank, between_ ORDER BY tk) AS isl, max(tk) OVER (PARTITION BY rank) AS m FROM b),
  d AS (SELECT * EXCLUDE (isl), tk - row_number() OVER (PARTITION BY rank, between_ ORDER BY tk) AS isl FROM b, (SELECT rank AS r2, max(tk) AS m FROM b GROUP BY rank) WHERE rank = r2 AND tk < m)
  SELECT rank, between_ AS between, min(seq) AS first_seq, max(seq) AS last_seq, count(*) AS n_tests FROM d GROUP BY rank, between_, isl HAVING count(*) > 1"""


@query("nd_loops", _ND.replace("AS between,", 'AS "between",').replace("* EXCLUDE (isl), tk", "*, tk"))
def nd_loops(spark, sf):
    return skeleton.nd_loops(src.events(spark, sf), ("view",))


@query("buffer_placement", f"""WITH u AS (SELECT rank * 100 + CAST(k AS INT) AS seg, min(rank * 1000 + seq) AS first_use FROM {sql.EVENTS} WHERE func = 'click' GROUP BY 1),
  f AS (SELECT rank * 100 + CAST(k AS INT) AS seg, min(rank * 1000 + seq) AS freed_at FROM {sql.EVENTS} WHERE func = 'error' GROUP BY 1)
  SELECT count(*) AS buffers, count(freed_at) AS frees, (SELECT count(*) FROM f) AS all_frees FROM u LEFT JOIN f USING (seg)""")
def buffer_placement(spark, sf):
    """Buffers that calls use, their frees, and the frees there are."""
    e = src.events(spark, sf).select((F.col("rank") * 100 + F.col("params")[0]["val"].cast("int")).alias("seg"), "func", (F.col("rank") * 1000 + F.col("seq")).alias("seq"))
    frees = e.filter("func = 'error'").groupBy("seg").agg(F.min("seq").alias("seq"))
    placed = skeleton.place_buffers(e.filter("func = 'click'"), frees).agg(F.count("*").alias("buffers"), F.count("freed_at").alias("frees"))
    return placed.crossJoin(frees.agg(F.count("*").alias("all_frees")))  # one row each


@query("sql_skeleton_run", f"SELECT rank, seq, func FROM {sql.CONV}")
def sql_skeleton_run(spark, sf):
    """Generated programs run by a table function, once for each different grammar, for all its processes."""
    from ..functions.udtf import register

    register(spark)
    folded = fold(src.conversations(spark, sf))
    unique = folded.unique()
    skeleton.program_text(skeleton.generate(unique, folded.cst)).createOrReplaceTempView("programs")
    merge.owners(folded.grammars, unique).select("gid", F.explode("ranks").alias("rank")).createOrReplaceTempView("program_owners")
    return spark.sql("WITH ran AS (SELECT gid, seq, func FROM programs, LATERAL skeleton_run(text, gid)) SELECT rank, seq, func FROM ran JOIN program_owners USING (gid)")
