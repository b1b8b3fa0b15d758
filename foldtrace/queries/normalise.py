"""Capture, catalogue and symbolic parameters."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators import analysis, capture, catalogue, signature, symbols
from ..sources import adapters as src
from . import sql
from .registry import query


@query("calls_events", f"SELECT rank, seq, CAST(CAST(k AS INT) % 4 AS VARCHAR) AS tid_raw, func, k, t AS t_start_us, dur FROM {sql.EVENTS}")
def calls_events(spark, sf):
    return src.events(spark, sf).select("rank", "seq", "tid_raw", "func", F.col("params")[0]["val"].alias("k"), "t_start_us", "dur")


@query("calls_lineitem", f"SELECT rank, seq, func, CAST(peer AS VARCHAR) AS peer, CAST(tag AS VARCHAR) AS tag, t AS t_start_us FROM {sql.LINEITEM}")
def calls_lineitem(spark, sf):
    return src.lineitem(spark, sf).select("rank", "seq", "func", F.col("params")[0]["val"].alias("peer"), F.col("params")[1]["val"].alias("tag"), "t_start_us")


_RULE = "CASE l_linenumber % 4 WHEN 0 THEN '3' WHEN 1 THEN 'arg count' WHEN 2 THEN 'last index' ELSE 'group' END"


@query(
    "catalogue_array_len",
    f"""SELECT {_RULE} AS rule, count(*) AS n, CAST(sum(CASE l_linenumber % 4 WHEN 0 THEN 3 WHEN 1 THEN CAST(l_quantity AS BIGINT) WHEN 2 THEN l_partkey % 7 ELSE 100 END) AS BIGINT) AS elements
    FROM lineitem GROUP BY 1""",
)
def catalogue_array_len(spark, sf):
    df = src.read(spark, sf, "lineitem").withColumn("rule", F.expr(_RULE))
    args = F.create_map(F.lit("count"), F.col("l_quantity").cast("bigint"))
    arrays = F.create_map(F.lit("index"), F.array(F.col("l_linenumber").cast("bigint"), F.col("l_partkey") % 7))
    n = catalogue.array_len(F.col("rule"), args, arrays, F.lit(100).cast("bigint"))
    return df.groupBy("rule").agg(F.count("*").alias("n"), F.sum(n).alias("elements"))


def _caps(spark):
    return spark.createDataFrame([("view",), ("click",), ("purchase",)], "func string")


@query("supported_calls", f"SELECT rank, seq, func FROM {sql.EVENTS} WHERE func IN ('view', 'click', 'purchase')")
def supported_calls(spark, sf):
    return catalogue.supported(src.events(spark, sf), _caps(spark)).select("rank", "seq", "func")


@query("unsupported_calls", f"SELECT rank, seq, func FROM {sql.EVENTS} WHERE func NOT IN ('view', 'click', 'purchase')")
def unsupported_calls(spark, sf):
    return catalogue.supported(src.events(spark, sf), _caps(spark), invert=True).select("rank", "seq", "func")


@query(
    "coverage_profiles",
    """WITH t AS (SELECT * FROM (VALUES ('full', 446, true, true, true, true, true), ('P', 56, true, false, false, false, false), ('Q', 125, true, true, true, true, false))
    AS t(tool, known, status, requests, intergroups, type_layout, pointers))
    SELECT tool, count(DISTINCT p_partkey % 446) AS functions, bool_or(status AND p_size % 5 = 0) AS status, bool_or(requests AND p_size % 5 = 1) AS requests,
      bool_or(intergroups AND p_size % 5 = 2) AS intergroups, bool_or(type_layout AND p_size % 5 = 3) AS type_layout, bool_or(pointers AND p_size % 5 = 4) AS pointers
    FROM part JOIN t ON p_partkey % 446 < known GROUP BY tool""",
)
def coverage_profiles(spark, sf):
    """Parts as calls of 446 functions with a parameter of some kind: what each tool keeps of them."""
    kind = F.element_at(F.array(*map(F.lit, catalogue.KINDS)), (F.col("p_size") % 5 + 1).cast("int"))
    return catalogue.coverage(src.read(spark, sf, "part").select((F.col("p_partkey") % 446).alias("number"), kind.alias("kind")))


@query("params_by_direction", f"SELECT rank, seq, 'k=' || k AS inputs, 'dur=' || floor(dur) AS outputs FROM {sql.EVENTS}")
def params_by_direction(spark, sf):
    spec = src.Spec(**{**src.EVENTS.__dict__, "params": (*src.EVENTS.params, ("dur", "status", "out", "cast(floor(value) as bigint)"))})
    calls = capture.split_dir(src.as_calls(src.read(spark, sf, "events"), spec))
    shown = lambda c: F.array_join(F.transform(c, lambda p: F.concat(p["name"], F.lit("="), p["val"])), ",")
    return calls.select("rank", "seq", shown(F.col("inputs")).alias("inputs"), F.regexp_replace(shown(F.col("outputs")), "$", ".0").alias("outputs"))


@query(
    "partial_trace",
    f"""SELECT rank, seq, func FROM (SELECT *, last_value(CASE func WHEN 'signup' THEN true WHEN 'error' THEN false END IGNORE NULLS)
      OVER (PARTITION BY rank ORDER BY seq ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS lit FROM {sql.EVENTS}) WHERE lit AND func NOT IN ('signup', 'error')""",
)
def partial_trace(spark, sf):
    return capture.between_marks(src.events(spark, sf), "signup", "error").select("rank", "seq", "func")


_THREADS = f"(SELECT *, CAST(k AS INT) % 4 AS tid_raw FROM {sql.EVENTS})"


@query("thread_symbols", f"""WITH e AS {_THREADS}, f AS (SELECT rank, tid_raw, dense_rank() OVER (PARTITION BY rank ORDER BY min(seq)) - 1 AS tid FROM e GROUP BY rank, tid_raw)
  SELECT rank, seq, tid FROM e JOIN f USING (rank, tid_raw)""")
def thread_symbols(spark, sf):
    return symbols.threads(src.events(spark, sf)).select("rank", "seq", "tid")


@query("thread_level_check", f"SELECT rank, count(DISTINCT tid_raw) AS n_threads, CASE WHEN count(DISTINCT tid_raw) <= 1 THEN 'single' ELSE 'serialized' END AS level FROM {_THREADS} GROUP BY rank")
def thread_level_check(spark, sf):
    return symbols.thread_levels(src.events(spark, sf))


@query("test_outcomes", f"SELECT rank, count(*) AS tests, count(*) FILTER (func = 'purchase') AS completed FROM {sql.EVENTS} WHERE func IN ('purchase', 'error') GROUP BY rank")
def test_outcomes(spark, sf):
    """Tests of completion with their flag, unsuccessful ones kept."""
    spec = src.Spec(**{**src.EVENTS.__dict__, "where": "event_type in ('purchase', 'error')", "params": (("flag", "status", "out", "event_type = 'purchase'"),)})
    found = capture.status(src.as_calls(src.read(spark, sf, "events"), spec))
    return found.groupBy("rank").agg(F.count("*").alias("tests"), F.count(F.when(F.col("val") == "true", 1)).alias("completed"))


# handles and requests -----------------------------------------------------------------------------

_LIVES = """(SELECT o_custkey % 64 AS rank, o_orderpriority AS otype, o_orderkey AS obj, epoch_us(o_orderdate) AS born, max(epoch_us(l_shipdate)) AS died
  FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY ALL HAVING max(epoch_us(l_shipdate)) > epoch_us(o_orderdate))"""


def _lives(spark, sf):
    ends = src.read(spark, sf, "lineitem").groupBy(F.col("l_orderkey").alias("o_orderkey")).agg(F.max(F.expr(src.MICROS.format("l_shipdate"))).alias("died"))
    made = src.read(spark, sf, "orders").select("o_orderkey", (F.col("o_custkey") % 64).alias("rank"), F.col("o_orderpriority").alias("otype"), F.expr(src.MICROS.format("o_orderdate")).alias("born"))
    return made.join(ends, "o_orderkey").filter("died > born").select("rank", "otype", F.col("o_orderkey").alias("obj"), "born", "died")


@query("handle_ids")
def handle_ids(spark, sf):
    return symbols.handles(_lives(spark, sf)).select("rank", "otype", "obj", "born", "died", "sym")


@query("handle_peak_live", f"""SELECT rank, otype, CAST(max(live) AS BIGINT) AS peak FROM (
  SELECT rank, otype, sum(d) OVER (PARTITION BY rank, otype ORDER BY t, d ROWS UNBOUNDED PRECEDING) AS live FROM (
    SELECT rank, otype, born AS t, 1 AS d FROM {_LIVES} UNION ALL SELECT rank, otype, died, -1 FROM {_LIVES})) GROUP BY rank, otype""")
def handle_peak_live(spark, sf):
    """With the smallest free id, the ids of a pool are as many as its largest number of live objects."""
    return symbols.handles(_lives(spark, sf)).groupBy("rank", "otype").agg((F.max("sym") + 1).alias("peak"))


def _requests(spark, sf):
    e = src.events(spark, sf).withColumn("sig", F.concat_ws("|", "func", F.col("params")[0]["val"]))
    starts = e.filter("func = 'click'").select("rank", F.lit(0).alias("req"), F.col("seq").alias("t"), "sig")
    ends = e.filter("func = 'purchase'").select("rank", "seq")
    after = F.min("seq")
    done = starts.join(ends, "rank").filter("seq > t").groupBy("rank", "t").agg(after.alias("died"))
    return starts.join(done, ["rank", "t"], "left").select("rank", "sig", F.col("t").alias("born"), "died", (F.col("rank") * 1_000_000 + F.col("t")).alias("obj"))


_REQS = f"(SELECT c.rank, 'click|' || c.k AS sig, c.seq AS born, (SELECT min(p.seq) FROM {sql.EVENTS} p WHERE p.rank = c.rank AND p.func = 'purchase' AND p.seq > c.seq) AS died FROM {sql.EVENTS} c WHERE c.func = 'click')"


def _peak_sql(keys):
    return f"""SELECT {keys}, CAST(max(live) AS BIGINT) AS ids FROM (
      SELECT {keys}, sum(d) OVER (PARTITION BY {keys} ORDER BY t, d ROWS UNBOUNDED PRECEDING) AS live FROM (
        SELECT {keys}, born AS t, 1 AS d FROM {_REQS} UNION ALL SELECT {keys}, died, -1 FROM {_REQS} WHERE died IS NOT NULL)) GROUP BY {keys}"""


@query("request_ids", _peak_sql("rank, sig"))
def request_ids(spark, sf):
    return symbols.requests(_requests(spark, sf)).groupBy("rank", "sig").agg((F.max("sym") + 1).alias("ids"))


@query("request_ids_shared", _peak_sql("rank"))
def request_ids_shared(spark, sf):
    return symbols.requests(_requests(spark, sf), "shared").groupBy("rank").agg((F.max("sym") + 1).alias("ids"))


@query("handle_links", f"""WITH e AS (SELECT *, CAST(k AS INT) % 10 AS addr FROM {sql.EVENTS})
  SELECT u.rank, u.addr, u.seq AS t, c.seq AS created FROM (SELECT * FROM e WHERE func = 'purchase') u ASOF LEFT JOIN (SELECT * FROM e WHERE func = 'click') c
  ON u.rank = c.rank AND u.addr = c.addr AND u.seq >= c.seq""")
def handle_links(spark, sf):
    e = src.events(spark, sf).select("rank", "func", F.lit("file").alias("otype"), (F.col("params")[0]["val"].cast("int") % 10).alias("addr"), F.col("seq").alias("t"))
    found = symbols.link_uses(e.filter("func = 'click'"), e.filter("func = 'purchase'"))
    return found.select("rank", "addr", "t", "created")


# groups -------------------------------------------------------------------------------------------


def _members(spark, sf):
    return src.read(spark, sf, "supplier").select(F.col("s_nationkey").cast("long").alias("nation"), F.col("s_suppkey").alias("rank"))


def _regions(spark, sf):
    return src.read(spark, sf, "nation").select(F.col("n_nationkey").cast("long").alias("nation"), F.col("n_regionkey").cast("long").alias("region"))


@query("group_ids_disjoint", "SELECT DISTINCT CAST(s_nationkey AS BIGINT) AS group_inst, CAST(0 AS BIGINT) AS sym FROM supplier")
def group_ids_disjoint(spark, sf):
    return symbols.groups(_members(spark, sf).select(F.col("nation").alias("group_inst"), F.lit(0).alias("created"), "rank"))


@query("group_ids", """SELECT DISTINCT CAST(s_nationkey AS BIGINT) AS group_inst, CAST(0 AS BIGINT) AS sym FROM supplier
  UNION ALL SELECT DISTINCT 100 + n_regionkey, 1 FROM supplier JOIN nation ON s_nationkey = n_nationkey UNION ALL SELECT 1000, 2""")
def group_ids(spark, sf):
    """Nations, then regions over them, then all: a chain of overlapping groups."""
    m = _members(spark, sf).join(_regions(spark, sf), "nation")
    rows = m.select(F.col("nation").alias("group_inst"), F.lit(0).alias("created"), "rank")
    rows = rows.unionByName(m.select((100 + F.col("region")).alias("group_inst"), F.lit(1).alias("created"), "rank"))
    return symbols.groups(rows.unionByName(m.select(F.lit(1000).cast("long").alias("group_inst"), F.lit(2).alias("created"), "rank")))


@query("intergroup_ids")
def intergroup_ids(spark, sf):
    """Pairs of nations of a region, both sides agreeing."""
    m, n = _members(spark, sf), _regions(spark, sf)
    pairs = n.toDF("n1", "region").join(n.toDF("n2", "region"), "region").filter("n1 < n2").select("n1", "n2", (F.col("n1") * 100 + F.col("n2")).alias("group_inst"))
    side = lambda c: pairs.join(m.withColumnRenamed("nation", c), c).select("group_inst", F.col("group_inst").alias("created"), "rank")
    return symbols.intergroups(side("n1"), side("n2"))


@query("deferred_group_ids", f"""WITH e AS (SELECT *, CAST(k AS INT) % 10 AS req FROM {sql.EVENTS}), c AS (SELECT * FROM e WHERE func IN ('click', 'purchase')),
  n AS (SELECT *, lead(func) OVER w AS f, lead(seq) OVER w AS s FROM c WINDOW w AS (PARTITION BY rank, req ORDER BY seq))
  SELECT rank, req, seq AS t_start, CASE WHEN f = 'purchase' THEN s END AS known_at FROM n WHERE func = 'click'""")
def deferred_group_ids(spark, sf):
    e = src.events(spark, sf).select("rank", "func", (F.col("params")[0]["val"].cast("int") % 10).alias("req"), F.col("seq").alias("t"))
    return symbols.deferred(e.filter("func = 'click'"), e.filter("func = 'purchase'"))


@query("deferred_group_uses", """WITH m AS (SELECT s_suppkey AS rank, CAST(s_nationkey AS BIGINT) AS group_inst, 0 AS sym FROM supplier
    UNION ALL SELECT s_suppkey, 100 + n_regionkey, 1 FROM supplier JOIN nation ON s_nationkey = n_nationkey),
  u AS (SELECT *, CASE WHEN rank % 5 <> 0 THEN rank % 7 + sym END AS known_at FROM m, (VALUES (0), (3), (8)) AS x(t))
  SELECT rank, group_inst, CAST(t AS BIGINT) AS t, CAST(known_at AS BIGINT) AS known_at, CASE WHEN known_at IS NOT NULL THEN CAST(sym AS BIGINT) END AS sym, t < known_at AS back_filled FROM u""")
def deferred_group_uses(spark, sf):
    """Nations and their regions as groups created without blocking; every fifth process never completes a request."""
    m = _members(spark, sf).join(_regions(spark, sf), "nation").select(F.col("rank").cast("long").alias("rank"), "nation", "region")
    rows = m.select(F.col("nation").alias("group_inst"), F.lit(0).alias("created"), "rank", F.lit(0).alias("req"))
    rows = rows.unionByName(m.select((100 + F.col("region")).alias("group_inst"), F.lit(1).alias("created"), "rank", F.lit(1).alias("req")))
    done = rows.filter("rank % 5 <> 0").select("rank", "req", (F.col("rank") % 7 + F.col("req")).alias("t"))
    uses = rows.select("rank", "group_inst", F.explode(F.array(*[F.lit(t).cast("long") for t in (0, 3, 8)])).alias("t"))
    return symbols.deferred_groups(rows, done.unionByName(done.withColumn("t", F.col("t") + 20)), uses)


# buffers ------------------------------------------------------------------------------------------

_SEGS = "(SELECT p_partkey AS seg, p_partkey % 2 AS device, sum(p_size) OVER (ORDER BY p_partkey) - p_size AS base, p_size AS len, p_partkey % 10 = 0 AS freed FROM part)"
_PTRS = "(SELECT (l_orderkey * 7 + l_linenumber) % (SELECT sum(p_size) FROM part) AS addr, l_orderkey * 8 + l_linenumber AS acc, l_suppkey AS rank FROM lineitem)"


def _segments(spark, sf):
    from ..functions.storage import cut

    part = src.read(spark, sf, "part").select("p_partkey", F.col("p_size").cast("long").alias("len"))
    # sizes before a part: of whole blocks of parts, then inside its block
    from pyspark.sql import Window

    part = part.withColumn("block", F.floor(F.col("p_partkey") / 1000))
    sums = part.groupBy("block").agg(F.sum("len").alias("s"))
    base = sums.select("block", F.coalesce(F.sum("s").over(Window.orderBy("block").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("b"))
    inner = Window.partitionBy("block").orderBy("p_partkey").rowsBetween(Window.unboundedPreceding, -1)
    out = part.join(F.broadcast(base), "block").withColumn("base", F.col("b") + F.coalesce(F.sum("len").over(inner), F.lit(0)))
    return cut(out.select(F.lit(0).alias("space"), F.col("p_partkey").alias("seg"), (F.col("p_partkey") % 2).alias("device"), "base", "len", (F.col("p_partkey") % 10 == 0).alias("freed")))


def _pointers(spark, sf, segments):
    total = segments.agg(F.sum("len").alias("n")).head()["n"]
    return src.read(spark, sf, "lineitem").select(F.lit(0).alias("space"), ((F.col("l_orderkey") * 7 + F.col("l_linenumber")) % total).alias("addr"), (F.col("l_orderkey") * 8 + F.col("l_linenumber")).alias("at"), F.col("l_suppkey").alias("rank"))


@query("buffer_segments", f"SELECT seg, device, count(*) AS n, CAST(sum(addr - base) AS BIGINT) AS disp FROM {_PTRS} p JOIN {_SEGS} s ON addr >= base AND addr < base + len AND NOT freed GROUP BY seg, device")
def buffer_segments(spark, sf):
    segs = _segments(spark, sf)
    found = symbols.buffers(_pointers(spark, sf, segs), segs.filter("not freed"), 64)
    return found.groupBy("seg", "device").agg(F.count("*").alias("n"), F.sum("disp").alias("disp"))


@query("stack_symbols", f"""SELECT CAST(addr AS BIGINT) AS addr, row_number() OVER (ORDER BY min(acc), addr) - 1 AS sym, 1 AS len FROM {_PTRS} p
  WHERE NOT EXISTS (SELECT 1 FROM {_SEGS} s WHERE addr >= base AND addr < base + len AND NOT freed) GROUP BY addr""")
def stack_symbols(spark, sf):
    segs = _segments(spark, sf)
    outside = symbols.buffers(_pointers(spark, sf, segs), segs.filter("not freed"), 64, how="left_anti")
    return symbols.stack_vars(outside).select("addr", "sym", "len")


@query("buffer_overlap_pairs", f"""WITH b AS (SELECT seg, addr - base AS disp, row_number() OVER () AS id FROM {_PTRS} p JOIN {_SEGS} s ON addr >= base AND addr < base + len AND NOT freed)
  SELECT x.seg, count(*) AS pairs FROM b x JOIN b y ON x.seg = y.seg AND x.id < y.id AND abs(x.disp - y.disp) < 4 GROUP BY x.seg""")
def buffer_overlap_pairs(spark, sf):
    segs = _segments(spark, sf)
    return symbols.overlap_counts(symbols.buffers(_pointers(spark, sf, segs), segs.filter("not freed"), 64), 4).filter("pairs > 0")


@query("segment_lifetimes", f"""SELECT rank, base, seq AS born_seq, died_seq, func AS born_by FROM (
  SELECT rank, CAST(k AS INT) % 10 AS base, seq, CASE func WHEN 'click' THEN 'alloc' WHEN 'view' THEN 'alloc_zero' WHEN 'purchase' THEN 'resize' ELSE 'free' END AS func,
    lead(seq) OVER (PARTITION BY rank, CAST(k AS INT) % 10 ORDER BY seq) AS died_seq FROM {sql.EVENTS}) WHERE func <> 'free'""")
def segment_lifetimes(spark, sf):
    kind = F.expr("case func when 'click' then 'alloc' when 'view' then 'alloc_zero' when 'purchase' then 'resize' else 'free' end")
    mem = src.events(spark, sf).select("rank", (F.col("params")[0]["val"].cast("int") % 10).alias("base"), "seq", kind.alias("func"))
    return symbols.lifetimes_of(mem)


@query("relevant_frees", f"SELECT DISTINCT seg FROM {_SEGS} s WHERE freed AND EXISTS (SELECT 1 FROM {_PTRS} p WHERE addr >= base AND addr < base + len)")
def relevant_frees(spark, sf):
    """Frees of segments that some call used a pointer into."""
    segs = _segments(spark, sf)
    used = symbols.buffers(_pointers(spark, sf, segs), segs, 64).select("seg").distinct()
    return segs.filter("freed").join(used, "seg", "left_semi").select("seg")


@query("alloc_counts", f"""SELECT device, count(*) AS all_allocs, count(*) FILTER (EXISTS (SELECT 1 FROM {_PTRS} p WHERE addr >= base AND addr < base + len AND rank % 16 = 3)) AS used FROM {_SEGS} s GROUP BY device""")
def alloc_counts(spark, sf):
    """Allocations there are and those that the calls of a few processes use."""
    segs = _segments(spark, sf)
    used = symbols.buffers(_pointers(spark, sf, segs).filter("rank % 16 = 3"), segs, 64).select("seg").distinct().withColumn("hit", F.lit(1))
    return segs.join(used, "seg", "left").groupBy("device").agg(F.count("*").alias("all_allocs"), F.count("hit").alias("used"))


@query("message_bytes", """WITH RECURSIVE t(id, bytes) AS (SELECT p_partkey, CAST(p_size AS BIGINT) * 8 FROM part WHERE p_partkey < 10
  UNION ALL SELECT p.p_partkey, CAST(p.p_size AS BIGINT) * t.bytes FROM part p JOIN t ON p.p_partkey // 10 = t.id AND p.p_partkey >= 10)
  SELECT l_suppkey AS rank, CAST(sum(CAST(l_quantity AS BIGINT) * bytes) AS BIGINT) AS bytes FROM lineitem JOIN t ON l_partkey = t.id GROUP BY 1""")
def message_bytes(spark, sf):
    """Counts times extents of nested types, the types rebuilt from their constructors."""
    part = src.read(spark, sf, "part")
    old = F.when(F.col("p_partkey") >= 10, F.floor(F.col("p_partkey") / 10))
    sizes = symbols.type_bytes(part.select(F.col("p_partkey").alias("id"), F.col("p_size").cast("long").alias("count"), old.alias("old"), F.lit(8).alias("unit")))
    calls = src.read(spark, sf, "lineitem").join(sizes, F.col("l_partkey") == F.col("id"))
    return calls.groupBy(F.col("l_suppkey").alias("rank")).agg(F.sum(F.col("l_quantity").cast("long") * F.col("bytes")).alias("bytes"))


# peers --------------------------------------------------------------------------------------------


@query("relative_peers", f"SELECT rank, seq, CAST(peer - rank AS VARCHAR) AS peer, CAST(tag AS VARCHAR) AS tag FROM {sql.LINEITEM}")
def relative_peers(spark, sf):
    calls = symbols.relative(src.lineitem(spark, sf))
    return calls.select("rank", "seq", F.col("params")[0]["val"].alias("peer"), F.col("params")[1]["val"].alias("tag"))


@query("adaptive_relative", f"SELECT func, 'peer' AS name, count(DISTINCT peer) AS n_absolute, count(DISTINCT peer - rank) AS n_relative, count(DISTINCT peer - rank) < count(DISTINCT peer) AS use_relative FROM {sql.LINEITEM} GROUP BY func")
def adaptive_relative(spark, sf):
    return symbols.relative_auto(src.lineitem(spark, sf))[1]


@query("unique_signatures_raw_ptr", f"SELECT count(DISTINCT addr) AS raw, count(DISTINCT (seg, disp)) AS symbolic FROM (SELECT addr, seg, addr - base AS disp FROM {_PTRS} p JOIN {_SEGS} s ON addr >= base AND addr < base + len)")
def unique_signatures_raw_ptr(spark, sf):
    """Pointers as they are against segment and displacement. Over one layout they are as many; the raw ones change with every run."""
    segs = _segments(spark, sf)
    return symbols.buffers(_pointers(spark, sf, segs), segs, 64).agg(F.countDistinct("addr").alias("raw"), F.countDistinct("seg", "disp").alias("symbolic"))


@query("request_match", f"""WITH e AS (SELECT *, CAST(k AS INT) % 10 AS req FROM {sql.EVENTS}), c AS (SELECT * FROM e WHERE func IN ('click', 'error')),
  n AS (SELECT *, lead(func) OVER w AS f, lead(seq) OVER w AS s FROM c WINDOW w AS (PARTITION BY rank, req ORDER BY seq))
  SELECT rank, req, seq AS t_start, CASE WHEN f = 'error' THEN s END AS t_end FROM n WHERE func = 'click'""")
def request_match(spark, sf):
    e = src.events(spark, sf).select("rank", "func", (F.col("params")[0]["val"].cast("int") % 10).alias("req"), F.col("seq").alias("t"))
    return analysis.match_requests(e.filter("func = 'click'"), e.filter("func = 'error'"))


def _p2p(spark, sf):
    seq = F.col("l_orderkey") * 8 + F.col("l_linenumber")
    calls = src.read(spark, sf, "lineitem").select(F.col("l_suppkey").alias("src"), (F.col("l_partkey") % 100).alias("dst"), F.col("l_linenumber").alias("tag"), "l_returnflag", seq.alias("seq"))
    return calls.filter("l_returnflag = 'A'").drop("l_returnflag"), calls.filter("l_returnflag = 'R'").drop("l_returnflag")


_P2P = """(SELECT src, dst, tag, row_number() OVER (PARTITION BY src, dst, tag ORDER BY seq) AS k, seq FROM (
  SELECT l_suppkey AS src, l_partkey % 100 AS dst, l_linenumber AS tag, l_orderkey * 8 + l_linenumber AS seq FROM lineitem WHERE l_returnflag = '{}'))"""


@query("p2p_match", f"SELECT src, dst, tag, k, a.seq AS send_seq, b.seq AS recv_seq FROM {_P2P.format('A')} a JOIN {_P2P.format('R')} b USING (src, dst, tag, k)")
def p2p_match(spark, sf):
    return analysis.match_p2p(*_p2p(spark, sf), how="inner")


@query("p2p_full_outer", f"SELECT src, dst, tag, k, a.seq AS send_seq, b.seq AS recv_seq FROM {_P2P.format('A')} a FULL JOIN {_P2P.format('R')} b USING (src, dst, tag, k)")
def p2p_full_outer(spark, sf):
    return analysis.match_p2p(*_p2p(spark, sf))


@query("unmatched_sends", f"SELECT src, dst, tag, k, a.seq AS send_seq FROM {_P2P.format('A')} a ANTI JOIN {_P2P.format('R')} b USING (src, dst, tag, k)")
def unmatched_sends(spark, sf):
    return analysis.match_p2p(*_p2p(spark, sf)).filter("recv_seq is null").drop("recv_seq")


@query("collective_skew", f"SELECT func, kk AS k, count(*) AS ranks, max(t) - min(t) AS spread_us FROM (SELECT *, row_number() OVER (PARTITION BY rank, func ORDER BY seq) AS kk FROM {sql.EVENTS}) GROUP BY func, kk")
def collective_skew(spark, sf):
    return analysis.skew(src.events(spark, sf))


@query("comm_matrix", f"SELECT rank AS src, peer AS dst, CAST(sum(size) AS BIGINT) AS bytes, count(*) AS n_calls FROM {sql.LINEITEM} GROUP BY 1, 2")
def comm_matrix(spark, sf):
    calls = src.lineitem(spark, sf).select("rank", F.col("params")[0]["val"].alias("peer"), F.col("params")[2]["val"].alias("size"))
    return analysis.matrix(calls)


@query("null_safe_param_match", f"SELECT count(*) AS pairs FROM {sql.EVENTS} a JOIN {sql.EVENTS} b ON a.rank = b.rank AND a.seq = b.seq AND a.k IS NOT DISTINCT FROM b.k")
def null_safe_param_match(spark, sf):
    e = signature.compose(src.events(spark, sf)).select("rank", "seq", "sig")
    return e.alias("a").join(e.alias("b"), (F.col("a.rank") == F.col("b.rank")) & (F.col("a.seq") == F.col("b.seq")) & F.col("a.sig").eqNullSafe(F.col("b.sig"))).agg(F.count("*").alias("pairs"))
