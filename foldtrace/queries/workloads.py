"""Experiment workloads on the key tables and what the paper counts on them."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions.storage import cut
from ..operators import analysis, capture, grammar, measures, merge, signature, symbols
from ..plans import workloads as w
from ..plans.fold import fold
from ..sources import adapters as src
from . import sql
from .registry import query

REL = symbols.relative


def _supplier(spark, sf):
    """Suppliers as a square mesh."""
    ids = w.processes(spark, sf, "supplier")
    side = w.side_of(ids.count())
    return w.processes(spark, sf, "supplier", side * side), side


def _patterns(calls):
    """unique_grammars, ranks of relative calls."""
    return fold(REL(calls)).grammars.agg(F.countDistinct("grammar").alias("unique_grammars"), F.count("*").alias("ranks"))


_SIDE = "(SELECT CAST(floor(sqrt(count(*))) AS BIGINT) AS side FROM supplier)"


@query("mesh2d_patterns", """WITH m AS (SELECT 'nation' AS mesh, n_nationkey // 5 AS r, n_nationkey % 5 AS c, 5 AS n FROM nation
  UNION ALL SELECT 'supplier', s_suppkey // side, s_suppkey % side, side FROM supplier, """ + _SIDE + """ WHERE s_suppkey < side * side)
  SELECT mesh, count(DISTINCT (CASE WHEN r = 0 THEN 0 WHEN r = n - 1 THEN 2 ELSE 1 END, CASE WHEN c = 0 THEN 0 WHEN c = n - 1 THEN 2 ELSE 1 END)) AS unique_grammars, count(*) AS ranks FROM m GROUP BY mesh""")
def mesh2d_patterns(spark, sf):
    """Nine neighbour patterns however large the mesh."""
    ids, side = _supplier(spark, sf)
    a = _patterns(w.mesh2d(w.processes(spark, sf, "nation"), 5, 5)).select(F.lit("nation").alias("mesh"), "*")
    return a.unionByName(_patterns(w.mesh2d(ids, side, side)).select(F.lit("supplier").alias("mesh"), "*"))


_MESH = """(WITH g AS (SELECT s_suppkey AS rank, s_suppkey // side AS r, s_suppkey % side AS c, side FROM supplier, """ + _SIDE + """ WHERE s_suppkey < side * side),
  d AS (SELECT * FROM (VALUES (0, -1, 0), (1, 1, 0), (2, 0, -1), (3, 0, 1)) AS t(k, dr, dc)),
  s AS (SELECT rank, it * 9 + k * 2 + x AS seq, CASE x WHEN 0 THEN 'irecv' ELSE 'isend' END AS func,
    CASE WHEN r + dr BETWEEN 0 AND side - 1 AND c + dc BETWEEN 0 AND side - 1 THEN CAST(rank + dr * side + dc AS VARCHAR) ELSE 'null_peer' END AS peer
    FROM g, d, range(10) i(it), range(2) j(x))
  SELECT * FROM s UNION ALL SELECT rank, it * 9 + 8, 'waitall', NULL FROM g, range(10) i(it))"""


@query("mesh2d_roundtrip", f"SELECT * FROM {_MESH}")
def mesh2d_roundtrip(spark, sf):
    """The mesh's calls back from shared grammars over relative peers."""
    ids, side = _supplier(spark, sf)
    folded = fold(REL(w.mesh2d(ids, side, side)))
    unique = folded.unique()
    back = merge.decode(unique, merge.owners(folded.grammars, unique)).join(folded.cst, "term")
    params = signature.parse(F.col("sig"))
    kinds = F.when(F.col("func") == "waitall", F.array(F.lit("value"))).otherwise(F.array(F.lit("rank"), F.lit("tag"), F.lit("value")))
    back = back.select("rank", "seq", "func", symbols.absolute(params, kinds, F.col("rank")).alias("p"))
    return back.select("rank", "seq", "func", F.when(F.col("func") != "waitall", F.col("p")[0]["val"]).alias("peer"))


@query("mesh3d_patterns", """WITH p AS (SELECT count(*) AS n, CAST(floor(sqrt(count(*) / 15.0)) AS BIGINT) AS s FROM customer)
  SELECT CAST(27 AS BIGINT) AS unique_grammars, s * s * 15 AS ranks FROM p""")
def mesh3d_patterns(spark, sf):
    n = w.processes(spark, sf, "customer").count()
    s = w.side_of(n // 15)
    out = _patterns(w.mesh3d(w.processes(spark, sf, "customer", s * s * 15), s, s, 15, 3))
    return out.select(F.col("unique_grammars"), "ranks")


@query("unique_grammar_count_mesh", f"SELECT CAST(9 AS BIGINT) AS unique_grammars, side * side AS ranks FROM {_SIDE}")
def unique_grammar_count_mesh(spark, sf):
    ids, side = _supplier(spark, sf)
    return _patterns(w.mesh2d(ids, side, side, 50))


@query("micro_patterns", "SELECT kind, CAST(n AS BIGINT) AS unique_grammars FROM (VALUES ('latency', 2), ('bandwidth', 2), ('collective', 1)) AS t(kind, n)")
def micro_patterns(spark, sf):
    out = None
    ids = w.processes(spark, sf, "supplier")
    for kind in ("latency", "bandwidth", "collective"):
        row = _patterns(w.micro(ids, kind, 16)).select(F.lit(kind).alias("kind"), "unique_grammars")
        out = row if out is None else out.unionByName(row)
    return out


def _sigs(calls, relative=True):
    return signature.merge_hash(signature.compose(REL(calls, enabled=relative)))


@query("ft_signatures", "SELECT f AS func, CAST(1 AS BIGINT) AS n_signatures, 54 * count(*) AS n_calls FROM supplier, (VALUES ('alltoall'), ('reduce'), ('bcast')) AS t(f) GROUP BY f")
def ft_signatures(spark, sf):
    return analysis.unique_by_func(_sigs(w.collectives(w.processes(spark, sf, "supplier"))))


@query("lu_signatures")
def lu_signatures(spark, sf):
    ids, side = _supplier(spark, sf)
    return analysis.unique_by_func(_sigs(w.sweep(ids, side, side)))


PART_SIDES = (2, 3, 4, 6, 8, 10)


def _growth_points(spark, sf, vary):
    """All suppliers as meshes of growing size, one after another and again; sizes that the table can't fill are left out."""
    n = w.processes(spark, sf, "supplier").count()
    sides = [s for k, s in enumerate(PART_SIDES) if sum(x * x for x in PART_SIDES[: k + 1]) <= n]
    if not sides:
        return spark.createDataFrame([], "ranks bigint, signatures bigint, grammars bigint")
    ids = w.processes(spark, sf, "supplier", n - n % sum(s * s for s in sides))
    ids = ids.repartition(spark.sparkContext.defaultParallelism, "rank")  # a small file is one task, its calls are many
    folded = fold(REL(w.multipart(ids, sides, 2, vary)))
    side = w.mesh_of(F.col("rank"), sides)["side"]
    ranks = (side * side).alias("ranks")
    terms = analysis.term_counts(folded.grammars).groupBy(ranks).agg(F.countDistinct("term").alias("signatures"))
    return terms.join(folded.grammars.groupBy(ranks).agg(F.countDistinct("grammar").alias("grammars")), "ranks")  # a row a size


def _parts_sql(size):
    sides = ", ".join(f"({side})" for side in PART_SIDES)
    return f"""WITH n AS (SELECT count(*) AS n FROM supplier), a AS (SELECT side, side * side AS p, CAST(sum(side * side) OVER (ORDER BY side) AS BIGINT) AS hi FROM (VALUES {sides}) AS t(side)),
  s AS (SELECT side, p, hi - p AS lo, max(hi) OVER () AS span, n FROM a, n WHERE hi <= n),
  g AS (SELECT side, p, s_suppkey AS rank, s_suppkey % span - lo AS own FROM supplier, s WHERE s_suppkey < n - n % span AND s_suppkey % span BETWEEN lo AND lo + p - 1),
  c AS (SELECT *, CASE k // 2 WHEN 0 THEN 1 WHEN 1 THEN side ELSE side + 1 END AS d FROM g, range(20) i(it), range(7) j(k) WHERE it < 2 * side),
  x AS (SELECT p, rank, it * 7 + k AS seq, CASE WHEN k = 6 THEN 'waitall' WHEN k % 2 = 0 THEN 'isend ' || ((own + d) % p - own) || ' ' || {size} ELSE 'irecv ' || ((own - d + p) % p - own) END AS sig FROM c),
  y AS (SELECT p, count(DISTINCT text) AS grammars FROM (SELECT p, rank, string_agg(sig, ',' ORDER BY seq) AS text FROM x GROUP BY p, rank) GROUP BY p)
  SELECT CAST(p AS BIGINT) AS ranks, count(DISTINCT sig) AS signatures, any_value(grammars) AS grammars FROM x JOIN y USING (p) GROUP BY p"""


@query("bt_signatures", _parts_sql("320"))
def bt_signatures(spark, sf):
    """Fixed sizes: signatures and grammars over the number of processes."""
    return _growth_points(spark, sf, False)


@query("sp_signatures", _parts_sql("((own * 7 + (it % side) * 3) % 5 + 1) * 64"))
def sp_signatures(spark, sf):
    """Sizes that vary by place and stage: signatures stay few, grammars grow."""
    return _growth_points(spark, sf, True)


@query("cg_displacements", f"""WITH g AS (SELECT s_suppkey AS rank, (s_suppkey % side) * side + s_suppkey // side AS peer FROM supplier, {_SIDE} WHERE s_suppkey < side * side)
  SELECT count(DISTINCT peer - rank) AS relative, count(DISTINCT peer) AS absolute FROM g""")
def cg_displacements(spark, sf):
    """Transposed partners: one for each process, but only 2 x side - 1 displacements."""
    ids, side = _supplier(spark, sf)
    calls = w.transpose(ids, side)
    rel = _sigs(calls).agg(F.count("*").alias("relative"))
    return rel.crossJoin(_sigs(calls, False).agg(F.count("*").alias("absolute")))  # one row each


def _sizes(n):
    """A sixteenth, a quarter and all of n processes, as far as they are two or more."""
    return [n // part for part in (16, 4, 1) if n // part > 1]


def _spread(spark, sf, n):
    """The first n suppliers over all tasks: their file may be one task."""
    return w.processes(spark, sf, "supplier", n).repartition(spark.sparkContext.defaultParallelism, "rank")


@query("mg_displacements", """WITH n AS (SELECT count(*) AS n FROM supplier), s AS (SELECT n // part AS p FROM n, (VALUES (16), (4), (1)) AS t(part) WHERE n // part > 1)
  SELECT p AS ranks, count(DISTINCT (l, (s_suppkey + way * (1 << l) + p) % p - s_suppkey)) AS signatures FROM supplier, s, range(40) r(l), (VALUES (1), (-1)) AS d(way)
  WHERE s_suppkey < p AND (CAST(1 AS BIGINT) << l) < p GROUP BY p""")
def mg_displacements(spark, sf):
    """Displacements at distances 2 ** level on rings of suppliers, up to all of them: logarithmic in the number of processes."""
    out = spark.createDataFrame([], "ranks bigint, signatures bigint")
    for n in _sizes(w.processes(spark, sf, "supplier").count()):
        row = _sigs(w.multilevel(_spread(spark, sf, n), n, 2)).agg(F.count("*").alias("signatures"))
        out = out.unionByName(row.select(F.lit(n).cast("long").alias("ranks"), "signatures"))
    return out


@query("torus_patterns", """WITH g AS (SELECT s_suppkey AS rank, s_suppkey // side AS r, s_suppkey % side AS c, side FROM supplier, """ + _SIDE + """ WHERE s_suppkey < side * side),
  d AS (SELECT rank, ((r + side - 1) % side) * side + c - rank AS up, ((r + 1) % side) * side + c - rank AS down,
    r * side + (c + side - 1) % side - rank AS before, r * side + (c + 1) % side - rank AS after FROM g)
  SELECT count(DISTINCT (up, down, before, after)) AS unique_grammars, count(*) AS ranks FROM d""")
def torus_patterns(spark, sf):
    """The wrapped mesh: one pattern inside, the others where a row or column closes."""
    ids, side = _supplier(spark, sf)
    return _patterns(w.mesh2d(ids, side, side, wrap=True))


@query("refining_mesh_signatures", """WITH p AS (SELECT side, (SELECT min(year(o_orderdate) * 12 + month(o_orderdate)) FROM orders) AS m0 FROM """ + _SIDE + """),
  s AS (SELECT DISTINCT o_custkey % (side * side) AS rank, side, 1 + (year(o_orderdate) * 12 + month(o_orderdate) - m0) % 4 AS far, year(o_orderdate) * 12 + month(o_orderdate) - m0 AS epoch FROM orders, p),
  x AS (SELECT epoch, (rank // side) * side + (rank % side + far) % side - rank AS d FROM s UNION SELECT epoch, ((rank // side + far) % side) * side + rank % side - rank FROM s),
  f AS (SELECT d, min(epoch) AS first FROM x GROUP BY d)
  SELECT CAST(e AS BIGINT) AS epochs, count(*) AS signatures FROM f, (VALUES (1), (2), (3), (4), (8), (24)) AS t(e) WHERE first < e GROUP BY e""")
def refining_mesh_signatures(spark, sf):
    """Signatures of a mesh that refines each month of orders: they grow with new levels, then no more."""
    from ..sources.adapters import read

    _, side = _supplier(spark, sf)
    month = F.year("o_orderdate") * 12 + F.month("o_orderdate")
    orders = read(spark, sf, "orders").select((F.col("o_custkey") % (side * side)).cast("long").alias("rank"), month.alias("month"), F.col("o_orderkey").alias("step"))
    steps = orders.select("rank", "step", (F.col("month") - (orders.agg(F.min("month")).first()[0] or 0)).cast("long").alias("epoch"))
    calls = signature.compose(REL(w.refining_mesh(steps, side, side)))
    first = calls.groupBy("sig").agg(F.floor(F.min("t_start_us") / w.EPOCH_US).alias("first"))
    at = F.explode(F.array(*[F.lit(e).cast("long") for e in (1, 2, 3, 4, 8, 24)]))
    return first.select("first", at.alias("epochs")).filter("first < epochs").groupBy("epochs").agg(F.count("*").alias("signatures"))


@query("ring_patterns", "SELECT count(DISTINCT CASE WHEN s_suppkey = 0 THEN 0 WHEN s_suppkey = n - 1 THEN 2 ELSE 1 END) AS unique_grammars, count(*) AS ranks FROM supplier, (SELECT count(*) AS n FROM supplier)")
def ring_patterns(spark, sf):
    """A closed line: one pattern inside and one at each end."""
    ids = w.processes(spark, sf, "supplier")
    return _patterns(w.ring(ids, ids.count()))


@query("sedov_signatures_by_epoch", "SELECT e + 1 AS epochs, 2 * (1 + (e + 1)) AS signatures FROM range(4) t(e)")
def sedov_signatures_by_epoch(spark, sf):
    """Signatures grow with refinements, not with iterations: a displacement of each epoch and its wrapped twin."""
    ids = w.processes(spark, sf, "supplier")
    n = ids.count()
    out = None
    for epochs in (1, 2, 3, 4):
        row = _sigs(w.refining(ids, n, 10 * epochs, 10)).agg(F.count("*").alias("signatures")).select(F.lit(epochs).cast("long").alias("epochs"), "signatures")
        out = row if out is None else out.unionByName(row)
    return out


_TREE = """WITH RECURSIVE t(lo, hi) AS (SELECT CAST(0 AS BIGINT), (SELECT count(*) FROM supplier) UNION ALL
  SELECT CASE x WHEN 0 THEN lo ELSE lo + (hi - lo) // 2 END, CASE x WHEN 0 THEN lo + (hi - lo) // 2 ELSE hi END FROM t, range(2) r(x) WHERE (hi - lo) // 2 > 0)"""


@query("tree_displacements", _TREE + " SELECT DISTINCT (hi - lo) // 2 AS displacement FROM t WHERE (hi - lo) // 2 > 0")
def tree_displacements(spark, sf):
    ids = w.processes(spark, sf, "supplier")
    calls = REL(w.tree(ids, ids.count(), 1)).filter("func = 'send'")
    return calls.select(F.abs(F.col("params")[0]["val"].cast("long")).alias("displacement")).distinct()


@query("fan_signatures", "SELECT count(*) - 1 AS relative, 1 AS absolute FROM supplier")
def fan_signatures(spark, sf):
    """Everyone to process 0: relative peers hurt."""
    calls = w.fan(w.processes(spark, sf, "supplier")).filter("func = 'send'")
    rel = _sigs(calls).agg(F.count("*").alias("relative"))
    return rel.crossJoin(_sigs(calls, False).agg(F.count("*").cast("int").alias("absolute")))  # one row each


@query("unique_signatures_relative", f"SELECT count(DISTINCT (func, CASE WHEN peer = 'null_peer' THEN peer ELSE CAST(CAST(peer AS BIGINT) - rank AS VARCHAR) END)) AS n FROM {_MESH}")
def unique_signatures_relative(spark, sf):
    ids, side = _supplier(spark, sf)
    return _sigs(w.mesh2d(ids, side, side)).agg(F.count("*").alias("n"))


@query("unique_signatures_absolute", f"SELECT count(DISTINCT (func, peer)) AS n FROM {_MESH}")
def unique_signatures_absolute(spark, sf):
    ids, side = _supplier(spark, sf)
    return _sigs(w.mesh2d(ids, side, side), False).agg(F.count("*").alias("n"))


@query("phase_calls", _TREE + """, n AS (SELECT count(*) AS p FROM supplier), links AS (SELECT count(*) AS l FROM t WHERE (hi - lo) // 2 > 0)
  SELECT 'all' AS phases, 4 * (p - 1) + 2 * p + 10 * 4 * l AS n_calls FROM n, links UNION ALL SELECT 'solve', 10 * 4 * l FROM links""")
def phase_calls(spark, sf):
    """All phases against the solve phase alone."""
    ids = w.processes(spark, sf, "supplier")
    calls = cut(w.with_phases(ids, ids.count()))
    solve = capture.between_marks(calls, "trace.on", "trace.off")
    count = lambda d, name: d.agg(F.count("*").alias("n_calls")).select(F.lit(name).alias("phases"), "n_calls")
    return count(calls, "all").unionByName(count(solve, "solve"))


@query("phase_signatures")
def phase_signatures(spark, sf):
    """Signatures and grammars by phase over the number of suppliers, up to all: linear for all phases, logarithmic for the solve phase."""
    out = spark.createDataFrame([], "ranks bigint, phases string, signatures bigint, grammars bigint, bytes bigint")
    for n in _sizes(w.processes(spark, sf, "supplier").count()):
        calls = cut(w.with_phases(_spread(spark, sf, n), n, 2))
        for name, part in (("all", calls), ("solve", capture.between_marks(calls, "trace.on", "trace.off"))):
            folded = fold(REL(part))
            row = folded.cst.agg(F.count("*").alias("signatures")).crossJoin(measures.grammar_bytes(folded.unique()))  # one row each
            out = out.unionByName(row.select(F.lit(n).cast("long").alias("ranks"), F.lit(name).alias("phases"), "signatures", F.col("rows").alias("grammars"), "bytes"))
    return out


@query("growth_slope", f"""WITH c AS (SELECT rank, func, k FROM {sql.EVENTS} WHERE rank >= 0), n AS (SELECT max(rank) + 1 AS n FROM c), x AS (SELECT DISTINCT least(1 << l, n) AS x FROM n, range(40) r(l)),
  p AS (SELECT x, count(*) AS calls, count(DISTINCT func) AS functions, count(DISTINCT (func, k)) AS signatures FROM c JOIN x ON rank < x GROUP BY x),
  g AS (SELECT series, regr_slope(ln(y), ln(x)) AS slope FROM (UNPIVOT p ON calls, functions, signatures INTO NAME series VALUE y) GROUP BY series)
  SELECT series, abs(round(slope, 4)) AS slope, CASE WHEN slope < 0.05 THEN 'constant' WHEN slope < 0.3 THEN 'logarithmic' WHEN slope < 0.85 THEN 'sublinear' ELSE 'linear' END AS growth FROM g""")
def growth_slope(spark, sf):
    """Calls, functions and signatures over the number of users of the events: how each grows."""
    found = analysis.growth(analysis.by_processes(signature.compose(src.events(spark, sf))))
    return found.select("series", F.abs(F.round("slope", 4)).alias("slope"), "growth")


@query("mesh_growth")
def mesh_growth(spark, sf):
    """Bytes of the folded mesh over processes (square meshes of suppliers, up to all) and over iterations (nations): flat in both."""
    side = w.side_of(w.processes(spark, sf, "supplier").count())
    cases = [("ranks", _spread(spark, sf, s * s), s, 10) for s in sorted({side // 3, side // 2, side}) if s > 2]  # nine places need a side of 3
    cases += [("iterations", w.processes(spark, sf, "nation"), 5, i) for i in (10, 100, 1000)]
    out = None
    for series, ids, s, iters in cases:
        folded = fold(REL(w.mesh2d(ids, s, s, iters)))
        size = measures.trace_bytes(folded.cst.withColumn("n_calls", F.lit(1).cast("long")), folded.unique()).agg(F.sum("bytes").cast("double").alias("y"))
        row = size.select(F.lit(series).alias("series"), F.lit(float(s * s if series == "ranks" else iters)).alias("x"), "y")
        out = row if out is None else out.unionByName(row)
    return analysis.growth(out)


@query("exchange_picture", f"""WITH m AS {_MESH} SELECT rank AS src, CAST(peer AS BIGINT) AS dst, CAST(64 * count(*) AS BIGINT) AS bytes, count(*) AS n_calls FROM m WHERE func = 'isend' AND peer <> 'null_peer' GROUP BY 1, 2""")
def exchange_picture(spark, sf):
    ids, side = _supplier(spark, sf)
    sends = w.mesh2d(ids, side, side).filter("func = 'isend'").select("rank", F.col("params")[0]["val"].alias("peer"), F.col("params")[2]["val"].alias("size"))
    return analysis.matrix(sends.filter("peer <> 'null_peer'"))


@query("mesh_violations", "SELECT 0 AS violations")
def mesh_violations(spark, sf):
    ids, side = _supplier(spark, sf)
    return grammar.check(grammar.rules_of(fold(REL(w.mesh2d(ids, side, side))).grammars)).agg(F.count("*").cast("int").alias("violations"))
