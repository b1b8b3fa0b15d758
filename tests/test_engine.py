"""The engine's operators on small traces, and every query's rows against DuckDB on the smallest tables."""

import os

import duckdb
import pandas as pd
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from foldtrace.functions import sequitur as sq
from foldtrace.operators import analysis, baselines, capture, catalogue, grammar, measures, merge, signature, skeleton, symbols, timing
from foldtrace.plans import workloads as w
from foldtrace.plans.fold import fold
from foldtrace.schema import CALLS
from foldtrace.sources import adapters, store

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
needs_tables = pytest.mark.skipif(not os.path.isdir(SF), reason="no test tables here")


def calls(spark, seqs):
    """Processes of function names; times are call numbers."""
    rows = [(r, k, "0", f, [], k * 10, 1.0) for r, seq in enumerate(seqs) for k, f in enumerate(seq)]
    return spark.createDataFrame(rows, CALLS)


def strings(folded):
    rows = folded.symbols().join(folded.cst, "term").orderBy("rank", "seq").select("rank", "func").collect()
    out = {}
    for r in rows:
        out.setdefault(r.rank, []).append(r.func)
    return out


def test_traces_at_the_edge(spark):
    seqs = [list("abcbcabc"), ["x"], ["a"] * 5000, [f"f{k}" for k in range(200)], list("aaab" * 50), list("ba"), list("ab")]
    folded = fold(calls(spark, seqs))
    assert strings(folded) == dict(enumerate(seqs))
    assert grammar.check(grammar.rules_of(folded.grammars)).count() == 0
    assert strings(fold(calls(spark, []))) == {}
    assert fold(calls(spark, [])).unique().count() == 0


def test_null_and_empty_parameters_differ(spark):
    rows = [(0, k, "0", "f", [(0, "p", "value", "in", v)], None, None) for k, v in enumerate(["", None, "", "x"])]
    folded = fold(spark.createDataFrame(rows, CALLS))
    assert folded.cst.count() == 3
    back = folded.symbols().join(folded.cst, "term").orderBy("seq").select(signature.parse(F.col("sig"))[0]["val"].alias("v")).collect()
    assert [r.v for r in back] == ["", None, "", "x"]


def test_shifted_pattern_needs_two_signatures(spark):
    """Each process sends to the next: as many signatures as processes, or two if peers are relative."""
    n = 12
    rows = [(r, k, "0", f, [(0, "peer", "rank", "in", str((r + d) % n if 0 <= r + d < n else "null_peer"))], k, 1.0) for r in range(n) for k, (f, d) in enumerate([("send", 1), ("recv", -1)])]
    df = spark.createDataFrame([x for x in rows], CALLS)
    inner = df.filter(F.col("params")[0]["val"] != "null_peer")
    assert signature.merge_hash(signature.compose(inner)).count() == 2 * (n - 1)
    assert signature.merge_hash(signature.compose(symbols.relative(inner))).count() == 2


def test_requests_complete_in_any_order(spark):
    """Three requests in a loop: ids from a pool of their signature don't depend on the order of completion."""
    schema = "rank bigint, sig string, obj bigint, born bigint, died bigint"
    a = [(0, f"s{k}", 10 * it + k, 100 * it + k, 100 * it + 50 + k) for it in range(4) for k in range(3)]
    b = [(0, f"s{k}", 10 * it + k, 100 * it + k, 100 * it + 50 - 10 * k) for it in range(4) for k in range(3)]
    ids = lambda rows, pool: {r.obj: r.sym for r in symbols.requests(spark.createDataFrame(rows, schema), pool).collect()}
    assert ids(a, "signature") == ids(b, "signature")
    late = [(r, s, o, x, d + (70 if o % 10 == 0 else 0)) for r, s, o, x, d in a]
    assert ids(a, "shared") != ids(late, "shared")


@needs_tables
def test_live_handles_never_share_an_id(spark):
    rows = entry.queries()["handle_ids"](spark, SF).collect()
    by = {}
    for r in rows:
        by.setdefault((r.rank, r.otype, r.sym), []).append((r.born, r.died))
    for spans in by.values():
        spans.sort()
        assert all(a[1] <= b[0] for a, b in zip(spans, spans[1:], strict=False))


def test_group_ids_by_rounds(spark):
    import random

    rng = random.Random(7)
    rows, used, want = [], {}, {}
    for g in range(40):
        members = rng.sample(range(12), rng.randint(1, 4))
        want[g] = 1 + max(used.get(m, -1) for m in members)
        used |= dict.fromkeys(members, want[g])
        rows += [(g, g, m) for m in members]
    got = {r.group_inst: r.sym for r in symbols.groups(spark.createDataFrame(rows, "group_inst bigint, created bigint, rank bigint")).collect()}
    assert got == want


def test_overlaps_of_buffers(spark):
    df = spark.createDataFrame([(1, 7, 0, 4), (2, 7, 3, 2), (3, 7, 6, 1), (4, 8, 0, 9)], "id int, seg int, disp int, len int")
    assert [(r.a, r.b) for r in symbols.overlaps(df, df).collect()] == [(1, 2)]
    assert symbols.overlaps(df, df, displacement=False).count() == 3


def test_thread_levels_are_checked(spark):
    with pytest.raises(ValueError):
        symbols.threads(calls(spark, ["ab"]), "free")
    assert [r.level for r in symbols.thread_levels(calls(spark, ["ab"])).collect()] == ["single"]


def test_partial_tracing_from_the_start(spark):
    df = calls(spark, [["a", "on", "b", "off", "c", "on", "d"]])
    kept = lambda initial: [r.func for r in capture.between_marks(df, "on", "off", initial).orderBy("seq").collect()]
    assert kept(False) == ["b", "d"] and kept(True) == ["a", "b", "d"]


def test_catalogue_is_whole(spark):
    rows = catalogue.load(spark).collect()
    assert len({r.func for r in rows}) == len(rows) > 20
    assert all(p.dir in ("in", "out", "inout") for r in rows for p in r.params)


@pytest.mark.parametrize("buckets", [1, 3])
def test_last_pass_never_grows(spark, buckets):
    folded = fold(calls(spark, [list("abcabcx"), list("yabcabc"), list("abcabcabc"), list("zz"), list("q")] * 3))
    unique = folded.unique()
    passed = merge.final_pass(unique, buckets=buckets)
    r = passed.agg(F.sum(F.length("grammar")).alias("a"), F.sum("bytes_before").alias("b")).first()
    assert r.a <= r.b + 4 * buckets + 3 * unique.count()
    before = {r.gid: list(sq.expand(sq.unpack(bytes(r.grammar)))) for r in unique.collect()}
    assert {r.gid: list(sq.expand(sq.unpack(bytes(r.grammar)))) for r in merge.parts(passed).collect()} == before


def test_pairwise_merge_shares_equal_neighbours(spark):
    folded = fold(calls(spark, [list("abab")] * 6))
    one, copies = merge.pairwise(folded.grammars).first(), merge.pairwise(folded.grammars, check=False).first()
    assert len(one.grammar) < len(copies.grammar)
    assert list(sq.expand(sq.unpack(bytes(one.grammar)))) == list(sq.expand(sq.unpack(bytes(copies.grammar))))


def test_tree_of_thirteen():
    parent = w.tree_parents(13)
    assert {c - p for c, p in parent.items()} == {1, 2, 3, 6}
    assert {c - p for c, p in w.tree_parents(100).items()} == {1, 2, 3, 6, 12, 25, 50}
    assert sorted(parent) == list(range(1, 13))


def test_mesh_stops_growing(spark):
    size = {}
    for side, iters in ((4, 10), (12, 10), (4, 500)):
        ids = spark.range(side * side).withColumnRenamed("id", "rank")
        folded = fold(symbols.relative(w.mesh2d(ids, side, side, iters)))
        size[side, iters] = (folded.unique().count(), measures.grammar_bytes(folded.unique()).first().bytes)
    assert {n for n, _ in size.values()} == {9}
    assert max(b for _, b in size.values()) <= 1.1 * min(b for _, b in size.values())


def test_codecs_of_streams_hold_their_bounds(spark):
    import random

    rng = random.Random(1)
    rows = [(r, k, f"s{rng.randrange(3)}", rng.lognormvariate(3, 1)) for r in range(3) for k in range(700)]
    v = spark.createDataFrame(rows, "rank bigint, seq bigint, key string, value double")
    raw = v.select("rank", "seq", F.col("value").alias("raw"))
    for codec, param, what in (("predictive", 0.1, "relative"), ("block", 0.5, "absolute")):
        for clustered in (False, True):
            coded = timing.encode(v, codec, param, clustered, doubles=256)
            back = timing.decode(coded, v, clustered, doubles=256).join(raw, ["rank", "seq"])
            assert back.count() == 2100
            assert measures.max_error(back).first()[what] <= param * (1 + 1e-9)


def test_packed_histogram_has_the_counted_bits(spark):
    rows = [(0, k, "s", float(k % 5 + 1) if k % 11 else 1000.0 + k) for k in range(300)]
    v = spark.createDataFrame(rows, "rank bigint, seq bigint, key string, value double")
    b = timing.binned(v, "value")
    d = timing.hist_dictionary(b, 3)
    coded = timing.hist_encode(b, d)
    bits, data = timing.hist_bits(coded, d, 3).first(), timing.pack_hist(coded, "value", 3).first()
    assert abs(8 * len(data.payload) - (bits.bits - 16 * bits.entries)) < 24


def test_loop_folding_stand_in():
    for seq in ([1, 2, 1, 2, 1, 2, 3], [1, 1, 1, 1], [1, 2, 2, 1, 2, 2, 1, 2, 2], [], [5]):
        assert list(sq.expand(baselines.tandem(seq))) == seq


def test_generated_c_names_every_call(spark):
    folded = fold(calls(spark, [list("aaab") * 4]))
    text = "\n".join(r.text for r in skeleton.generate(folded.unique(), folded.cst, "c").orderBy("gid", "fn_id", "line_no").collect())
    assert "for (long i = 0; i < 3L; i++)" in text and "a();" in text and "b();" in text


def test_growth_names(spark):
    rows = [("log", float(2**k), float(k + 8)) for k in range(4, 12)]
    assert analysis.growth(spark.createDataFrame(rows, "series string, x double, y double")).first().growth in ("logarithmic", "sublinear")


def test_store_keeps_a_trace(spark, tmp_path):
    seqs = [list("abcabc"), list("abcabc"), list("xyz")]
    folded = fold(calls(spark, seqs))
    store.write(folded, str(tmp_path / "t"))
    assert strings(store.read(spark, str(tmp_path / "t"))) == dict(enumerate(seqs))
    assert store.decoded(spark, str(tmp_path / "t"), [2]).count() == 3


def test_data_source_folds_and_expands(spark, tmp_path):
    store.register(spark)
    rows = [(r, k, t) for r in range(5) for k, t in enumerate([1, 2] * 20 + [r])]
    df = spark.createDataFrame(rows, "rank bigint, seq bigint, term bigint")
    df.repartition(2, "rank").sortWithinPartitions("rank", "seq").write.format("foldtrace").mode("append").save(str(tmp_path / "d"))
    back = spark.read.format("foldtrace").load(str(tmp_path / "d"))
    assert back.exceptAll(df).count() == 0 and back.count() == len(rows)


# queries -------------------------------------------------------------------------------------------------


def _plain(v):
    if v is None or (not isinstance(v, (str, bytes, bool)) and pd.isna(v)):
        return None
    if isinstance(v, bool) or type(v).__name__ == "bool_":
        return str(bool(v))
    if isinstance(v, float) or type(v).__name__ in ("float64", "Decimal"):
        return str(int(v)) if float(v) == int(v) else str(round(float(v), 5))
    return str(v)


def _rows(df):
    return sorted(([_plain(v) for v in r] for r in df[sorted(df.columns)].astype(object).values.tolist()), key=str)


@pytest.fixture(scope="session")
def oracle():
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{SF}/{t}.parquet')")
    return con


ENGINE = [n for n in entry.queries() if not n.startswith("op") and n != "pipeline"] if os.path.isdir(SF) else []
#: These take fixed shapes of their own; the rest is compared at every run.
SLOW = {"mesh_growth", "phase_signatures", "exponents_against_plain", "bt_signatures", "sp_signatures", "codec_matrix", "trace_bytes"}


@needs_tables
@pytest.mark.parametrize("name", [n for n in ENGINE if n in entry.oracle_sql()])
def test_query_equals_sql(spark, oracle, name):
    got, want = entry.queries()[name](spark, SF).toPandas(), oracle.sql(entry.oracle_sql()[name]).df()
    assert sorted(got.columns) == sorted(want.columns)
    assert _rows(got) == _rows(want)


@needs_tables
@pytest.mark.parametrize("name", [n for n in ENGINE if n not in entry.oracle_sql() and n not in SLOW])
def test_query_gives_rows(spark, name):
    assert entry.queries()[name](spark, SF).count() > 0


@pytest.fixture
def tables(spark, tmp_path):
    """Writes tables of its own: name -> SELECT over range(n); gives their folder and DuckDB's view of them."""
    con = duckdb.connect()

    def make(**selects):
        for name, select in selects.items():
            con.execute(f"COPY ({select}) TO '{tmp_path}/{name}.parquet' (FORMAT parquet)")
            con.execute(f"CREATE OR REPLACE VIEW {name} AS SELECT * FROM read_parquet('{tmp_path}/{name}.parquet')")
        return str(tmp_path), con

    return make


def both(spark, tables, name, **selects):
    """A query's rows over tables of its own, once they equal SQL's."""
    sf, con = tables(**selects)
    got = entry.queries()[name](spark, sf).toPandas()
    assert _rows(got) == _rows(con.execute(entry.oracle_sql()[name]).df())
    return got


def test_fixed_sizes_over_suppliers(spark, tables):
    got = both(spark, tables, "bt_signatures", supplier="SELECT i AS s_suppkey FROM range(70) t(i)")
    assert sorted(got.ranks) == [4, 9, 16, 36] and set(got[got.ranks == 16].grammars) == {7}
    assert both(spark, tables, "bt_signatures", supplier="SELECT i AS s_suppkey FROM range(3) t(i)").empty


def test_sizes_by_place_over_suppliers(spark, tables):
    got = both(spark, tables, "sp_signatures", supplier="SELECT i AS s_suppkey FROM range(70) t(i)")
    assert sorted(got.ranks) == [4, 9, 16, 36] and list(got[got.ranks == 16].grammars) == [15] and list(got[got.ranks == 36].signatures) == [37]


def test_rings_of_suppliers(spark, tables):
    got = both(spark, tables, "mg_displacements", supplier="SELECT i AS s_suppkey FROM range(40) t(i)")
    assert sorted(got.ranks) == [2, 10, 40]


def test_phases_of_suppliers(spark, tables):
    sf, _ = tables(supplier="SELECT i AS s_suppkey FROM range(20) t(i)")
    got = {(r.ranks, r.phases): r for r in entry.queries()["phase_signatures"](spark, sf).collect()}
    assert sorted(got) == [(5, "all"), (5, "solve"), (20, "all"), (20, "solve")]
    assert [got[n, "all"].grammars for n in (5, 20)] == [5, 20]
    halves = {c - p for c, p in w.tree_parents(20).items()}
    assert got[20, "solve"].signatures == 4 * len(halves)  # send and receive, up and down


def test_growth_of_meshes_of_tables(spark, tables):
    nation = "SELECT i AS n_nationkey FROM range(25) t(i)"
    few, _ = tables(supplier="SELECT i AS s_suppkey FROM range(4) t(i)", nation=nation)
    assert [r.series for r in entry.queries()["mesh_growth"](spark, few).collect()] == ["iterations"]
    one, _ = tables(supplier="SELECT i AS s_suppkey FROM range(9) t(i)", nation=nation)
    found = {r.series: r.growth for r in entry.queries()["mesh_growth"](spark, one).collect()}
    assert found == {"ranks": None, "iterations": "constant"}  # one size shows no growth


def test_growth_over_users(spark, tables):
    rows = "SELECT i AS event_id, TIMESTAMP '2024-01-01' + INTERVAL (i) SECOND AS ts, i % 100 AS user_id, 'f' || i % 3 AS event_type, 1.0 AS value, '{\"k\": ' || CAST(sqrt(i % 100) AS INT) || '}' AS props FROM range(900) t(i)"
    got = both(spark, tables, "growth_slope", events=rows)
    assert dict(zip(got.series, got.growth, strict=True)) == {"calls": "linear", "functions": "constant", "signatures": "sublinear"}


def test_coverage_of_parts(spark, tables):
    got = both(spark, tables, "coverage_profiles", part="SELECT i AS p_partkey, i % 3 AS p_size FROM range(100) t(i)").set_index("tool")
    assert got.functions.to_dict() == {"full": 100, "P": 56, "Q": 100}
    assert list(got.loc["P"])[1:] == [True, False, False, False, False] and list(got.loc["full"])[1:] == [True, True, True, False, False]


def hist_ratio_of(con, value):
    """The ratio of the histogram codec with 8 bins, by SQL; value over DuckDB's events."""
    from foldtrace.queries import sql

    return con.execute(f"""WITH e AS (SELECT rank, func, seq, {value} AS v FROM (SELECT *, dur, t - lag(t) OVER (PARTITION BY rank, func ORDER BY seq) AS ivl, t - min(t) OVER (PARTITION BY rank) AS zero FROM {sql.EVENTS})),
      b AS (SELECT *, CASE WHEN v > 0 THEN CAST(ceil(ln(v) / ln(1.1) - 1e-9) AS INT) ELSE -1000000 END AS bin FROM e),
      c AS (SELECT rank, func, bin, count(*) AS n FROM (SELECT *, row_number() OVER (PARTITION BY rank, func ORDER BY seq) AS nth FROM b) WHERE nth <= 100 GROUP BY ALL),
      d AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY rank, func ORDER BY n DESC, bin) AS code FROM c) WHERE code <= 8)
      SELECT 64.0 * count(*) / (count(code) * 4 + (count(*) - count(code)) * 65 + 16 * (SELECT count(*) FROM d)) FROM b LEFT JOIN d USING (rank, func, bin)""").fetchall()[0][0]


@needs_tables
def test_saved_seconds_are_of_the_table(spark, oracle):
    got = {r.codec: r for r in entry.queries()["io_saved_model"](spark, SF).collect()}
    n = oracle.sql("SELECT count(*) FROM events").fetchall()[0][0]
    assert len(got) == 6 and {r.raw_io for r in got.values()} == {round(16 * n / 1e6, 2)}
    coded = sum(8 * n / hist_ratio_of(oracle, v) for v in ("dur", "coalesce(ivl, zero)"))
    assert abs(got["histogram"].saved - (16 * n - coded) / 1e6) < 0.006


@needs_tables
def test_total_ratio_is_of_the_table(spark, oracle):
    got = {r.codec: r for r in entry.queries()["published_ratio_check"](spark, SF).collect()}
    assert len(got) == 6 and all(r.agrees for r in got.values())
    d, i = (hist_ratio_of(oracle, v) for v in ("dur", "coalesce(ivl, zero)"))
    assert abs(got["histogram"].total - 2 / (1 / d + 1 / i)) < 0.006


@needs_tables
def test_entry(spark):
    assert entry.entry(spark).count() == 5


@pytest.mark.parametrize("form", ["parquet", "orc", "json", "csv", "text", "binaryFile"])
def test_file_forms(spark, tmp_path, form):
    rows = [(k, f"f{k % 3}") for k in range(20)]
    df = spark.createDataFrame(rows, "rank bigint, func string")
    path = str(tmp_path / "t")
    (df.selectExpr("func AS value") if form in ("text", "binaryFile") else df).write.format("text" if form == "binaryFile" else form).option("header", True).save(path)
    got = adapters.scan(spark, path, form, "rank bigint, func string")
    if form == "binaryFile":
        assert sum(r.length for r in got.select("length").collect()) == 60
    else:
        assert sorted(tuple(r) for r in got.collect()) == (sorted((f,) for _, f in rows) if form == "text" else rows)


@needs_tables
def test_long_processes_are_folded_in_chunks(spark):
    calls = adapters.conversations(spark, SF)
    whole, cut = fold(calls), fold(calls, chunk=5)
    want = sorted(map(tuple, whole.symbols().select("rank", "seq", "term").collect()))
    assert sorted(map(tuple, cut.symbols().select("rank", "seq", "term").collect())) == want


def test_overlap_counts_against_all_pairs(spark):
    bufs = [(k % 3, (k * 7) % 23) for k in range(60)]
    got = {r.seg: r.pairs for r in symbols.overlap_counts(spark.createDataFrame(bufs, "seg bigint, disp bigint"), 5).collect()}
    assert got == {s: sum(abs(a - b) < 5 for i, (x, a) in enumerate(bufs) for y, b in bufs[:i] if x == y == s) for s in range(3)}


def test_rule_index_expands_to_the_grammar(spark):
    from foldtrace.functions import sequitur as sq
    from foldtrace.operators import skeleton

    seqs = [[1, 2, 1, 2, 3] * 9 + [4], [5] * 30, [], [1, 2, 3, 1, 2, 3, 7, 1, 2, 3] * 4]
    unique = spark.createDataFrame([(k, bytearray(sq.pack(sq.fold(s)))) for k, s in enumerate(seqs)], "gid bigint, grammar binary")
    index = skeleton.rule_index(unique)
    rules = {(r.gid, r.rule): r.body for r in index.collect()}

    def expand(gid, rule):
        return [x for s in rules[gid, rule] for _ in range(s.times) for x in ([s.sym] if s.sym >= 0 else expand(gid, -s.sym))]

    assert [expand(k, 0) for k in range(len(seqs))] == seqs
    got = {(r.gid, r.rule): r.length for r in skeleton.expanded_lengths(index).collect()}
    assert got == {key: len(expand(*key)) for key in rules}
