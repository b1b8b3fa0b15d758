"""The online form against its batch twin."""

import time

import pytest
from pyspark.sql import functions as F

from foldtrace.functions import sequitur as sq
from foldtrace.operators import grammar
from foldtrace.streaming import online

SCHEMA = "event_id bigint, ts timestamp, user_id bigint, event_type string, value double"


@pytest.fixture
def events(spark, tmp_path):
    """Files of events, one micro-batch each; the last has a late row."""
    base = 1_700_000_000
    parts = [
        [(k, base + 60 * k, k % 3, "ab"[k // 3 % 2], 1.0 * k) for k in range(0, 60)],
        [(k, base + 60 * k + 7200, k % 3, "ab"[k // 3 % 2], 1.0 * k) for k in range(60, 120)],
        [(k, base + 60 * k + 90_000, k % 3, "c", 2.0) for k in range(120, 150)] + [(999, base + 5, 0, "late", 0.0)],
    ]
    path = str(tmp_path / "in")
    for rows in parts:
        df = spark.createDataFrame(rows, "event_id bigint, s bigint, user_id bigint, event_type string, value double")
        df.select("event_id", F.timestamp_seconds("s").alias("ts"), "user_id", "event_type", "value").coalesce(1).write.mode("append").parquet(path)
        time.sleep(1.1)  # files are read in the order of their times
    return path, [r for p in parts for r in p]


def stream(spark, path):
    return spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", 1).parquet(path)


def run(df, tmp_path, mode, name):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start()
    q.awaitTermination(120)
    assert q.exception() is None
    return df.sparkSession.table(name)


@pytest.fixture
def rocks(spark):
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    yield
    spark.conf.unset("spark.sql.streaming.stateStore.providerClass")


def test_online_fold_equals_batch(spark, events, tmp_path, rocks):
    path, rows = events
    out = run(online.fold(online.calls_of(stream(spark, path), "10 minutes")), tmp_path, "update", "folded")
    newest = F.max_by(F.struct("n_calls", "late", "grammar", "signatures", "tail"), F.col("n_calls") + F.col("late") + F.size("tail"))
    last = out.groupBy("rank").agg(newest.alias("x")).select("rank", "x.*")
    assert last.agg(F.sum("late")).first()[0] in (0, 1)  # Spark may drop it before the state sees it
    grammars, cst = online.finish(last)
    names = {r.term: r.sig for r in cst.collect()}
    got = {}
    for r in grammar.expand(grammars).orderBy("rank", "seq").collect():
        got.setdefault(r.rank, []).append(names[r.term])
    want = {}
    for i, s, user, kind, _ in sorted(rows, key=lambda r: (r[1], r[0])):
        if kind != "late":
            want.setdefault(user, []).append(kind)
    assert got == want
    assert all(len(sq.unpack(bytes(r.grammar))) < 12 for r in grammars.collect())


def test_means_and_windows_online(spark, events, tmp_path):
    path, rows = events
    got = {r.sig: r.n_calls for r in run(online.means(stream(spark, path)), tmp_path, "complete", "means").collect()}
    assert got == {k: sum(r[3] == k for r in rows) for k in {r[3] for r in rows}}
    tumbling = run(online.windowed(stream(spark, path), "tumbling", "1 hour", delay="30 days"), tmp_path, "update", "tumbling")
    assert tumbling.groupBy("w", "event_type").agg(F.max("n").alias("n")).agg(F.sum("n")).first()[0] == len(rows)
    sessions = run(online.windowed(stream(spark, path), "session", gap="1 hour", delay="1 minute"), tmp_path, "append", "sessions")
    assert sessions.count() > 0


def test_repeated_deliveries_count_once(spark, events, tmp_path):
    path, rows = events
    twice = stream(spark, path)
    out = run(online.deduplicated(twice.unionByName(stream(spark, path)), "30 days"), tmp_path, "append", "once")
    assert out.count() == len(rows)


def test_recording_online(spark, events, tmp_path, rocks):
    path, _ = events
    out = run(online.partial(online.calls_of(stream(spark, path)), "b", "c"), tmp_path, "append", "recorded")
    assert {r.sig for r in out.select("sig").distinct().collect()} <= {"a", "late"} and out.count() > 0


def test_dictionary_online(spark, tmp_path, rocks):
    path = str(tmp_path / "bins")
    rows = [(0, "s", k, k % 7 if k < 40 else 99) for k in range(80)]
    spark.createDataFrame(rows, "rank bigint, key string, seq bigint, bin int").coalesce(1).write.parquet(path)
    bins = spark.readStream.schema("rank bigint, key string, seq bigint, bin int").parquet(path)
    out = run(online.dictionary(bins, 2, 40), tmp_path, "update", "dictionary")
    assert {(r.bin, r.code) for r in out.collect()} == {(0, 0), (1, 1), (2, 2), (3, 3)}


def test_request_pairs_online(spark, tmp_path):
    for name, t in (("starts", 0), ("ends", 30)):
        rows = [(k % 2, k, 1_700_000_000 + 100 * k + t) for k in range(10)]
        df = spark.createDataFrame(rows, "rank bigint, req bigint, s bigint").select("rank", "req", F.timestamp_seconds("s").alias("ts"))
        df.coalesce(1).write.parquet(str(tmp_path / name))
    a, b = (spark.readStream.schema("rank bigint, req bigint, ts timestamp").parquet(str(tmp_path / n)) for n in ("starts", "ends"))
    assert run(online.request_pairs(a, b, "1 MINUTE"), tmp_path, "append", "pairs").count() == 10


def test_messages_online_equal_batch(spark, tmp_path, rocks):
    from foldtrace.operators import analysis

    rows = [(k % 2, k % 3, k % 2, k) for k in range(40)]
    schema = "src bigint, dst bigint, tag bigint, seq bigint"
    for part in (rows[:15], rows[15:]):
        spark.createDataFrame(part, schema).coalesce(1).write.mode("append").parquet(str(tmp_path / "sends"))
        spark.createDataFrame([(*r[:3], r[3] + 100) for r in part if r[3] % 5], schema).coalesce(1).write.mode("append").parquet(str(tmp_path / "recvs"))
        time.sleep(1.1)
    a, b = (spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / n)) for n in ("sends", "recvs"))
    got = run(online.message_pairs(a, b), tmp_path, "append", "messages")
    want = analysis.match_p2p(spark.read.parquet(str(tmp_path / "sends")), spark.read.parquet(str(tmp_path / "recvs")), "inner")
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.select(*got.columns).collect()))


def test_symbols_online_equal_batch(spark, tmp_path, rocks):
    from foldtrace.operators import symbols

    lives = [(k % 2, "ab"[k % 3 % 2], k, 3 * k, 3 * k + 5 + 11 * (k % 4) if k % 5 else None) for k in range(40)]
    df = spark.createDataFrame(lives, "rank bigint, otype string, obj bigint, born bigint, died bigint")
    marks = sorted([(r, o, x, b, 1) for r, o, x, b, _ in lives] + [(r, o, x, d, 0) for r, o, x, _, d in lives if d is not None], key=lambda m: (m[3], m[4]))
    cut = next(k for k in range(len(marks) // 2, len(marks)) if marks[k][3] != marks[k - 1][3])
    for part in (marks[:cut], marks[cut:]):
        spark.createDataFrame(part, "rank bigint, pool string, obj bigint, t bigint, birth int").coalesce(1).write.mode("append").parquet(str(tmp_path / "marks"))
        time.sleep(1.1)
    changes = spark.readStream.schema("rank bigint, pool string, obj bigint, t bigint, birth int").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "marks"))
    got = run(online.symbol_ids(changes), tmp_path, "append", "ids").collect()
    want = symbols.handles(df).select("rank", "otype", "obj", "born", "sym").collect()
    assert sorted(map(tuple, got)) == sorted(map(tuple, want))
