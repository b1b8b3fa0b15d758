"""Grammars of terminal strings: folding, expansion, windows, statistics and checks on DataFrames."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import sequitur as sq
from ..schema import GRAMMARS, RULES


def _by_process(symbols: DataFrame, *more: str) -> DataFrame:
    return symbols.select("rank", *more, "seq", "term").repartition("rank", *more).sortWithinPartitions("rank", *more, "seq")


def induce(symbols: DataFrame, runs: bool = True) -> DataFrame:
    """rank, grammar (bytes), n_calls, peak (rules and digrams held at most). Processes stream through a task
    one after the other; what is held is one process's grammar, not its calls."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, folder, n = None, None, 0
        out: list[tuple] = []

        def close():
            if folder is not None:
                out.append((now, sq.pack(folder.rules()), n, folder.peak))

        for batch in batches:
            rank, term = batch.column(0).to_numpy(), batch.column(2).to_numpy()
            if not len(rank):
                continue
            edge = np.flatnonzero((rank[1:] != rank[:-1]) | (term[1:] != term[:-1])) + 1
            starts = np.r_[0, edge]
            for a, b in zip(starts.tolist(), [*edge.tolist(), len(rank)], strict=True):
                if folder is None or rank[a] != now:
                    close()
                    now, folder, n = int(rank[a]), sq.Folder(runs), 0
                folder.feed(int(term[a]), b - a)
                n += b - a
            if out:
                yield _grammars(out)
                out.clear()
        close()
        yield _grammars(out)

    return _by_process(symbols).mapInArrow(run, GRAMMARS)


def _grammars(rows: list[tuple]) -> pa.RecordBatch:
    cols = list(zip(*rows, strict=True)) or [[]] * 4
    types = [pa.int64(), pa.binary(), pa.int64(), pa.int64()]
    return pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(cols, types, strict=True)], names=["rank", "grammar", "n_calls", "peak"])


def induce_chunked(symbols: DataFrame, chunk: int, runs: bool = True) -> DataFrame:
    """The same for processes of any length: each chunk of calls is folded by itself, in parallel, and the chunks'
    grammars of a process are joined under a root that repeats equal neighbours."""
    parts = symbols.withColumn("chunk", F.floor(F.col("seq") / chunk))
    keyed = parts.withColumn("key", F.struct("rank", "chunk"))
    ids = keyed.select("rank", "chunk").distinct().withColumn("id", F.xxhash64("rank", "chunk"))
    folded = induce(parts.select(F.xxhash64("rank", "chunk").alias("rank"), "seq", "term"), runs)
    pieces = folded.withColumnRenamed("rank", "id").join(ids, "id").select("rank", "chunk", "grammar", "n_calls", "peak")

    def join(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for rank, chunks in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                rules = concatenate([sq.unpack(c["grammar"]) for c in chunks])
                out.append((rank, sq.pack(rules), sum(c["n_calls"] for c in chunks), max(c["peak"] for c in chunks)))
            yield _grammars(out)

    lists = pieces.groupBy("rank").agg(F.array_sort(F.collect_list(F.struct("chunk", "grammar", "n_calls", "peak"))).alias("chunks"))
    return lists.mapInArrow(join, GRAMMARS)


def concatenate(grammars: list[list[sq.Body]]) -> list[sq.Body]:
    """One grammar for the sequences one after the other; equal ones share their rules, neighbours an exponent."""
    rules: dict[int, sq.Body] = {0: []}
    known: dict[bytes, int] = {}
    for g in grammars:
        data = sq.pack(g)
        if data not in known:
            base = len(rules)
            known[data] = base
            for r, body in enumerate(g):
                rules[base + r] = [(s - base if s < 0 else s, n) for s, n in body]
        if rules[0] and rules[0][-1][0] == -known[data]:
            rules[0][-1] = (rules[0][-1][0], rules[0][-1][1] + 1)
        else:
            rules[0].append((-known[data], 1))
    return sq.canonical(rules)


def expand(grammars: DataFrame, block: int = 65_536) -> DataFrame:
    """rank, seq, term of all processes, a block of terminals at a time."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for rank, data in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                buf, at = [], 0
                for t in sq.expand(sq.unpack(data)):
                    buf.append(t)
                    if len(buf) == block:
                        yield _symbols(rank, at, buf)
                        at += len(buf)
                        buf = []
                if buf:
                    yield _symbols(rank, at, buf)

    return grammars.select("rank", "grammar").mapInArrow(run, "rank bigint, seq bigint, term bigint")


def _symbols(rank: int, at: int, terms: list[int]) -> pa.RecordBatch:
    n = len(terms)
    return pa.RecordBatch.from_arrays([pa.array(np.full(n, rank)), pa.array(np.arange(at, at + n)), pa.array(terms, pa.int64())], names=["rank", "seq", "term"])


def window(grammars: DataFrame, lo: int, hi: int) -> DataFrame:
    """rank, seq, term for lo <= seq < hi, without expanding the rest."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for rank, data in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                yield _symbols(rank, lo, sq.window(sq.unpack(data), lo, hi))

    return grammars.select("rank", "grammar").mapInArrow(run, "rank bigint, seq bigint, term bigint")


def rules_of(grammars: DataFrame) -> DataFrame:
    """scope (the process), rule_id, body."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kind = pa.list_(pa.struct([("sym", pa.int64()), ("rep", pa.int64())]))
        for batch in batches:
            scope, ids, bodies = [], [], []
            for rank, data in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                for r, body in enumerate(sq.unpack(data)):
                    scope.append(str(rank))
                    ids.append(r)
                    bodies.append([{"sym": s, "rep": n} for s, n in body])
            yield pa.RecordBatch.from_arrays([pa.array(scope, pa.string()), pa.array(ids, pa.int32()), pa.array(bodies, kind)], names=["scope", "rule_id", "body"])

    return grammars.select("rank", "grammar").mapInArrow(run, RULES)


def stats(grammars: DataFrame) -> DataFrame:
    """rank, n_calls, rules, symbols, depth, max_exponent, bytes, peak."""
    out = "rank bigint, n_calls bigint, rules bigint, symbols bigint, depth bigint, max_exponent bigint, bytes bigint, peak bigint"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for rank, data, n, peak in zip(*(batch.column(k).to_pylist() for k in range(4)), strict=True):
                g = sq.unpack(data)
                rows.append((rank, n, len(g), sum(map(len, g)), sq.depth(g), max((e for b in g for _, e in b), default=0), len(data), peak))
            cols = list(zip(*rows, strict=True)) or [[]] * 8
            yield pa.RecordBatch.from_arrays([pa.array(list(c), pa.int64()) for c in cols], names=[c.split()[0] for c in out.split(", ")])

    return grammars.select("rank", "grammar", "n_calls", "peak").mapInArrow(run, out)


def check(rules: DataFrame) -> DataFrame:
    """What breaks the two properties of folded grammars: kind, scope, what. A pair of neighbours may come once;
    a rule must be used at two places or with an exponent."""
    pairs = rules.select("scope", "rule_id", F.posexplode(F.expr("transform(sequence(1, greatest(size(body) - 1, 1)), i -> named_struct('a', try_element_at(body, i), 'b', try_element_at(body, i + 1)))")).alias("at", "p"))
    pairs = pairs.filter(F.col("p.b").isNotNull())
    # an occurrence that overlaps the one before it (equal symbols in a form without exponents) doesn't count
    before = F.lag("at").over(Window.partitionBy("scope", "p", "rule_id").orderBy("at"))
    twice = pairs.withColumn("close", F.coalesce(F.col("at") - before == 1, F.lit(False))).filter(~F.col("close"))
    twice = twice.groupBy("scope", "p").count().filter("count > 1").select(F.lit("pair").alias("kind"), "scope", F.to_json("p").alias("what"))
    used = rules.select("scope", F.explode("body").alias("x")).filter("x.sym < 0")
    used = used.groupBy("scope", (-F.col("x.sym")).alias("rule_id")).agg(F.sum(F.when(F.col("x.rep") > 1, 2).otherwise(1)).alias("uses"))
    poor = rules.filter("rule_id > 0").join(used, ["scope", "rule_id"], "left").filter("coalesce(uses, 0) < 2")
    return twice.unionByName(poor.select(F.lit("rule").alias("kind"), "scope", F.col("rule_id").cast("string").alias("what")))


def from_rules(rules: DataFrame) -> DataFrame:
    """Rule rows (scope a number) -> rank, grammar."""
    lists = rules.groupBy(F.col("scope").cast("long").alias("rank")).agg(F.collect_list(F.struct("rule_id", "body")).alias("rules"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for rank, rules in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                bodies = {r["rule_id"]: [(x["sym"], x["rep"]) for x in r["body"]] for r in rules}
                out.append((rank, sq.pack(sq.canonical(bodies)), 0, 0))
            yield _grammars(out)

    return lists.mapInArrow(run, GRAMMARS)


def _fold_group(seq, term):
    return sq.pack(sq.fold(int(t) for t in term.to_numpy()[np.argsort(seq.to_numpy(), kind="stable")]))


def fold_sequence():
    """Grouped aggregate (number, terminal) -> grammar bytes, for groups that fit a task."""
    return F.pandas_udf(_fold_group, "binary", F.PandasUDFType.GROUPED_AGG)
