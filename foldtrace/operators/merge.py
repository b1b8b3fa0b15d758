"""Joining the grammars of all processes into one."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import sequitur as sq
from ..functions.storage import cut, numbered
from .grammar import concatenate, _grammars


def unique_grammars(grammars: DataFrame) -> DataFrame:
    """gid, grammar, n_calls, ranks: each different grammar once, numbered by its smallest process. Equal bytes are
    equal sequences, so nothing has to be expanded to compare."""
    found = grammars.groupBy("grammar").agg(F.min("rank").alias("first_rank"), F.first("n_calls").alias("n_calls"), F.count("*").alias("ranks"))
    return numbered(found, "gid", "first_rank").select("gid", "grammar", "n_calls", "ranks", "first_rank")


def rank_map(grammars: DataFrame, unique: DataFrame) -> DataFrame:
    """rank_lo, rank_hi, gid: neighbouring processes (in dense order) with one grammar in one row."""
    owner = numbered(grammars.select("rank", F.sha2(F.col("grammar"), 256).alias("h")), "at", "rank").join(unique.select("gid", F.sha2(F.col("grammar"), 256).alias("h")), "h").select("at", "rank", "gid")
    mark = owner.withColumn("island", F.col("at") - F.row_number().over(Window.partitionBy("gid").orderBy("at")))
    return mark.groupBy("gid", "island").agg(F.min("rank").alias("rank_lo"), F.max("rank").alias("rank_hi"), F.count("*").alias("n")).select("rank_lo", "rank_hi", "n", "gid")


def _one(rank: int, rules: list[sq.Body], n: int) -> pa.RecordBatch:
    return _grammars([(rank, sq.pack(rules), n, 0)])


def pairwise(grammars: DataFrame, check: bool = True) -> DataFrame:
    """All processes' grammars under one root by log2 phases of neighbours; equal neighbours become an exponent.
    check=False keeps a copy of the rules for every process (the baseline without the identity check)."""
    top = grammars.agg(F.max("rank").alias("m")).head()["m"] or 0
    now = grammars.select(F.col("rank").alias("group"), F.col("rank"), "grammar", "n_calls", "peak")

    def join(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for group, parts in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                gs = [sq.unpack(p["grammar"]) for p in parts]
                rules = concatenate_roots(gs, check)
                out.append((group, sq.pack(rules), sum(p["n_calls"] for p in parts), 0))
            yield _grammars(out)

    first = True
    for _ in range(max(1, int(top).bit_length())):
        lists = now.groupBy(F.shiftright("group", 1).alias("group")).agg(F.array_sort(F.collect_list(F.struct("group", "grammar", "n_calls"))).alias("parts"))
        if first:  # leaves become rules of their own, so that a process's rule can be found under the root
            lists, first = lists, False
        now = lists.mapInArrow(join, "rank bigint, grammar binary, n_calls bigint, peak bigint").withColumnRenamed("rank", "group")
        now = cut(now)
    return now.select(F.col("group").alias("rank"), "grammar", "n_calls", "peak")


def concatenate_roots(grammars: list[list[sq.Body]], check: bool) -> list[sq.Body]:
    """The sequences one after the other: roots joined into one, all other rules kept, equal rules once if check."""
    if check:
        return concatenate(grammars)
    rules: dict[int, sq.Body] = {0: []}
    for g in grammars:
        base = len(rules)
        for r, body in enumerate(g):
            rules[base + r] = [(s - base if s < 0 else s, n) for s, n in body]
        rules[0].append((-base, 1))
    return sq.canonical(rules)


def offsets(unique: DataFrame, ranks: DataFrame) -> DataFrame:
    """The merged grammar in one step, as rows scope, rule_id, body: each different grammar's rules shifted by a
    prefix sum of rule counts, and a root of (grammar, processes in a row)."""
    from .grammar import rules_of

    rows = rules_of(unique.select(F.col("gid").alias("rank"), "grammar"))
    counts = rows.groupBy(F.col("scope").cast("long").alias("gid")).agg(F.count("*").alias("n"))
    counts = numbered(counts, "at", "gid")
    shift = F.sum("n").over(Window.orderBy("gid").rowsBetween(Window.unboundedPreceding, -1))  # one row a different grammar
    shifts = cut(counts.select("gid", (F.coalesce(shift, F.lit(0)) + 1).alias("base")))
    moved = rows.withColumn("gid", F.col("scope").cast("long")).join(shifts, "gid")
    body = F.transform("body", lambda x: F.struct(F.when(x["sym"] < 0, x["sym"] - F.col("base")).otherwise(x["sym"]).alias("sym"), x["rep"].alias("rep")))
    moved = moved.select(F.lit("global").alias("scope"), (F.col("base") + F.col("rule_id")).cast("int").alias("rule_id"), body.alias("body"))
    root = ranks.join(shifts, "gid").agg(F.array_sort(F.collect_list(F.struct("rank_lo", "base", "n"))).alias("xs"))
    root = root.select(F.lit("global").alias("scope"), F.lit(0).alias("rule_id"), F.transform("xs", lambda x: F.struct((-x["base"]).alias("sym"), x["n"].alias("rep"))).alias("body"))
    return root.unionByName(moved)


def final_pass(unique: DataFrame, max_bytes: int = 1_000_000, buckets: int = 1) -> DataFrame:
    """One more folding over the rules of different grammars, which share what they have in common: bodies run
    through one induction, parted by symbols that never repeat. Serial for one bucket; above max_bytes of packed grammars, or with
    buckets, grammars are dealt to buckets by hash and each is folded by itself. Gives bucket, gids, grammar whose
    root's symbols are the input grammars in order; a bucket that would not shrink stays as it was."""
    total = unique.agg(F.sum(F.length("grammar")).alias("n")).head()["n"] or 0
    buckets = max(buckets, -(-total // max_bytes))
    dealt = unique.withColumn("bucket", F.pmod(F.xxhash64("grammar"), F.lit(int(buckets))))
    lists = dealt.groupBy("bucket").agg(F.array_sort(F.collect_list(F.struct("gid", "grammar"))).alias("gs"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for bucket, gs in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                rules = refold([sq.unpack(g["grammar"]) for g in gs])
                out.append((bucket, [g["gid"] for g in gs], sq.pack(rules), sum(len(g["grammar"]) for g in gs)))
            cols = list(zip(*out, strict=True)) or [[]] * 4
            types = [pa.int64(), pa.list_(pa.int64()), pa.binary(), pa.int64()]
            yield pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(cols, types, strict=True)], names=["bucket", "gids", "grammar", "bytes_before"])

    return lists.mapInArrow(run, "bucket bigint, gids array<bigint>, grammar binary, bytes_before bigint")


def refold(grammars: list[list[sq.Body]]) -> list[sq.Body]:
    """A grammar whose root lists the given ones in order, with their common parts in shared rules."""
    plain: dict[int, sq.Body] = {0: []}
    for g in grammars:
        base = len(plain)
        for r, body in enumerate(g):
            plain[base + r] = [(s - base if s < 0 else s, n) for s, n in body]
        plain[0].append((-base, 1))
    top = max([0, *(s for b in plain.values() for s, _ in b)]) + 1
    n = len(plain)
    # old rule r is the terminal top + r while folding; separators come after all of them
    folder = sq.Folder()
    for r in range(1, n):
        for s, e in plain[r]:
            folder.feed(top - s if s < 0 else s, e)
        folder.feed(top + n + r)
    inner = {r: folder.body(r) for r in folder.guard}
    out: dict[int, sq.Body] = {0: [(-r, 1) for r in [-x for x, _ in plain[0]]]}
    place = lambda s: s if 0 <= s < top else top - s if s >= top else s - n
    at, body = 1, []
    for s, e in inner[0]:
        if s == top + n + at:
            out[at] = body
            at, body = at + 1, []
        else:
            body.append((place(s), e))
    for r, b in inner.items():
        if r:
            out[r + n] = [(place(s), e) for s, e in b]
    new, old = sq.canonical(out), sq.canonical(plain)
    return new if len(sq.pack(new)) < len(sq.pack(old)) else old


def parts(passed: DataFrame) -> DataFrame:
    """gid, grammar: the input grammars out of a final pass."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for gids, data in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                rules = sq.unpack(data)
                for gid, (s, _) in zip(gids, rules[0], strict=True):
                    own = dict(enumerate(rules))
                    own[0], own[len(rules)] = [(s, 1)], []
                    out.append((gid, sq.pack(sq.canonical(own)), 0, 0))
            yield _grammars(out)

    return passed.select("gids", "grammar").mapInArrow(run, "rank bigint, grammar binary, n_calls bigint, peak bigint").withColumnRenamed("rank", "gid").select("gid", "grammar")


def relabel(grammars: DataFrame, mapping: DataFrame) -> DataFrame:
    """Grammars over local terminals -> over global ones; mapping: rank, local_term, global_term."""
    tables = mapping.groupBy("rank").agg(F.map_from_entries(F.collect_list(F.struct("local_term", "global_term"))).alias("table"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for rank, data, n, peak, table in zip(*(batch.column(k).to_pylist() for k in range(5)), strict=True):
                to = dict(table)
                out.append((rank, sq.pack([[(to[s] if s >= 0 else s, e) for s, e in b] for b in sq.unpack(data)]), n, peak))
            yield _grammars(out)

    return grammars.join(tables, "rank").select("rank", "grammar", "n_calls", "peak", "table").mapInArrow(run, "rank bigint, grammar binary, n_calls bigint, peak bigint")


def decode(unique: DataFrame, ranks: DataFrame, only: list[int] | None = None) -> DataFrame:
    """rank, seq, term of all processes, or of those given: a process's rows need its own grammar only."""
    from .grammar import expand

    each = ranks.filter("n > 0").select("gid", F.explode("ranks").alias("rank"))
    if only is not None:
        each = each.filter(F.col("rank").isin(only))
    return expand(each.join(unique.select("gid", "grammar"), "gid").select("rank", "grammar"))


def owners(grammars: DataFrame, unique: DataFrame) -> DataFrame:
    """gid, n, ranks: which processes own each grammar (long lists are split by the hash of the process)."""
    h = F.sha2(F.col("grammar"), 256)
    own = grammars.select("rank", h.alias("h")).join(unique.select("gid", h.alias("h")), "h")
    return own.groupBy("gid", F.pmod(F.xxhash64("rank"), F.lit(64)).alias("part")).agg(F.count("*").alias("n"), F.array_sort(F.collect_list("rank")).alias("ranks"))
