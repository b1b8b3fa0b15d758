"""Symbols instead of values that differ from run to run: threads, handles, requests, groups, buffers, peers."""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.storage import cut, numbered
from ..schema import SENTINELS

LEVELS = ("single", "funneled", "serialized", "multiple")


def threads(calls: DataFrame, level: str = "multiple") -> DataFrame:
    """Adds tid: threads of a process numbered in order of their first call. Below "multiple", a process has to
    keep to its level: one thread that calls (single, funneled)."""
    if level not in LEVELS:
        raise ValueError(f"unknown thread level {level!r}")
    first = calls.groupBy("rank", "tid_raw").agg(F.min("seq").alias("at"))
    ids = first.select("rank", "tid_raw", (F.dense_rank().over(Window.partitionBy("rank").orderBy("at")) - 1).cast("long").alias("tid"))
    return calls.join(ids, ["rank", "tid_raw"])


def thread_levels(calls: DataFrame) -> DataFrame:
    """rank, n_threads, level: the lowest level that the process's calls fit."""
    found = calls.groupBy("rank").agg(F.countDistinct("tid_raw").alias("n_threads"))
    return found.withColumn("level", F.when(F.col("n_threads") <= 1, "single").otherwise("serialized"))


def handles(lifetimes: DataFrame, *pool: str) -> DataFrame:
    """Lifetimes (pool columns, obj, born, died; died may be null) with sym: the smallest id of the pool that is free
    when the object is born. Deaths at the time of a birth come first. One sorted pass a pool; memory holds the
    pool's live objects."""
    pool = pool or ("rank", "otype")
    key = F.xxhash64(*pool)
    births = lifetimes.select(key.alias("pool"), "obj", F.col("born").alias("t"), F.lit(1).alias("birth"), "born", "died")
    deaths = lifetimes.filter("died is not null").select(key.alias("pool"), "obj", F.col("died").alias("t"), F.lit(0).alias("birth"), "born", "died")
    rows = births.unionByName(deaths).repartition("pool").sortWithinPartitions("pool", "t", "birth", "obj")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, free, used, live = None, [], 0, {}
        for batch in batches:
            keys, objs, syms = [], [], []
            for pool_key, obj, birth in zip(*(batch.column(k).to_pylist() for k in (0, 1, 3)), strict=True):
                if pool_key != now:
                    now, free, used, live = pool_key, [], 0, {}
                if birth:
                    sym = heapq.heappop(free) if free else used
                    used = max(used, sym + 1)
                    live[obj] = sym
                    keys.append(pool_key)
                    objs.append(obj)
                    syms.append(sym)
                elif obj in live:
                    heapq.heappush(free, live.pop(obj))
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in (keys, objs, syms)], names=["pool", "obj", "sym"])

    ids = rows.mapInArrow(run, "pool bigint, obj bigint, sym bigint")
    return lifetimes.withColumn("pool", key).join(ids, ["pool", "obj"]).drop("pool")


def requests(lifetimes: DataFrame, pool: str = "signature") -> DataFrame:
    """Request ids out of a pool for each creating signature of a process (sig), or one pool a process."""
    if pool not in ("signature", "shared"):
        raise ValueError(f"unknown pool {pool!r}")
    return handles(lifetimes, "rank", "sig") if pool == "signature" else handles(lifetimes, "rank")


def link_uses(creations: DataFrame, uses: DataFrame) -> DataFrame:
    """Uses (rank, otype, addr, t) with created: when the object at that address was made (the latest creation at or
    before the use; null: a built-in or unknown). One sort, no inequality join."""
    rows = creations.select("rank", "otype", "addr", "t", F.lit(0).alias("use"), F.col("t").alias("made")).unionByName(
        uses.select("rank", "otype", "addr", "t", F.lit(1).alias("use"), F.lit(None).cast("bigint").alias("made")))
    upto = Window.partitionBy("rank", "otype", "addr").orderBy("t", "use").rowsBetween(Window.unboundedPreceding, 0)
    return rows.withColumn("created", F.last("made", ignorenulls=True).over(upto)).filter("use = 1").select("rank", "otype", "addr", "t", "created")


def constants(names: dict[str, str], value: Column, otherwise: Column) -> Column:
    """Built-in objects keep their own name."""
    table = F.create_map(*[F.lit(x) for kv in names.items() for x in kv]) if names else F.create_map().cast("map<string,string>")
    return F.coalesce(F.try_element_at(table, value), otherwise)


def groups(memberships: DataFrame, max_rounds: int = 1000) -> DataFrame:
    """memberships (group_inst, created, rank) -> group_inst, sym: an id all members agree on, one more than the
    largest that any of them has used before. Independent groups settle in the same round; rounds are as many as the
    longest chain of groups with common members."""
    order = Window.partitionBy("rank").orderBy("created", "group_inst")
    links = cut(memberships.select("group_inst", F.lag("group_inst").over(order).alias("before")))
    now = cut(links.select("group_inst").distinct().withColumn("sym", F.lit(0).cast("long")))
    links = links.filter("before is not null").distinct()
    for _ in range(max_rounds):
        told = links.join(now.withColumnRenamed("group_inst", "before"), "before").groupBy("group_inst").agg((F.max("sym") + 1).alias("least"))
        new = cut(now.join(told, "group_inst", "left").select("group_inst", F.coalesce("least", "sym").alias("sym"), (F.coalesce("least", "sym") != F.col("sym")).alias("moved")))
        if new.filter("moved").isEmpty():
            return new.drop("moved")
        now = new.drop("moved")
    raise RuntimeError("group ids did not settle")


def intergroups(left: DataFrame, right: DataFrame) -> DataFrame:
    """Groups of two sides: all members of both agree."""
    return groups(left.unionByName(right).distinct())


def deferred(creations: DataFrame, completions: DataFrame) -> DataFrame:
    """Creations that don't block (rank, req, t): known_at is the completing call of the request, null if none came."""
    from .analysis import match_requests

    return match_requests(creations, completions).withColumnRenamed("t_end", "known_at")


def deferred_groups(memberships: DataFrame, completions: DataFrame, uses: DataFrame) -> DataFrame:
    """Ids of groups whose creation doesn't block: memberships (group_inst, created, rank, req), completions (rank,
    req, t), uses (rank, group_inst, t). The id is agreed as for any group, but a member knows it from the first call
    that completes its request. Uses with known_at, sym and back_filled: whether the use came before the id was known,
    so that its record is completed afterwards. A use whose request never completes keeps a null sym."""
    agreed = groups(memberships.select("group_inst", "created", "rank"))
    known = completions.groupBy("rank", "req").agg(F.min("t").alias("known_at"))
    member = memberships.select("group_inst", "rank", "req").distinct().join(known, ["rank", "req"]).join(agreed, "group_inst")
    out = uses.join(member.select("rank", "group_inst", "known_at", "sym"), ["rank", "group_inst"], "left")
    return out.select(*uses.columns, "known_at", "sym", (F.col("t") < F.col("known_at")).alias("back_filled"))


def buffers(ptrs: DataFrame, segments: DataFrame, width: int, displacement: bool = True, how: str = "inner") -> DataFrame:
    """Pointers (space, addr, ...) in live segments (space, device, seg, base, len): adds seg, device, disp. Addresses
    are cut into bins of a width; a segment is in each bin it touches, so the join is a hash join."""
    bins = segments.filter("len > 0").withColumn("bin", F.explode(F.sequence(F.floor(F.col("base") / width), F.floor((F.col("base") + F.col("len") - 1) / width))))
    p, s = ptrs.withColumn("bin", F.floor(F.col("addr") / width)).alias("p"), bins.alias("s")
    inside = (F.col("p.space") == F.col("s.space")) & (F.col("p.bin") == F.col("s.bin")) & (F.col("p.addr") >= F.col("s.base")) & (F.col("p.addr") < F.col("s.base") + F.col("s.len"))
    own = [F.col(f"p.{c}") for c in ptrs.columns]
    if how == "left_anti":
        return p.join(s, inside, how).select(*own)
    more = [F.col("s.seg"), F.col("s.device")] + ([(F.col("p.addr") - F.col("s.base")).alias("disp")] if displacement else [])
    return p.join(s, inside, how).select(*own, *more)


def stack_vars(outside: DataFrame) -> DataFrame:
    """Pointers (space, addr, at) in no segment: addresses numbered by first access; a length of 1 is assumed."""
    first = outside.groupBy("space", "addr").agg(F.min("at").alias("first_at"))
    return numbered(first, "sym", "first_at", "space", "addr").withColumn("len", F.lit(1))


def overlap_counts(bufs: DataFrame, length: int) -> DataFrame:
    """seg, pairs: how many pairs of buffers (seg, disp) of equal length overlap. Equal places are counted once and
    weighted, so a busy place is one row; the places that begin inside a buffer are added up by a window over
    displacements, so no pair is formed."""
    at = bufs.groupBy("seg", "disp").agg(F.count("*").alias("n"))
    inside = F.sum("n").over(Window.partitionBy("seg").orderBy("disp").rangeBetween(1, length - 1)) if length > 1 else F.lit(0)
    pairs = F.col("n") * F.coalesce(inside, F.lit(0)) + F.expr("n * (n - 1) div 2")
    return at.select("seg", pairs.alias("pairs")).groupBy("seg").agg(F.sum("pairs").cast("long").alias("pairs"))


def overlaps(a: DataFrame, b: DataFrame, displacement: bool = True) -> DataFrame:
    """Pairs of buffers (id, seg, disp, len) that overlap; without displacements, pairs of one segment may."""
    on = (F.col("a.seg") == F.col("b.seg")) & (F.col("a.id") < F.col("b.id"))
    if displacement:
        on = on & (F.col("a.disp") < F.col("b.disp") + F.col("b.len")) & (F.col("b.disp") < F.col("a.disp") + F.col("a.len"))
    return a.alias("a").join(b.alias("b"), on).select(F.col("a.id").alias("a"), F.col("b.id").alias("b"), F.col("a.seg").alias("seg"))


def lifetimes_of(mem_calls: DataFrame) -> DataFrame:
    """Allocation calls (rank, base, seq, func: alloc, alloc_zero, resize, free) -> rank, base, born_seq, died_seq,
    born_by: an allocation lives until the next call on its base; a resize ends one life and begins another."""
    nxt = F.lead("seq").over(Window.partitionBy("rank", "base").orderBy("seq"))
    return mem_calls.withColumn("died_seq", nxt).filter("func <> 'free'").select("rank", "base", F.col("seq").alias("born_seq"), "died_seq", F.col("func").alias("born_by"))


def relative_value(value: Column, rank: Column) -> Column:
    """A value as its distance from the caller; sentinels stay."""
    return F.when(value.isin(*SENTINELS) | value.isNull(), value).otherwise((value.cast("long") - rank).cast("string"))


def relative(calls: DataFrame, kinds: tuple[str, ...] = ("rank",), enabled: bool = True) -> DataFrame:
    """Parameters of the given kinds relative to the calling process."""
    if not enabled:
        return calls
    moved = F.transform("params", lambda p: p.withField("val", F.when(p["kind"].isin(*kinds), relative_value(p["val"], F.col("rank"))).otherwise(p["val"])))
    return calls.withColumn("params", moved)


def absolute(params: Column, kinds: Column, rank: Column) -> Column:
    """The inverse for decoded parameters (name, val) with their kinds in a list of the same order."""
    back = lambda p, k: p.withField("val", F.when((k == "rank") & ~p["val"].isin(*SENTINELS), (p["val"].cast("long") + rank).cast("string")).otherwise(p["val"]))
    return F.zip_with(params, kinds, back)


def relative_auto(calls: DataFrame, kinds: tuple[str, ...] = ("rank",)) -> tuple[DataFrame, DataFrame]:
    """Per function and parameter, whichever form has fewer values: (calls, decisions func, name, n_absolute,
    n_relative, use_relative). Ties stay absolute. Not in the paper, which leaves the question open."""
    each = calls.select("rank", "func", F.explode(F.filter("params", lambda p: p["kind"].isin(*kinds))).alias("p"))
    found = each.groupBy("func", F.col("p.name").alias("name")).agg(
        F.countDistinct("p.val").alias("n_absolute"), F.countDistinct(relative_value(F.col("p.val"), F.col("rank"))).alias("n_relative"))
    found = cut(found.withColumn("use_relative", F.col("n_relative") < F.col("n_absolute")))
    chosen = found.filter("use_relative").groupBy("func").agg(F.collect_set("name").alias("names"))  # a row a function
    use = lambda p: p["kind"].isin(*kinds) & F.array_contains(F.coalesce("names", F.array().cast("array<string>")), p["name"])
    moved = F.transform("params", lambda p: p.withField("val", F.when(use(p), relative_value(p["val"], F.col("rank"))).otherwise(p["val"])))
    return calls.join(chosen, "func", "left").withColumn("params", moved).drop("names"), found


def type_bytes(ctors: DataFrame, max_depth: int = 64) -> DataFrame:
    """Constructors (id, count, old: id or null, unit bytes of a built-in) -> id, bytes; nested types by rounds."""
    done = cut(ctors.filter("old is null").select("id", (F.col("count") * F.col("unit")).alias("bytes")))
    last = done
    for _ in range(max_depth):
        more = cut(ctors.filter("old is not null").join(last.toDF("old", "inner"), "old").select("id", (F.col("count") * F.col("inner")).alias("bytes")))
        if more.isEmpty():
            return done
        done, last = done.unionByName(more), more
    raise RuntimeError("types are nested too deep")


