"""Communication patterns on the key tables: each gives calls whose neighbours follow from a process's place.

All are a table of processes, a range of iterations and an explode of neighbours: narrow once the small side is
broadcast, with the call number computed from iteration and slot, so nothing is sorted.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.adapters import params_of, read

NULL_PEER = "null_peer"
EPOCH_US = 1_000_000_000_000


def processes(spark: SparkSession, sf_dir: str, table: str, n: int | None = None) -> DataFrame:
    """rank from the dense keys of a table; n keeps the first n where a pattern needs a shape."""
    key = {"nation": "n_nationkey", "supplier": "s_suppkey", "customer": "c_custkey", "part": "p_partkey"}[table]
    ids = read(spark, sf_dir, table).select(F.col(key).cast("long").alias("rank"))
    return ids if n is None else ids.filter(F.col("rank") < n)


def emit(ranks: DataFrame, iters: int, slots: list[tuple[str, list]], when: Column | None = None) -> DataFrame:
    """Calls of each iteration: slots are (function, parameters) with parameters over rank and it."""
    spark = ranks.sparkSession
    each = F.array(*[F.struct(F.lit(k).alias("slot"), F.lit(func).alias("func"), params_of(params).alias("params")) for k, (func, params) in enumerate(slots)])
    rows = ranks.crossJoin(F.broadcast(spark.range(iters).withColumnRenamed("id", "it")))  # iterations: a fixed range
    if when is not None:
        rows = rows.filter(when)
    rows = rows.select("rank", "it", F.explode(each).alias("c"))
    return rows.select(
        "rank",
        (F.col("it") * len(slots) + F.col("c.slot")).alias("seq"),
        F.lit("0").alias("tid_raw"),
        F.col("c.func").alias("func"),
        F.col("c.params").alias("params"),
        (F.col("it") * 1000 + F.col("c.slot")).cast("long").alias("t_start_us"),
        F.lit(1.0).alias("dur"),
    )


def _peer(at: Column, inside: Column | None = None) -> Column:
    return at.cast("string") if inside is None else F.when(inside, at.cast("string")).otherwise(NULL_PEER)


def _p2p(func: str, peer: Column, size="64", tag="0") -> tuple[str, list]:
    size = size if isinstance(size, str) else size
    return func, [("peer", "rank", "in", peer), ("tag", "tag", "in", tag), ("size", "value", "in", size)]


def mesh2d(ranks: DataFrame, rows: int, cols: int, iters: int = 10, wrap: bool = False, blocking: bool = False) -> DataFrame:
    """Five-point stencil: non-blocking sends and receives with the four neighbours, then a wait for all."""
    r, c = F.floor(F.col("rank") / cols), F.col("rank") % cols
    slots = []
    for dr, dc in ((-1, 0), (1, 0), (0, -1), (0, 1)):
        if wrap:
            peer = _peer(F.pmod(r + dr, F.lit(rows)) * cols + F.pmod(c + dc, F.lit(cols)))
        else:
            peer = _peer(F.col("rank") + dr * cols + dc, (r + dr).between(0, rows - 1) & (c + dc).between(0, cols - 1))
        slots += [_p2p("recv" if blocking else "irecv", peer), _p2p("send" if blocking else "isend", peer)]
    if not blocking:
        slots.append(("waitall", [("count", "value", "in", "8")]))
    return emit(ranks, iters, slots)


def mesh3d(ranks: DataFrame, x: int, y: int, z: int, iters: int = 10) -> DataFrame:
    """Seven-point stencil with periodic borders."""
    i, j, k = F.floor(F.col("rank") / (y * z)), F.floor(F.col("rank") / z) % y, F.col("rank") % z
    slots = []
    for d in ((-1, 0, 0), (1, 0, 0), (0, -1, 0), (0, 1, 0), (0, 0, -1), (0, 0, 1)):
        at = F.pmod(i + d[0], F.lit(x)) * (y * z) + F.pmod(j + d[1], F.lit(y)) * z + F.pmod(k + d[2], F.lit(z))
        slots += [_p2p("irecv", _peer(at)), _p2p("isend", _peer(at))]
    return emit(ranks, iters, [*slots, ("waitall", [("count", "value", "in", "12")])])


def micro(ranks: DataFrame, kind: str, iters: int = 10) -> DataFrame:
    """latency (ping-pong of pairs), bandwidth (growing sizes), collective."""
    if kind == "collective":
        return emit(ranks, iters, [("barrier", []), ("allreduce", [("size", "value", "in", "64")]), ("bcast", [("root", "value", "in", "0"), ("size", "value", "in", "64")])])
    peer = _peer(F.col("rank").bitwiseXOR(F.lit(1)))
    size = "64" if kind == "latency" else F.pow(F.lit(2), F.col("it") % 8).cast("long")
    return emit(ranks, iters, [_p2p("send", peer, size), _p2p("recv", peer, size)])


def collectives(ranks: DataFrame, iters: int = 54) -> DataFrame:
    """Three collectives over and over."""
    return emit(ranks, iters, [("alltoall", [("size", "value", "in", "4096")]), ("reduce", [("root", "value", "in", "0"), ("size", "value", "in", "16")]), ("bcast", [("root", "value", "in", "0"), ("size", "value", "in", "16")])])


def sweep(ranks: DataFrame, rows: int, cols: int, iters: int = 10) -> DataFrame:
    """A wave over the mesh: receive from north and west, send to south and east, and back."""
    r, c = F.floor(F.col("rank") / cols), F.col("rank") % cols
    at = lambda dr, dc: _peer(F.col("rank") + dr * cols + dc, (r + dr).between(0, rows - 1) & (c + dc).between(0, cols - 1))
    return emit(ranks, iters, [_p2p("recv", at(-1, 0)), _p2p("irecv", at(0, -1)), ("wait", []), _p2p("send", at(1, 0)), _p2p("send", at(0, 1)), _p2p("recv", at(1, 0)), _p2p("send", at(-1, 0))])


def multipart(ranks: DataFrame, sides: list[int], iters: int = 10, vary: bool = False) -> DataFrame:
    """Successor and predecessor in three directions for each of side stages; vary: sizes by place and stage. Meshes of
    the given sides lie one after another, and again from the start behind the last."""
    mesh = mesh_of(F.col("rank"), sides)
    side, at = mesh["side"], mesh["at"]
    stage, last = F.col("it") % side, side * side
    peer = lambda d: _peer(F.col("rank") - at + F.pmod(at + d, last))
    slots = []
    for d in (F.lit(1), side, side + 1):
        size = ((at * 7 + stage * 3) % 5 + 1) * 64 if vary else F.lit(320)
        slots.append(_p2p("isend", peer(d), size))
        slots.append(_p2p("irecv", peer(-d), F.lit(320)))
    return emit(ranks, iters * max(sides), [*slots, ("waitall", [("count", "value", "in", "6")])], F.col("it") < iters * side)


def mesh_of(rank: Column, sides: list[int]) -> Column:
    """side, at: the mesh that a process belongs to if meshes of the given sides lie one after another, and its place there."""
    place, lo, found = rank % sum(s * s for s in sides), 0, None
    for s in sides:
        here = F.struct(F.lit(s).cast("long").alias("side"), (place - lo).alias("at"))
        found = F.when(place < lo + s * s, here) if found is None else found.when(place < lo + s * s, here)
        lo += s * s
    return found


def transpose(ranks: DataFrame, side: int, iters: int = 10) -> DataFrame:
    """Each process exchanges with the one at the transposed place."""
    return emit(ranks, iters, [_p2p("sendrecv", _peer((F.col("rank") % side) * side + F.floor(F.col("rank") / side)))])


def multilevel(ranks: DataFrame, n: int, iters: int = 10) -> DataFrame:
    """On a ring, neighbours at distance 2 ** level at each level."""
    slots, level = [], 0
    while 2**level < n:
        for sign in (1, -1):
            slots.append(_p2p("sendrecv", _peer(F.pmod(F.col("rank") + sign * 2**level, F.lit(n))), "64", str(level)))
        level += 1
    return emit(ranks, iters, slots)


def ring(ranks: DataFrame, n: int, iters: int = 10) -> DataFrame:
    """A closed line without refinement: two displacements, but for the two ends."""
    return emit(ranks, iters, [_p2p("sendrecv", _peer(F.pmod(F.col("rank") + 1, F.lit(n)))), _p2p("sendrecv", _peer(F.pmod(F.col("rank") - 1, F.lit(n))))])


def refining_mesh(steps: DataFrame, rows: int, cols: int, levels: int = 4) -> DataFrame:
    """A wrapped mesh that refines: steps (rank, step, epoch) exchange with the next place of their row and column, as
    far away as the epoch's level says (one more each epoch, from the start again after the last level). An epoch
    begins at a multiple of EPOCH_US."""
    r, c = F.floor(F.col("rank") / cols), F.col("rank") % cols
    far = 1 + F.col("epoch") % levels
    slots = [
        _p2p("sendrecv", _peer(r * cols + F.pmod(c + far, F.lit(cols)))),
        _p2p("sendrecv", _peer(F.pmod(r + far, F.lit(rows)) * cols + c)),
    ]
    each = F.array(*[F.struct(F.lit(k).alias("slot"), F.lit(func).alias("func"), params_of(params).alias("params")) for k, (func, params) in enumerate(slots)])
    out = steps.select("rank", "step", "epoch", F.explode(each).alias("c"))
    seq = F.col("step") * len(slots) + F.col("c.slot")
    return out.select("rank", seq.alias("seq"), F.lit("0").alias("tid_raw"), "c.func", "c.params", (F.col("epoch") * EPOCH_US + seq).cast("long").alias("t_start_us"), F.lit(1.0).alias("dur"))


def refining(ranks: DataFrame, n: int, iters: int = 40, epoch: int = 10) -> DataFrame:
    """A ring whose second neighbour moves on once an epoch, like a mesh that refines now and then."""
    e = F.floor(F.col("it") / epoch)
    return emit(ranks, iters, [_p2p("sendrecv", _peer(F.pmod(F.col("rank") + 1, F.lit(n)))), _p2p("sendrecv", _peer(F.pmod(F.col("rank") + 2 + e, F.lit(n))))])


def tree_parents(n: int) -> dict[int, int]:
    """Gather tree over [0, n): a range sends from its middle to its start, halved again and again."""
    parent, work = {}, [(0, n)]
    while work:
        lo, hi = work.pop()
        half = (hi - lo) // 2
        if half:
            parent[lo + half] = lo
            work += [(lo, lo + half), (lo + half, hi)]
    return parent


def tree(ranks: DataFrame, n: int, iters: int = 10) -> DataFrame:
    """Gather to process 0 and scatter back along the tree."""
    parent = tree_parents(n)
    spark = ranks.sparkSession
    links = spark.createDataFrame([(c, p) for c, p in parent.items()], "child bigint, parent bigint")
    kids = links.groupBy(F.col("parent").alias("rank")).agg(F.array_sort(F.collect_list("child")).alias("kids"))
    at = ranks.join(F.broadcast(links.withColumnRenamed("child", "rank")), "rank", "left").join(F.broadcast(kids), "rank", "left")  # one row a process of the tree
    none = F.array().cast("array<bigint>")
    ups = F.transform(F.coalesce("kids", none), lambda k: F.struct(F.lit("recv").alias("func"), k.alias("peer")))
    own = F.when(F.col("parent").isNotNull(), F.array(F.struct(F.lit("send").alias("func"), F.col("parent").alias("peer")), F.struct(F.lit("recv").alias("func"), F.col("parent").alias("peer")))).otherwise(F.array().cast("array<struct<func:string,peer:bigint>>"))
    downs = F.transform(F.coalesce("kids", none), lambda k: F.struct(F.lit("send").alias("func"), k.alias("peer")))
    rows = at.select("rank", F.concat(ups, own, downs).alias("cs")).crossJoin(F.broadcast(spark.range(iters).withColumnRenamed("id", "it")))
    rows = rows.select("rank", "it", F.size("cs").alias("n"), F.posexplode("cs").alias("slot", "c"))
    return rows.select("rank", (F.col("it") * F.col("n") + F.col("slot")).alias("seq"), F.lit("0").alias("tid_raw"), F.col("c.func").alias("func"), params_of([("peer", "rank", "in", F.col("c.peer"))]).alias("params"), F.col("it").alias("t_start_us"), F.lit(1.0).alias("dur"))


def fan(ranks: DataFrame) -> DataFrame:
    """Everyone sends to process 0 and receives from it."""
    return emit(ranks.filter("rank > 0"), 1, [_p2p("send", _peer(F.lit(0))), _p2p("recv", _peer(F.lit(0)))])


def with_phases(ranks: DataFrame, n: int, iters: int = 10) -> DataFrame:
    """Start-up (fan), marks around the solve phase (tree), end (fan)."""
    first, solve, last = fan(ranks), tree(ranks, n, iters), fan(ranks)
    big = 1_000_000
    mark = lambda name, seq: ranks.select("rank", F.lit(seq).cast("long").alias("seq"), F.lit("0").alias("tid_raw"), F.lit(name).alias("func"), params_of([]).alias("params"), F.lit(0).cast("long").alias("t_start_us"), F.lit(0.0).alias("dur"))
    out = first.unionByName(mark("trace.on", big)).unionByName(solve.withColumn("seq", F.col("seq") + 2 * big)).unionByName(mark("trace.off", 3 * big))
    return out.unionByName(last.withColumn("seq", F.col("seq") + 4 * big))


def side_of(n: int) -> int:
    return max(1, int(n**0.5))
