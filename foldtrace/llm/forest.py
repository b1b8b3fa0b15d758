"""Near duplicates by an LSH forest of MinHash signatures, links confirmed on full shingle sets.

Documents with equal shingle sets become one node. Each tree of the forest is a sorted order of all nodes by a
run of ``deepest`` MinHash values of its own; the orders are sorted by range over the cluster, ties by id, so no
prefix that many nodes share meets in one task.

1. A node's neighbours in each order share the longest prefixes with it. Neighbours with at least ``depth``
   values in common are candidates: a sparse region is searched at that depth, and the denser a region is, the
   deeper the prefixes that bring two nodes together. The candidate of a node with the longest prefixes over all
   trees is confirmed first, then those that would join two components found so far.
2. A region is all nodes that share the first ``depth`` values in a tree. Nodes of regions that still hold several
   components are searched without loss (``overlaps``): two sets that are similar enough share a shingle among the
   rarest few of each, and pairs of different components that do are confirmed. Documents with a long passage in
   common share only frequent shingles, so they don't meet there.

So every pair that shares a region in any tree is linked if it is similar enough, or already in one component.
A link is confirmed on the whole sets of both texts. Texts of nodes with candidates are shuffled by
candidate, in groups of bounded size with the first node's text sent to each. With the default 20 trees of
depth 5, a pair with a similarity of 0.85 shares no region with a chance of 8 in a million (at 0.8 and
depth 4: 3 in 100,000).

Defined cases: null and empty texts have no shingles and are linked with nothing; texts of fewer words than
a shingle are one shingle; equal sets are linked whatever the texts; rows with the same id are one node with
all their sets; a null id stands alone; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import frozen, in_slices, partitions, rows_with
from .graph import components, unplaced

_LOW = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))
_MIX = np.uint64(0x9E3779B97F4A7C15)


class _WordKeys(dict):
    """64-bit keys of words, remembered up to a bound."""

    def __missing__(self, word: bytes) -> int:
        import xxhash

        if len(self) > 100_000:
            self.clear()
        self[word] = k = xxhash.xxh3_64_intdigest(word)
        return k


def _scramble(x: np.ndarray) -> np.ndarray:
    x = x * _MIX
    return x ^ (x >> np.uint64(29))


def shingle_sets(texts: list[str | None], words: int, keys: _WordKeys) -> list[np.ndarray]:
    """The sorted distinct shingle keys of each text."""
    out = []
    get = keys.__getitem__
    for text in texts:
        found = (text or "").encode("utf-8", "surrogatepass").translate(_LOW).split()
        w = np.fromiter(map(get, found), dtype=np.uint64, count=len(found))
        width = min(words, len(w))
        if not width:
            out.append(w)
            continue
        h = np.full(len(w) - width + 1, width, dtype=np.uint64)
        for k in range(width):
            h = _scramble(h ^ w[k : len(w) - width + 1 + k])
        out.append(np.unique(h))
    return out


def _seeds(n: int) -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.default_rng(20240229)
    return rng.integers(0, 2**32, n, dtype=np.uint32), rng.integers(0, 2**31, n, dtype=np.uint32) * np.uint32(2) + np.uint32(1)


def minhash(shingles: np.ndarray, flip: np.ndarray, times: np.ndarray) -> np.ndarray:
    x = (shingles >> np.uint64(32)).astype(np.uint32)
    out = np.full(len(flip), 0xFFFFFFFF, dtype=np.uint32)
    for at in range(0, len(x), 2048):
        v = (x[None, at : at + 2048] ^ flip[:, None]) * times[:, None]
        v ^= v >> np.uint32(15)
        np.minimum(out, v.min(axis=1), out=out)
    return out


def sketches(docs: DataFrame, words: int, trees: int, deepest: int) -> DataFrame:
    """doc_id, text_key, n_shingles, s1, s2 (128-bit key of the set), hi and lo: for each tree 16 bits of each of its
    MinHash values, the first four in hi."""
    schema = "doc_id bigint, text_key bigint, n_shingles bigint, s1 bigint, s2 bigint, hi array<bigint>, lo array<bigint>"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import xxhash

        keys, (flip, times) = _WordKeys(), _seeds(trees * deepest)
        signed = lambda x: x - (1 << 64) if x >> 63 else x
        for batch in in_slices(batches):
            n, s1, s2, hi, lo = [], [], [], [], []
            for s in shingle_sets(batch.column(2).to_pylist(), words, keys):
                n.append(len(s))
                d = xxhash.xxh3_128_intdigest(s.tobytes())
                s1.append(signed(d >> 64))
                s2.append(signed(d & (1 << 64) - 1))
                if len(s):
                    m = (minhash(s, flip, times) * np.uint32(0x9E3779B1) >> np.uint32(16)).astype(">u2")
                    m = np.pad(m.reshape(trees, deepest), ((0, 0), (0, 8 - deepest)))
                    both = np.frombuffer(m.astype(">u2").tobytes(), dtype=">i8").reshape(trees, 2)
                    hi.append(both[:, 0].tolist())
                    lo.append(both[:, 1].tolist())
                else:
                    hi.append([])
                    lo.append([])
            longs = pa.list_(pa.int64())
            cols = [batch.column(0), batch.column(1), pa.array(n, pa.int64()), pa.array(s1, pa.int64()), pa.array(s2, pa.int64()), pa.array(hi, longs), pa.array(lo, longs)]
            yield pa.RecordBatch.from_arrays(cols, names=["doc_id", "text_key", "n_shingles", "s1", "s2", "hi", "lo"])

    return docs.mapInArrow(run, schema)


def _shared(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """How many of the first values of two labels (rows of hi, lo) are equal."""
    differ = (x ^ y).astype(">i8").view(np.uint8).reshape(len(x), 8, 2).any(axis=2)
    return np.where(differ.any(axis=1), differ.argmax(axis=1), 8)


ORDERED = "kind int, a bigint, b bigint, shared int, key bigint, tree int, hi bigint, lo bigint, n bigint, part int"


def ordered_neighbours(nodes: DataFrame, depth: int, percent: int) -> tuple[DataFrame, DataFrame]:
    """Nodes (a, n, hi, lo) -> candidates a > b, shared (neighbours in an order that share at least depth values, and
    whose sizes allow a link) and members a, key (of the regions with more
    than one node, and the first and last node of each task)."""
    spark = nodes.sparkSession
    each = nodes.select("a", "n", F.posexplode(F.arrays_zip("hi", "lo")).alias("tree", "x")).select("tree", "x.hi", "x.lo", "a", "n")
    order = ["tree", "hi", "lo", "a"]
    names, kinds = zip(*(c.split() for c in ORDERED.split(", ")), strict=True)
    types = [pa.int32() if k == "int" else pa.int64() for k in kinds]

    def allowed(n, m):
        return 100 * np.minimum(n, m) >= percent * np.maximum(n, m)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part = TaskContext.get().partitionId()

        def rows(kind: int, count: int, **cols) -> pa.RecordBatch:
            cols |= {"kind": kind, "part": part}
            return pa.RecordBatch.from_arrays([pa.array(np.broadcast_to(np.asarray(cols.get(c, 0)), count), t) for c, t in zip(names, types, strict=True)], names=names)

        def end(x: dict) -> pa.RecordBatch:
            return rows(2, 1, **{c: v[-1:] for c, v in x.items()})

        def key(x: dict) -> np.ndarray:
            """Of the region: the tree and the first depth values."""
            hi = x["hi"].view(np.uint64) >> np.uint64(16 * max(0, 4 - depth))
            lo = x["lo"].view(np.uint64) >> np.uint64(16 * (8 - depth)) if depth > 4 else np.uint64(0)
            return _scramble(_scramble(_scramble(hi) + x["tree"].astype(np.uint64)) ^ lo).view(np.int64)

        held: dict | None = None  # the row before
        met = False  # whether it shares a region with the one before it
        for batch in batches:
            x = {c: np.array(batch.column(c).to_numpy(zero_copy_only=False), dtype=np.int64) for c in ("tree", "hi", "lo", "a", "n")}
            if not len(x["a"]):
                continue
            if held is None:
                yield end({c: v[:1] for c, v in x.items()})
                yield rows(1, 1, a=x["a"][:1], key=key({c: v[:1] for c, v in x.items()}))
            else:
                x = {c: np.concatenate([held[c], x[c]]) for c in x}
            label = np.stack([x["hi"], x["lo"]], axis=1)
            shared = np.where(x["tree"][1:] == x["tree"][:-1], _shared(label[1:], label[:-1]), 0)
            near = shared >= depth
            if near.any():
                at = np.flatnonzero(near & (x["a"][1:] != x["a"][:-1]) & allowed(x["n"][1:], x["n"][:-1]))
                yield rows(0, len(at), a=np.maximum(x["a"][at], x["a"][at + 1]), b=np.minimum(x["a"][at], x["a"][at + 1]), shared=shared[at])
            inside = np.r_[met, near] | np.r_[near, False]
            inside[-1:] = False  # its other neighbour isn't known yet
            at = np.flatnonzero(inside)
            yield rows(1, len(at), a=x["a"][at], key=key({c: v[at] for c, v in x.items()}))
            met = bool(near[-1]) if len(near) else met
            held = {c: v[-1:] for c, v in x.items()}
        if held is not None:
            yield rows(1, 1, a=held["a"], key=key(held))
            yield end(held)

    placed = each.repartitionByRange(max(2, partitions(spark)), *order).sortWithinPartitions(*order)
    found = frozen(placed.mapInArrow(run, ORDERED))
    # two rows a task: neighbours in different tasks
    ends = sorted(found.filter("kind = 2").collect(), key=lambda r: (r["part"], r["tree"], r["hi"], r["lo"], r["a"]))
    across = []
    for x, y in zip(ends, ends[1:], strict=False):
        if x["part"] != y["part"] and x["tree"] == y["tree"] and x["a"] != y["a"] and allowed(x["n"], y["n"]):
            label = [np.array([[r["hi"], r["lo"]]], dtype=np.int64) for r in (x, y)]
            if (n := int(_shared(*label)[0])) >= depth:
                across.append((max(x["a"], y["a"]), min(x["a"], y["a"]), n))
    pairs = found.filter("kind = 0").select("a", "b", "shared")
    if across:
        pairs = pairs.unionByName(spark.createDataFrame(across, "a bigint, b bigint, shared int"))
    return pairs, found.filter("kind = 1").select("a", "key")


def confirm(pairs: DataFrame, texts: DataFrame, words: int, percent: int, group: int = 256) -> DataFrame:
    """pairs (a, b) and texts (doc_id, text) -> u, v: the pairs whose sets are similar enough."""
    spark = pairs.sparkSession
    groups = pairs.groupBy("b").agg(F.ceil(F.count("*") / group).cast("int").alias("parts"))
    part = F.pmod(F.xxhash64("a"), F.col("parts")).cast("int")
    dealt = unplaced(pairs, "b").join(unplaced(groups, "b"), "b").select("a", "b", part.alias("part"))
    members = unplaced(dealt, "a").join(texts.withColumnRenamed("doc_id", "a"), "a").select("b", "part", "a", "text")
    heads = unplaced(groups, "b").join(texts.withColumnRenamed("doc_id", "b"), "b").select("b", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part"), F.lit(None).cast("long").alias("a"), "text")
    ready = heads.unionByName(members).repartition(max(2, partitions(spark)), "b", "part").sortWithinPartitions("b", "part", F.col("a").asc_nulls_first())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys, at, head = _WordKeys(), None, []
        for batch in in_slices(batches):
            u, v = [], []
            b, part, a, text = (batch.column(k).to_pylist() for k in range(4))
            for k, s in enumerate(shingle_sets(text, words, keys)):
                if at != (b[k], part[k]):
                    at, head = (b[k], part[k]), []
                if a[k] is None:
                    head.append(s)
                    continue
                for h in head:
                    small, large = (s, h) if len(s) <= len(h) else (h, s)
                    place = np.minimum(np.searchsorted(large, small), len(large) - 1)
                    common = int((large[place] == small).sum()) if len(large) else 0
                    if 100 * common >= percent * (len(s) + len(h) - common):
                        u.append(a[k])
                        v.append(b[k])
                        break
            yield pa.RecordBatch.from_arrays([pa.array(u, pa.int64()), pa.array(v, pa.int64())], names=["u", "v"])

    return ready.mapInArrow(run, "u bigint, v bigint")


def overlaps(nodes: DataFrame, words: int, percent: int, buckets: int = 1 << 21) -> DataFrame:
    """nodes (doc_id, c, text) -> a, b (a > b): all pairs of different c whose sets can be similar enough.

    Each set is put into one order of all shingles, the rarest first. Sets x and y that are no less similar than
    the limit have at least need = percent * (x + y) / (100 + percent) shingles in common, so the first of these
    lies before place x - need + 1 in x and y - need + 1 in y. The smaller set is entered under its first shingles,
    as many as an equal one asks for, the larger one looked up under as many as any asks for. The order is by
    counts in buckets; any order is without loss, only the number of pairs depends on it. Pairs inside one c
    aren't formed: per shingle, what lies outside the commonest c meets the rest."""
    spark = nodes.sparkSession
    nodes = frozen(nodes)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys, n = _WordKeys(), np.zeros(buckets, dtype=np.int64)
        for batch in in_slices(batches):
            every = np.concatenate([np.zeros(0, dtype=np.uint64), *shingle_sets(batch.column(0).to_pylist(), words, keys)])
            n += np.bincount((every % np.uint64(buckets)).astype(np.int64), minlength=buckets)
        at = np.flatnonzero(n)
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(n[at])], names=["bucket", "n"])

    counted = nodes.select("text").mapInArrow(count, "bucket bigint, n bigint").groupBy("bucket").agg(F.sum("n").alias("n")).toArrow()
    often = np.zeros(buckets, dtype=np.uint32)
    often[counted.column("bucket").to_numpy()] = counted.column("n").to_numpy()
    shared = spark.sparkContext.broadcast(often)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys = _WordKeys()
        for batch in in_slices(batches):
            cols: list[list[np.ndarray]] = [[] for _ in range(5)]
            ids, cs = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            for a, c, s in zip(ids, cs, shingle_sets(batch.column(2).to_pylist(), words, keys), strict=True):
                n = len(s)
                first = s[np.lexsort((s, shared.value[(s % np.uint64(buckets)).astype(np.int64)]))][: n + 1 + -percent * n // 100]
                for col, x in zip(cols, (first.view(np.int64), a, c, n, np.arange(len(first))), strict=True):
                    col.append(np.broadcast_to(np.asarray(x, dtype=np.int64), len(first)))
            joined = [pa.array(np.concatenate(c) if c else np.zeros(0, dtype=np.int64)) for c in cols]
            yield pa.RecordBatch.from_arrays(joined, names=["key", "a", "c", "n", "at"])

    rows = frozen(nodes.select("doc_id", "c", "text").mapInArrow(run, "key bigint, a bigint, c bigint, n bigint, at bigint"))
    most = rows.groupBy("key", "c").agg(F.count("*").alias("k")).groupBy("key").agg(F.max_by("c", F.struct("k", "c")).alias("top"), F.count("*").alias("cs"))
    rows = frozen(unplaced(rows, "key").join(unplaced(most.filter("cs > 1").select("key", "top"), "key"), "key").withColumn("minor", F.col("c") != F.col("top")).drop("top"))
    entered = rows.filter(f"at <= n + floor(-2 * {percent} * n / {100 + percent})")
    other = rows.toDF("key", "b", "cb", "nb", "bt", "mb")
    need = f"ceil({percent} * (n + nb) / {100 + percent})"
    meet = f"c <> cb and (n < nb or n = nb and a < b) and 100 * n >= {percent} * nb and at <= n - {need} and bt <= nb - {need}"
    out = None
    for left, right in ((entered.filter("minor"), other), (entered.filter("not minor"), other.filter("mb"))):
        pairs = unplaced(left, "key").join(unplaced(right, "key"), "key").filter(meet)
        pairs = pairs.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
        out = pairs if out is None else out.unionByName(pairs)
    return out.distinct()


def link_near_duplicates(
    docs: DataFrame,
    id_col: str = "doc_id",
    text_col: str = "text",
    words: int = 5,
    percent: int = 80,
    trees: int = 20,
    depth: int | None = None,
    deepest: int = 8,
) -> DataFrame:
    """doc_id, n_shingles, component_id, kept: one row a document. At most 8 values a tree."""
    depth = depth or (5 if percent >= 85 else 4)
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.xxhash64(text_col).alias("text_key"), F.col(text_col).alias("text"))
    base = frozen(sketches(rows, words, trees, deepest).withColumn("row", F.monotonically_increasing_id()))
    some = base.filter("n_shingles > 0 and doc_id is not null")
    # a row of each set with the smallest id stands for it
    sets = some.groupBy("s1", "s2").agg(F.min(F.struct("doc_id", "row")).alias("m"))
    sets = frozen(sets.select("s1", "s2", F.col("m.doc_id").alias("rep"), F.col("m.row").alias("row")))
    nodes = some.join(sets.select("row"), "row", "left_semi").select(F.col("doc_id").alias("a"), F.col("n_shingles").alias("n"), "hi", "lo")
    pairs, members = ordered_neighbours(nodes, depth, percent)
    found = frozen(pairs.groupBy("a", "b").agg(F.sum("shared").alias("shared")))
    ids = members.select(F.col("a").alias("doc_id")).distinct()
    texts = frozen(rows_with(rows.select("doc_id", "text"), ids))

    ends = found.select(F.explode(F.array(F.struct(F.col("a").alias("x"), "a", "b", "shared"), F.struct(F.col("b").alias("x"), "a", "b", "shared"))).alias("e")).select("e.*")
    best = ends.groupBy("x").agg(F.max(F.struct("shared", (-F.col("a")).alias("a"), (-F.col("b")).alias("b"))).alias("m"))
    tried = frozen(best.select((-F.col("m.a")).alias("a"), (-F.col("m.b")).alias("b")).distinct())
    links = frozen(confirm(tried, texts, words, percent))
    where = components(links)

    def attempt(pairs: DataFrame) -> None:
        """Confirm the pairs not tried yet whose ends lie in different components."""
        nonlocal links, tried, where
        one, two = where.toDF("a", "ca"), where.toDF("b", "cb")
        open_ = unplaced(pairs, "a").join(unplaced(one, "a"), "a", "left")
        open_ = unplaced(open_, "b").join(unplaced(two, "b"), "b", "left")
        open_ = open_.filter(F.coalesce("ca", "a") != F.coalesce("cb", "b")).select("a", "b").distinct()
        pairs = frozen(open_.join(tried, ["a", "b"], "left_anti"))
        if pairs.isEmpty():
            return
        tried = tried.unionByName(pairs)
        more = frozen(confirm(pairs, texts, words, percent))
        if not more.isEmpty():
            links = links.unionByName(more)
            where = components(links)

    attempt(found.select("a", "b"))
    marked = frozen(unplaced(members, "a").join(unplaced(where.toDF("a", "c"), "a"), "a", "left").select("key", "a", F.coalesce("c", "a").alias("c")))
    mixed = marked.groupBy("key").agg(F.min("c").alias("c0"), F.max("c").alias("c1")).filter("c0 < c1").select("key")
    open_ = frozen(unplaced(marked, "key").join(unplaced(mixed, "key"), "key", "left_semi").select(F.col("a").alias("doc_id"), "c").distinct())
    if not open_.isEmpty():
        dense = rows_with(texts, open_.select("doc_id"))
        attempt(overlaps(unplaced(dense, "doc_id").join(unplaced(open_, "doc_id"), "doc_id").select("doc_id", "c", "text"), words, percent))

    marked = base.drop("row", "hi", "lo").join(unplaced(sets.drop("row"), "s1", "s2"), ["s1", "s2"], "left")
    # rows of one id with several sets tie these sets together
    ties = marked.filter("rep is not null and rep <> doc_id").select(F.col("doc_id").alias("u"), F.col("rep").alias("v"))
    repeated = some.groupBy("doc_id").agg(F.countDistinct("s1", "s2").alias("k")).filter("k > 1").select(F.col("doc_id").alias("u"))
    if not repeated.isEmpty():
        where = components(links.unionByName(ties.join(repeated, "u", "left_semi")))
    out = marked.join(where.toDF("rep", "component"), "rep", "left")
    component = F.when(F.col("doc_id").isNotNull(), F.coalesce("component", "rep", "doc_id"))
    return out.select("doc_id", "n_shingles", component.alias("component_id"), F.coalesce(F.col("doc_id") == component, F.lit(True)).alias("kept"))
