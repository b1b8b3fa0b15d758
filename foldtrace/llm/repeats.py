"""Repeated byte strings: suffix order, Burrows-Wheeler transform and threshold-bounded interval expansion.

A string of ``least`` bytes that starts at two places or more is removed wherever it lies. Equal strings must
meet, so every string is owned by an anchor that its own bytes choose: the k-gram with the smallest hash in it.
Neighbouring strings of a text with one anchor make a unit: the bytes from the first of them to the end of the
last. Units whose anchors have equal k-grams form a group; strings of different groups differ.

Groups are counted first, with equal units added up; groups of one unit are done, and so are those of one
content. For the rest, each different content once with its count, texts are cut into units and dealt to tasks,
where the suffixes of a batch of groups are ordered, the transform is taken and intervals are expanded breadth
first to the left, length by length up to ``least``: neighbours in the suffix order whose common prefix is not
settled by then share at least ``least`` bytes. A group of more than ``group_units`` different contents is cut
finer instead, into units of at most ``fine`` strings that share all but their rims, and at last of a single
string each, which counting alone decides; no task ever holds more than a bounded group.

Defined cases: a null text is empty; texts of under ``least`` bytes keep all bytes; rows that repeat an id and
its text are documents of their own; runs that touch are one span; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bwt import repeated_starts
from .common import frozen, in_slices, partitions, rows_with
from .graph import unplaced

GRAM = 32
UNIT = "doc bigint, twin bigint, start bigint, size bigint, anchor bigint, weight bigint, key bigint, content bigint"
_NAMES = [c.split()[0] for c in UNIT.split(", ")]


def _gram_hashes(raw: np.ndarray) -> np.ndarray:
    n = len(raw) - GRAM + 1
    h = np.zeros(n, dtype=np.uint64)
    for at in range(0, GRAM, 8):
        piece = np.ndarray((n,), dtype="<u8", buffer=raw.data, offset=at, strides=(1,))
        h = (h ^ piece) * np.uint64(0x9E3779B97F4A7C15)
        h ^= h >> np.uint64(32)
    return h * np.uint64(0xD6E8FEB86659FD93)


def _window_least(keys: np.ndarray, width: int) -> np.ndarray:
    """The smallest key of each run of width keys, by running minima of blocks from both sides."""
    n = len(keys)
    blocks = -(-n // width)
    padded = np.full(blocks * width, np.iinfo(np.uint64).max, dtype=np.uint64)
    padded[:n] = keys
    square = padded.reshape(blocks, width)
    ahead = np.minimum.accumulate(square, axis=1).ravel()
    behind = np.minimum.accumulate(square[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(behind[: n - width + 1], ahead[width - 1 : n])


def anchored_units(texts: list[bytes], least: int) -> Iterator[tuple[int, int, int, int, int]]:
    """(text, start, size, anchor, anchor's hash) of all units, in about 2 MB at a time."""
    at = 0
    while at < len(texts):
        stop, size = at, 0
        while stop < len(texts) and (stop == at or size + len(texts[stop]) <= 1 << 21):
            size += len(texts[stop])
            stop += 1
        lengths = np.array([len(t) for t in texts[at:stop]], dtype=np.int64)
        raw = np.frombuffer(b"".join(texts[at:stop]), dtype=np.uint8)
        first = np.cumsum(lengths) - lengths
        if len(raw) >= least:
            h = _gram_hashes(raw)
            place = np.arange(len(h), dtype=np.uint64)
            bits = np.uint64(max(1, int(len(h)).bit_length()))
            anchor = (_window_least((h >> bits << bits) | place, least - GRAM + 1) & ((np.uint64(1) << bits) - np.uint64(1))).astype(np.int64)
            new = np.concatenate([[True], anchor[1:] != anchor[:-1]])
            new[first[(lengths > 0) & (first < len(new))]] = True
            begin = np.flatnonzero(new)
            end = np.concatenate([begin[1:], [len(anchor)]])  # of starts
            text = np.searchsorted(first + lengths, begin, side="right")
            end = np.minimum(end, first[text] + lengths[text] - least + 1)
            good = end > begin
            for k, b, e in zip(text[good].tolist(), begin[good].tolist(), end[good].tolist(), strict=True):
                yield at + k, b - int(first[k]), e - b + least - 1, int(anchor[b]) - int(first[k]), int(h[anchor[b]])
        at = stop


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def _units_batch(rows: list[tuple]) -> pa.RecordBatch:
    cols = list(zip(*rows, strict=True)) or [[]] * len(_NAMES)
    return pa.RecordBatch.from_arrays([pa.array(list(c), pa.int64()) for c in cols], names=_NAMES)


def first_units(docs: DataFrame, least: int) -> DataFrame:
    """Units of all documents (doc, twin, text)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import xxhash

        for batch in in_slices(batches, 1024):
            doc, twin = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            texts = [(t or "").encode("utf-8", "surrogatepass") for t in batch.column(2).to_pylist()]
            rows = []
            for k, start, size, anchor, key in anchored_units(texts, least):
                content = xxhash.xxh3_64_intdigest(texts[k][start : start + size])
                rows.append((doc[k], twin[k], start, size, anchor, 1, _signed(key), _signed(content)))
                if len(rows) >= 100_000:
                    yield _units_batch(rows)
                    rows = []
            yield _units_batch(rows)

    return docs.mapInArrow(run, UNIT)


def with_texts(docs: DataFrame, units: DataFrame) -> DataFrame:
    """doc, twin, text, units (list of start, size, anchor, weight, key) of the documents that have any of the units."""
    lists = units.groupBy("doc", "twin").agg(F.collect_list(F.struct("start", "size", "anchor", "weight", "key")).alias("units"))
    lists = frozen(lists)
    ids = lists.select("doc").distinct()
    some = rows_with(docs.withColumnRenamed("doc", "doc_id"), ids.withColumnRenamed("doc", "doc_id")).withColumnRenamed("doc_id", "doc")
    return some.join(lists, ["doc", "twin"]).dropDuplicates(["doc", "twin"])


def finer_units(docs: DataFrame, units: DataFrame, least: int, step: int) -> DataFrame:
    """Units of at most step strings each, cut at distances from the anchor that are multiples of step; the key is
    that of the bytes that all strings of such a unit share."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import xxhash

        for batch in in_slices(batches):
            rows = []
            for doc, twin, text, todo in zip(*(batch.column(k).to_pylist() for k in range(4)), strict=True):
                data = text.encode("utf-8", "surrogatepass")
                for u in todo:
                    begin, end, anchor = u["start"], u["start"] + u["size"] - least, u["anchor"]  # first and last string
                    for cell in range((anchor - end) // step, (anchor - begin) // step + 1):
                        a, b = max(begin, anchor - step * cell - step + 1), min(end, anchor - step * cell)
                        core = data[anchor - step * cell : anchor - step * cell - step + 1 + least]
                        key = xxhash.xxh3_64_intdigest(core, seed=cell)
                        content = xxhash.xxh3_64_intdigest(data[a : b + least])
                        rows.append((doc, twin, a, b - a + least, anchor, u["weight"], _signed(key), _signed(content)))
                if len(rows) >= 100_000:
                    yield _units_batch(rows)
                    rows = []
            yield _units_batch(rows)

    return with_texts(docs, units).select("doc", "twin", "text", "units").mapInArrow(run, UNIT)


def _order_groups(docs: DataFrame, units: DataFrame, least: int, batch_bytes: int) -> DataFrame:
    """doc, twin, start, stop: the strings found repeated by ordering the suffixes of groups."""

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in in_slices(batches):
            rows = []
            for doc, twin, text, todo in zip(*(batch.column(k).to_pylist() for k in range(4)), strict=True):
                data = text.encode("utf-8", "surrogatepass")
                rows += [(u["key"], doc, twin, u["start"], u["weight"], data[u["start"] : u["start"] + u["size"]]) for u in todo]
            cols = list(zip(*rows, strict=True)) or [[]] * 6
            arrays = [*[pa.array(list(c), pa.int64()) for c in cols[:5]], pa.array(list(cols[5]), pa.binary())]
            yield pa.RecordBatch.from_arrays(arrays, names=["key", "doc", "twin", "start", "weight", "bytes"])

    def order(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        size, key = 0, None

        def settle() -> pa.RecordBatch:
            rows = []
            for (_, doc, twin, start, weight, data), starts in zip(held, repeated_starts([h[5] for h in held], least), strict=True):
                if weight > 1:
                    starts = np.arange(len(data) - least + 1)
                if len(starts):
                    gap = np.flatnonzero(np.diff(starts) > 1)
                    lo, hi = starts[np.r_[0, gap + 1]], starts[np.r_[gap, len(starts) - 1]]
                    rows += [(doc, twin, start + a, start + b + least) for a, b in zip(lo.tolist(), hi.tolist(), strict=True)]
            cols = list(zip(*rows, strict=True)) or [[]] * 4
            return pa.RecordBatch.from_arrays([pa.array(list(c), pa.int64()) for c in cols], names=["doc", "twin", "start", "stop"])

        for batch in batches:
            for row in zip(*(batch.column(k).to_pylist() for k in range(6)), strict=True):
                if row[0] != key and size >= batch_bytes:
                    yield settle()
                    held, size = [], 0
                key = row[0]
                held.append(row)
                size += len(row[5])
        if held:
            yield settle()

    pieces = with_texts(docs, units).select("doc", "twin", "text", "units").mapInArrow(cut, "key bigint, doc bigint, twin bigint, start bigint, weight bigint, bytes binary")
    dealt = pieces.repartition(partitions(docs.sparkSession), "key").sortWithinPartitions("key")
    return dealt.mapInArrow(order, "doc bigint, twin bigint, start bigint, stop bigint")


def find_repeats(docs: DataFrame, least: int = 400, fine: int = 32, group_units: int = 512, batch_bytes: int = 1 << 20) -> DataFrame:
    """doc, twin, start, stop: byte ranges of repeated strings, of documents (doc, twin, text), overlapping."""
    spans = None
    units = frozen(first_units(docs, least))
    for step in (fine, 1, 0):
        groups = units.groupBy("key").agg(F.sum("weight").alias("n"), F.min("content").alias("c0"), F.max("content").alias("c1")).filter("n > 1")
        hit = frozen(unplaced(units, "key").join(unplaced(groups.select("key", "c0", "c1"), "key"), "key"))
        done = hit.filter("c0 = c1").drop("c0", "c1")
        mixed = hit.filter("c0 <> c1").drop("c0", "c1")
        rest = F.struct("doc", "twin", "start", "size", "anchor")
        kinds = mixed.groupBy("key", "content").agg(F.sum("weight").alias("weight"), F.min(rest).alias("u"))
        kinds = frozen(kinds.select("key", "content", "weight", "u.*"))
        twice = kinds.filter("weight > 1").select("key", "content")
        done = done.unionByName(unplaced(mixed, "key", "content").join(unplaced(twice, "key", "content"), ["key", "content"], "left_semi"))
        found = done.select("doc", "twin", "start", (F.col("start") + F.col("size")).alias("stop"))
        spans = found if spans is None else spans.unionByName(found)
        width = kinds.groupBy("key").agg(F.count("*").alias("width"))
        kinds = unplaced(kinds, "key").join(unplaced(width, "key"), "key")
        few = frozen(kinds.filter(F.col("width") <= group_units).drop("width"))
        if not few.isEmpty():
            spans = spans.unionByName(frozen(_order_groups(docs, few, least, batch_bytes)))
        many = frozen(kinds.filter(F.col("width") > group_units).drop("width"))
        if step == 0 or many.isEmpty():
            break
        units = frozen(finer_units(docs, many, least, step))
    return spans


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", least: int = 400, **how) -> DataFrame:
    """One row a document: doc_id, kept (the remaining bytes), spans (removed byte ranges), n_bytes, n_removed, n_spans."""
    doc = F.col(id_col).cast("long")
    rows = docs.select(F.coalesce(doc, F.lit(0).cast("long")).alias("doc"), F.xxhash64(doc, F.col(text_col)).alias("twin"), doc.alias("doc_id"), F.col(text_col).alias("text"))
    spans = find_repeats(rows.select("doc", "twin", "text"), least, **how)
    lists = spans.groupBy("doc", "twin").agg(F.collect_list(F.struct("start", "stop")).alias("spans"))
    out = "doc_id bigint, n_bytes bigint, n_removed bigint, n_spans bigint, spans array<struct<start:bigint,stop:bigint>>, kept binary"
    span = pa.list_(pa.struct([("start", pa.int64()), ("stop", pa.int64())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in in_slices(batches):
            size, gone, merged, kept = [], [], [], []
            for text, found in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                data = (text or "").encode("utf-8", "surrogatepass")
                runs: list[list[int]] = []
                for a, b in sorted((x["start"], x["stop"]) for x in found or []):
                    if runs and a <= runs[-1][1]:
                        runs[-1][1] = max(runs[-1][1], b)
                    else:
                        runs.append([a, b])
                edges = [0, *(x for r in runs for x in r), len(data)]
                kept.append(b"".join(data[a:b] for a, b in zip(edges[::2], edges[1::2], strict=True)))
                size.append(len(data))
                gone.append(len(data) - len(kept[-1]))
                merged.append([{"start": a, "stop": b} for a, b in runs])
            cols = [batch.column(0), *[pa.array(c, pa.int64()) for c in (size, gone, [len(m) for m in merged])], pa.array(merged, span), pa.array(kept, pa.binary())]
            yield pa.RecordBatch.from_arrays(cols, names=["doc_id", "n_bytes", "n_removed", "n_spans", "spans", "kept"])

    joined = rows.join(lists.hint("shuffle_hash"), ["doc", "twin"], "left").select("doc_id", "text", "spans")
    return joined.mapInArrow(run, out)
