"""Benchmark decontamination with a generalised suffix automaton over words.

The test items, lower-cased (A-Z) and cut into words, go into one automaton; each task streams its
documents' words through it and tracks the longest match that ends at each word. A match of at least
``window`` words hits all its words; an item of fewer words hits where it occurs as a whole. Documents are
never shuffled. Stretches that can't hold a match, because some run of three words in them is in no item,
are skipped before the automaton runs.

The automaton is broadcast. Items are read in blocks of at most ``block_words`` words, one automaton each,
and the documents pass through one after the other: what a broadcast holds is bounded by ``block_words``.

Defined cases: null texts have no words; items without words are left out; repeated item rows count as one
item, repeated documents each for themselves; no items at all leave every document clean.
"""

from __future__ import annotations

import re
from collections.abc import Iterable, Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import as_row, from_row, in_slices

#: Letters A-Z to lower case; digits, a-z and all bytes of non-ASCII characters stay; the rest parts words.
_MAP = bytes(b + 32 if 65 <= b <= 90 else b if 48 <= b <= 57 or 97 <= b <= 122 or b > 127 else 32 for b in range(256))
_WORD = re.compile(rb"[0-9A-Za-z\x80-\xff]+")


def words_of(text: str | None) -> list[bytes]:
    return (text or "").encode("utf-8", "surrogatepass").translate(_MAP).split()


class Automaton:
    """Suffix automaton of several word sequences. Words are numbers from 1; 0 is any other word."""

    def __init__(self, items: Iterable[tuple[object, list[bytes]]], window: int):
        self.window = window
        self.vocab: dict[bytes, int] = {}
        self.next: list[dict[int, int]] = [{}]
        self.link, self.length = [-1], [0]
        merged: dict[object, list[list[int]]] = {}
        for item, words in items:
            if words:
                seq = [self.vocab.setdefault(w, len(self.vocab) + 1) for w in words]
                if seq not in merged.setdefault(item, []):
                    merged[item].append(seq)
        for seqs in merged.values():
            for seq in seqs:
                self._add(seq)
        self.items: list[set] = [set() for _ in self.next]  # items that hold the state's strings
        self.whole: list[list[tuple[int, object]]] = [[] for _ in self.next]  # short items that end here: (words, item)
        shortest, grams = window, set()
        for item, seqs in merged.items():
            for seq in seqs:
                self._mark(item, seq)
                shortest = min(shortest, len(seq))
        self.gram = min(3, shortest)
        self.least_run = shortest - self.gram + 1
        for seqs in merged.values():
            for seq in seqs:
                grams.update(self._key(seq[k : k + self.gram]) for k in range(len(seq) - self.gram + 1))
        self.grams = np.array(sorted(grams), dtype=np.uint64)
        # nearest state up the links, itself included, where a short item ends
        self.short_at = [-1] * len(self.next)
        for s in sorted(range(1, len(self.next)), key=lambda s: self.length[s]):
            self.short_at[s] = s if self.whole[s] else self.short_at[self.link[s]]

    def _key(self, gram: list[int]) -> int:
        k = 0
        for w in gram:
            k = k << 21 | w
        return k

    def _add(self, seq: list[int]) -> None:
        last = 0
        for w in seq:
            last = self._extend(last, w)

    def _split(self, p: int, q: int, w: int) -> int:
        clone = len(self.next)
        self.next.append(dict(self.next[q]))
        self.link.append(self.link[q])
        self.length.append(self.length[p] + 1)
        self.link[q] = clone
        while p >= 0 and self.next[p].get(w) == q:
            self.next[p][w] = clone
            p = self.link[p]
        return clone

    def _extend(self, last: int, w: int) -> int:
        if (q := self.next[last].get(w)) is not None:
            return q if self.length[q] == self.length[last] + 1 else self._split(last, q, w)
        cur, p = len(self.next), last
        self.next.append({})
        self.link.append(0)
        self.length.append(self.length[last] + 1)
        while p >= 0 and w not in self.next[p]:
            self.next[p][w] = cur
            p = self.link[p]
        if p >= 0:
            q = self.next[p][w]
            self.link[cur] = q if self.length[q] == self.length[p] + 1 else self._split(p, q, w)
        return cur

    def _mark(self, item: object, seq: list[int]) -> None:
        s = 0
        for w in seq:
            s = self.next[s][w]
            up = s
            while up > 0 and item not in self.items[up]:
                self.items[up].add(item)
                up = self.link[up]
        if len(seq) < self.window:  # s is the state of the whole sequence
            self.whole[s].append((len(seq), item))

    def candidates(self, ids: np.ndarray) -> list[tuple[int, int]]:
        """[from, to) of the stretches that may hold a match."""
        g, n = self.gram, len(ids)
        if n < g or not len(self.grams):
            return []
        known = ids != 0
        ok = known[: n - g + 1].copy()
        for k in range(1, g):
            ok &= known[k : n - g + 1 + k]
        at = np.flatnonzero(ok)
        key = ids[at].astype(np.uint64)
        for k in range(1, g):
            key = key << np.uint64(21) | ids[at + k].astype(np.uint64)
        place = np.minimum(np.searchsorted(self.grams, key), len(self.grams) - 1)
        at = at[self.grams[place] == key]
        if not len(at):
            return []
        cut = np.flatnonzero(np.diff(at) != 1) + 1
        first, last = at[np.r_[0, cut]], at[np.r_[cut - 1, len(at) - 1]]
        long = last - first + 1 >= self.least_run
        return [(int(a), int(b) + g) for a, b in zip(first[long], last[long], strict=True)]

    def match(self, ids: np.ndarray, a: int, b: int, spans: list[tuple[int, int]], items: set) -> None:
        """Feed ids[a:b]; add hit word ranges [from, to) and the items with windows there."""
        s = n = 0
        nxt, link, length, window = self.next, self.link, self.length, self.window
        for i in range(a, b):
            w = int(ids[i])
            while s and w not in nxt[s]:
                s = link[s]
                n = length[s]
            s = nxt[s].get(w, 0)
            n = n + 1 if s else 0
            if n >= window:
                spans.append((i + 1 - n, i + 1))
                t = s
                while length[link[t]] >= window:
                    t = link[t]
                items |= self.items[t]
            t = self.short_at[s]
            while t > 0:
                for m, item in self.whole[t]:
                    if m <= n:
                        spans.append((i + 1 - m, i + 1))
                        items.add(item)
                t = self.short_at[link[t]]


def _merged(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for a, b in sorted(spans):
        if out and a <= out[-1][1]:
            out[-1] = (out[-1][0], max(b, out[-1][1]))
        else:
            out.append((a, b))
    return out


def _blocks(benchmark: DataFrame, id_col: str, text_col: str, block_words: int) -> Iterator[list[tuple[object, list[bytes]]]]:
    block, size = [], 0
    for r in benchmark.select(F.col(id_col).alias("i"), F.col(text_col).alias("t")).distinct().orderBy("i", "t").toLocalIterator():
        words = words_of(r["t"])
        if block and size + len(words) > block_words:
            yield block
            block, size = [], 0
        block.append((r["i"], words))
        size += len(words)
    yield block


_HITS = pa.list_(pa.struct([("start", pa.int64()), ("stop", pa.int64())]))


def find_hits(docs: DataFrame, benchmark: DataFrame, text_col: str = "text", item_id: str = "item_id", item_text: str = "text", window: int = 10, block_words: int = 1_000_000) -> DataFrame:
    """docs with n_words, hit_words and hit_bytes (merged ranges [start, stop) of words and of UTF-8 bytes) and items (sorted)."""
    spark = docs.sparkSession
    own = [c for c in docs.columns if c not in ("n_words", "hit_words", "hit_bytes", "items")]
    spans = "array<struct<start:bigint,stop:bigint>>"
    out = docs.select(*own).withColumns(
        {"n_words": F.lit(0).cast("long"), "hit_words": F.array().cast(spans), "hit_bytes": F.array().cast(spans), "items": F.array().cast("array<bigint>")}
    )
    at = own.index(text_col)
    for block in _blocks(benchmark, item_id, item_text, block_words):
        shared = spark.sparkContext.broadcast(Automaton(block, window))

        def run(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            auto = shared.value
            get = auto.vocab.get
            for batch in in_slices(batches):
                texts = batch.column(at).to_pylist()
                words = [words_of(t) for t in texts]
                sizes = np.array([len(w) + 1 for w in words], dtype=np.int64)
                ids = np.zeros(int(sizes.sum()), dtype=np.uint32)  # documents are parted by a 0
                ends = np.cumsum(sizes)
                for w, end in zip(words, ends, strict=True):
                    ids[end - 1 - len(w) : end - 1] = np.fromiter(map(get, w, repeat(0)), dtype=np.uint32, count=len(w))
                found: dict[int, tuple[list, set]] = {}
                for a, b in auto.candidates(ids):
                    k = int(np.searchsorted(ends, a, side="right"))
                    base = int(ends[k] - sizes[k])
                    spans, items = found.setdefault(k, ([], set()))
                    got: list[tuple[int, int]] = []
                    auto.match(ids, a, b, got, items)
                    spans += [(x - base, y - base) for x, y in got]
                cols = {c: batch.column(c) for c in batch.schema.names}
                hits, raw, items_of = (cols[c].to_pylist() for c in ("hit_words", "hit_bytes", "items"))
                for k, (spans, items) in found.items():
                    if not spans:
                        continue
                    merged = _merged([(x["start"], x["stop"]) for x in hits[k]] + spans)
                    place = [m.span() for m in _WORD.finditer(texts[k].encode("utf-8", "surrogatepass"))]
                    hits[k] = [{"start": x, "stop": y} for x, y in merged]
                    raw[k] = [{"start": place[x][0], "stop": place[y - 1][1]} for x, y in merged]
                    items_of[k] = sorted({*items_of[k], *items})
                cols["n_words"] = pa.array(sizes - 1)
                cols["hit_words"], cols["hit_bytes"], cols["items"] = pa.array(hits, _HITS), pa.array(raw, _HITS), pa.array(items_of, pa.list_(pa.int64()))
                yield pa.RecordBatch.from_arrays(list(cols.values()), names=list(cols))

        out = out.mapInArrow(run, out.schema)
    return out


def decontaminate(docs: DataFrame, benchmark: DataFrame, text_col: str = "text", window: int = 10, max_coverage: float = 0.5, **how) -> DataFrame:
    """docs without the hit spans; documents of which more than max_coverage of the words are hit go as a whole."""
    hits = find_hits(docs.select(as_row(docs), F.col(text_col).alias("text")), benchmark, window=window, **how)
    covered = F.aggregate("hit_words", F.lit(0).cast("long"), lambda n, h: n + h["stop"] - h["start"])
    raw = F.encode(F.col("text"), "UTF-8")
    edges = F.concat(F.array(F.lit(0).cast("long")), F.transform("hit_bytes", lambda h: h["stop"]))
    ends = F.concat(F.transform("hit_bytes", lambda h: h["start"]), F.array(F.octet_length("text").cast("long")))
    pieces = F.zip_with(edges, ends, lambda a, b: F.decode(F.substring(raw, (a + 1).cast("int"), (b - a).cast("int")), "UTF-8"))
    text = F.when(F.size("hit_bytes") == 0, F.col("text")).otherwise(F.array_join(pieces, ""))
    return hits.filter(covered <= max_coverage * F.col("n_words")).select(*from_row(docs, **{text_col: text}))
