"""Sum-of-squares online packing of tokenised documents into fixed windows.

Each task packs its own input partition as it reads it: nothing is shuffled and no document is held.
A document of at least one window fills whole windows first; what remains goes to the fill level that
leaves the smallest sum of squared counts of partially filled windows (ties: the fullest window). The
counts are an array over fill levels, and nothing else decides while documents come in.

At the end of a task its partially filled windows are merged: the emptiest are cut into the room of the
fullest, so at most one window of a task is padded. The same happens early when there are more of them than
fill levels (on average more than one a level, as where all documents are a little over half a window), so a
task never holds the ids of more than that many windows.

A window's id is (partition number, running number in the order in which windows are finished), so a task
that is run again gives the same rows.

Defined cases: a null or empty text is the end token alone; repeated rows are packed each; a partition
without rows gives none; added tokens inside a text (as <|endoftext|>) are those tokens, as the tokenizer
file says.
"""

from __future__ import annotations

import json
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame

from .common import in_slices

SCHEMA = "doc_id bigint, start bigint, length bigint, ids_crc32 bigint, doc_tokens bigint, sequence_id bigint, offset bigint"
_loaded: dict[str, object] = {}


def tokenizer_path(name: str = "byte_bpe_50k.json") -> str:
    from foldtrace import _tokenizer_assets

    return _tokenizer_assets.path(name)


def load_tokenizer(path: str):
    """text -> ids by the byte-level BPE of a tokenizer file. The file's vocabulary is read into tiktoken, which gives
    the same ids in a quarter of the time (tests hold the two against each other); a file whose added tokens do more
    than stand for themselves is left to its own library."""
    if path not in _loaded:
        from foldtrace import _tokenizer_assets
        import tiktoken

        with open(path, encoding="utf-8") as f:
            file = json.load(f)
        added = {t["content"]: t["id"] for t in file["added_tokens"]}
        if any(t[k] for t in file["added_tokens"] for k in ("single_word", "lstrip", "rstrip")):
            from tokenizers import Tokenizer

            tok = Tokenizer.from_file(path)
            _loaded[path] = lambda text: tok.encode(text, add_special_tokens=False).ids
            return _loaded[path]
        shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
        byte_of = {chr(b): b for b in shown} | {chr(256 + k): b for k, b in enumerate(x for x in range(256) if x not in set(shown))}
        vocab = {token: i for token, i in file["model"]["vocab"].items() if token not in added}
        ranks = {bytes(byte_of[c] for c in token): i for token, i in vocab.items() if all(c in byte_of for c in token)}
        known = tiktoken.Encoding("from_file", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens=added)
        _loaded[path] = lambda text: known.encode(text, allowed_special="all") if any(t in text for t in added) else known.encode_ordinary(text)
    return _loaded[path]


class SumOfSquares:
    """Partially filled windows by fill level. An item is (what it is, size); a window the list of its items."""

    def __init__(self, window: int):
        self.window = window
        self.count = np.zeros(window + 1, dtype=np.int64)
        self.open: list[list[list]] = [[] for _ in range(window + 1)]
        self.n_open = 0

    def place(self, item, size: int) -> list | None:
        """Put an item of under one window where the sum of squares asks for; the window, if that fills it."""
        level = self.best_level(size)
        held = []
        if level:
            held = self.open[level].pop()
            self.count[level] -= 1
            self.n_open -= 1
        held.append((item, size))
        return self.keep(held, level + size)

    def keep(self, held: list, level: int) -> list | None:
        """A window filled to level stays open; it is given back if it is full."""
        if level == self.window:
            return held
        self.open[level].append(held)
        self.count[level] += 1
        self.n_open += 1
        return None

    def best_level(self, size: int) -> int:
        n, top = self.count, self.window - size
        after = n[size:].copy()
        after[top] = 0  # a window filled up is no longer partially filled
        change = 2 * (after - n[: top + 1])
        change[1:][n[1 : top + 1] == 0] = 1 << 40
        change[1:top] += 2
        change[0] += 1
        if top:
            change[top] += 1
        return top - int(np.argmin(change[::-1]))

    def merge(self, cut) -> Iterator[list]:
        """All windows, merged: the emptiest are taken apart to fill the fullest. cut(item, n) parts an item after n."""
        order = [(level, held) for level in range(self.window - 1, 0, -1) for held in self.open[level]]
        self.open = [[] for _ in range(self.window + 1)]
        self.count[:] = self.n_open = 0
        loose: list[tuple] = []
        last = len(order) - 1
        for k, (level, held) in enumerate(order):
            if k > last:
                break
            while level < self.window and (loose or last > k):
                if not loose:
                    loose = order[last][1]
                    last -= 1
                item, size = loose.pop()
                room = self.window - level
                if size > room:
                    item, rest = cut(item, room)
                    loose.append((rest, size - room))
                    size = room
                held.append((item, size))
                level += size
            yield held
        if loose:
            yield loose


def pack(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = 2048, end_id: int = 1, path: str | None = None) -> DataFrame:
    """One row a piece: where each run of a document's ids lies."""
    path = path or tokenizer_path()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = load_tokenizer(path)
        schema = pa.schema([(c.split()[0], pa.int64()) for c in SCHEMA.split(", ")])
        packer, rows, finished = SumOfSquares(window), [], TaskContext.get().partitionId() << 40

        def finish(held: list) -> None:
            nonlocal finished
            offset = 0
            for (doc_id, at, ids, n), size in held:
                rows.append((doc_id, at, size, zlib.crc32(ids), n, finished, offset))
                offset += size
            finished += 1

        def cut(item: tuple, size: int) -> tuple:
            doc_id, at, ids, n = item
            return (doc_id, at, ids[:size], n), (doc_id, at + size, ids[size:], n)

        def out() -> pa.RecordBatch:
            cols = list(zip(*rows, strict=True)) or [[]] * len(schema)
            rows.clear()
            return pa.RecordBatch.from_arrays([pa.array(list(c), pa.int64()) for c in cols], schema=schema)

        for batch in in_slices(batches):
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                ids = np.array([*encode(text or ""), end_id], dtype="<u4")
                at, n = 0, len(ids)
                while n - at >= window:
                    finish([((doc_id, at, ids[at : at + window], n), window)])
                    at += window
                if at < n and (full := packer.place((doc_id, at, ids[at:].copy(), n), n - at)):
                    finish(full)
                if packer.n_open > window:
                    for held in packer.merge(cut):
                        if full := packer.keep(held, sum(size for _, size in held)):
                            finish(full)
            yield out()
        for held in packer.merge(cut):
            finish(held)
        yield out()

    return docs.select(docs[id_col].cast("long").alias("doc_id"), docs[text_col].alias("text")).mapInArrow(run, SCHEMA)
