"""What the folded form is compared with."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import sequitur as sq


def raw(calls: DataFrame) -> DataFrame:
    """n_calls, bytes of an uncompressed trace: 16 bytes of times a call and the record's text."""
    params = F.aggregate("params", F.lit(0), lambda n, p: n + F.octet_length(F.coalesce(p["val"], F.lit(""))))
    return calls.agg(F.count("*").alias("n_calls"), F.sum(16 + F.octet_length("func") + params).cast("long").alias("bytes"))


def profile(calls: DataFrame, by: tuple[str, ...] = ("func",)) -> DataFrame:
    """An aggregating profiler: a few statistics a function; the order is lost."""
    d = F.col("dur")
    return calls.groupBy(*by).agg(F.count("*").alias("n_calls"), F.min(d).alias("dur_min"), F.max(d).alias("dur_max"), F.avg(d).alias("dur_avg"), F.stddev_pop(d).alias("dur_std"))


#: Parameters that the two other tracers leave out, by kind.
DROPS = {"P": ("handle:request", "buffer", "handle:type"), "Q": ("buffer",)}


def project(calls: DataFrame, tool: str, functions: tuple[str, ...] | None = None, tags: bool = False) -> DataFrame:
    """Calls as comparison tracer P or Q would keep them. Q drops tags unless asked."""
    if tool not in DROPS:
        raise ValueError(f"unknown tool {tool!r}")
    gone = DROPS[tool] + (("tag",) if tool == "Q" and not tags else ())
    kept = calls if functions is None else calls.filter(F.col("func").isin(*functions))
    return kept.withColumn("params", F.filter("params", lambda p: ~p["kind"].isin(*gone)))


def per_rank(local: DataFrame) -> DataFrame:
    """rows of signature tables kept by each process (no merge)."""
    return local.agg(F.count("*").alias("rows"), F.sum("n_calls").cast("long").alias("n_calls"))


def tandem(seq: list[int], width: int = 64) -> list[sq.Body]:
    """Loops folded inside a sliding width: whenever the last w symbols repeat the w before them, they become one
    more pass of a loop. A stand-in for the comparison tracer, whose own method is not described."""
    out: list[tuple] = []  # symbols, or (tuple of symbols, passes)
    for s in seq:
        out.append(s)
        for w in range(1, min(width, len(out) - 1) + 1):
            tail = tuple(out[-w:])
            before = out[-w - 1]
            if isinstance(before, tuple) and isinstance(before[0], tuple) and before[0] == tail:
                out[-w - 1 :] = [(tail, before[1] + 1)]
                break
            if 2 * w <= len(out) and tuple(out[-2 * w : -w]) == tail:
                out[-2 * w :] = [(tail, 2)]
                break
    rules: dict[int, sq.Body] = {0: []}

    def body(items) -> sq.Body:
        made = []
        for x in items:
            if isinstance(x, tuple):
                r = len(rules)
                rules[r] = []
                rules[r] = body(x[0])
                made.append((-r, x[1]))
            else:
                made.append((x, 1))
        return made

    rules[0] = body(out)
    return sq.canonical(rules)


def loop_fold(symbols: DataFrame, width: int = 64) -> DataFrame:
    """rank, grammar, n_calls, peak by tandem()."""
    from .grammar import _by_process, _grammars

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, held, out = None, [], []

        def close():
            if now is not None:
                seq = np.concatenate(held).tolist()
                out.append((now, sq.pack(tandem(seq, width)), len(seq), 0))

        for batch in batches:
            rank, term = batch.column(0).to_numpy(), batch.column(2).to_numpy()
            if not len(rank):
                continue
            edge = np.flatnonzero(np.diff(rank)) + 1
            for a, b in zip([0, *edge.tolist()], [*edge.tolist(), len(rank)], strict=True):
                if rank[a] != now:
                    close()
                    now, held = int(rank[a]), []
                held.append(term[a:b])
        close()
        yield _grammars(out)

    return _by_process(symbols).mapInArrow(run, "rank bigint, grammar binary, n_calls bigint, peak bigint")
