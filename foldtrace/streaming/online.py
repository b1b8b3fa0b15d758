"""The online form: calls of a stream are folded process by process as they come; batch jobs merge at the end.

State of a process: its calls not yet past the watermark (to be put in order), its signature table, and its folded
prefix as grammar bytes. A late call (older than the watermark) is counted and dropped, never spliced into a
finished string (Spark drops rows older than the watermark before they come here and counts them in its progress).
State grows with the grammar, not with the calls.
"""

from __future__ import annotations

import heapq
import pickle
from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from ..functions import sequitur as sq

FOLDED = "rank bigint, n_calls bigint, late bigint, grammar binary, signatures array<string>, tail array<bigint>"


class Folding(StatefulProcessor):
    """Rows (rank, t_us, id, sig) -> one row a process and batch: what is folded so far, and as tail the calls that
    wait for the watermark, in order."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.state = handle.getValueState("folded", "data binary")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        rank = int(key[0])
        s = pickle.loads(self.state.get()[0]) if self.state.exists() else {"held": [], "terms": {}, "folder": sq.Folder(), "n": 0, "late": 0, "upto": -1}
        for batch in rows:
            s["held"] += list(zip(batch["t_us"].tolist(), batch["id"].tolist(), batch["sig"].tolist(), strict=True))
        mark = timerValues.getCurrentWatermarkInMs() * 1000
        held = []
        for t, i, sig in sorted(s["held"]):
            if t <= s["upto"]:
                s["late"] += 1
            elif t < mark:
                s["folder"].feed(s["terms"].setdefault(sig, len(s["terms"])))
                s["n"] += 1
            else:
                held.append((t, i, sig))
        s["held"], s["upto"] = held, max(s["upto"], mark - 1)
        tail = [s["terms"].setdefault(sig, len(s["terms"])) for _, _, sig in held]
        self.state.update((pickle.dumps(s),))
        terms = sorted(s["terms"], key=s["terms"].get)
        yield pd.DataFrame({"rank": [rank], "n_calls": [s["n"]], "late": [s["late"]], "grammar": [sq.pack(s["folder"].rules())], "signatures": [terms], "tail": [tail]})

    def close(self) -> None:
        pass


def calls_of(stream: DataFrame, delay: str = "1 hour") -> DataFrame:
    """A stream of events (event_id, ts, user_id, event_type) as calls with a watermark."""
    timed = stream.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay)
    return timed.select(F.col("user_id").alias("rank"), F.unix_micros("ts").alias("t_us"), F.col("event_id").alias("id"), F.col("event_type").alias("sig"), "ts")


def deduplicated(stream: DataFrame, delay: str = "1 hour") -> DataFrame:
    """Events delivered again inside the watermark's delay count once."""
    return stream.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


def fold(calls: DataFrame) -> DataFrame:
    """Folded state of each process, update by update."""
    return calls.groupBy("rank").transformWithStateInPandas(Folding(), FOLDED, "Update", "EventTime")


def means(stream: DataFrame) -> DataFrame:
    """The default timing mode online: mean duration of each signature so far (update or complete mode)."""
    return stream.groupBy(F.col("event_type").alias("sig")).agg(F.count("*").alias("n_calls"), F.avg("value").alias("dur_mean"))


def windowed(stream: DataFrame, kind: str = "tumbling", width: str = "6 hours", slide: str = "3 hours", gap: str = "12 hours", delay: str = "1 hour") -> DataFrame:
    """Counts and durations of calls in tumbling, sliding or session windows (a session is a phase of a process)."""
    timed = stream.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay)
    if kind == "session":
        return timed.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n"), F.sum("value").alias("dur"))
    w = {"tumbling": F.window("ts", width), "sliding": F.window("ts", width, slide)}[kind]
    return timed.groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n"), F.sum("value").alias("dur"))


def request_pairs(starts: DataFrame, ends: DataFrame, within: str = "24 hours", delay: str = "1 hour") -> DataFrame:
    """Stream-stream join of requests (rank, req, ts) with their completions in a bounded time."""
    a = starts.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay).alias("a")
    b = ends.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay).alias("b")
    on = F.expr(f"a.rank = b.rank AND a.req = b.req AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL {within}")
    return a.join(b, on).select("a.rank", "a.req", F.col("a.ts").alias("t_start"), F.col("b.ts").alias("t_end"))


class Matching(StatefulProcessor):
    """Sends and receives of one channel (src, dst, tag) in the order of the channel: the k-th meets the k-th. State
    is what still waits for its partner, and never both kinds at once."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.state = handle.getValueState("waiting", "data binary")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        matched, queues = pickle.loads(self.state.get()[0]) if self.state.exists() else (0, ([], []))
        for batch in rows:
            for seq, received in zip(batch["seq"].tolist(), batch["received"].tolist(), strict=True):
                queues[received].append(seq)
        for q in queues:
            q.sort()
        n = min(map(len, queues))
        pairs = [(int(key[0]), int(key[1]), int(key[2]), matched + k + 1, queues[0][k], queues[1][k]) for k in range(n)]
        self.state.update((pickle.dumps((matched + n, (queues[0][n:], queues[1][n:]))),))
        yield pd.DataFrame(pairs, columns=["src", "dst", "tag", "k", "send_seq", "recv_seq"]).astype("int64")

    def close(self) -> None:
        pass


def message_pairs(sends: DataFrame, recvs: DataFrame) -> DataFrame:
    """src, dst, tag, k, send_seq, recv_seq of two streams (src, dst, tag, seq), as the batch match gives them. A
    channel's messages don't overtake each other; each of the two streams brings a channel's rows in order."""
    one = lambda df, received: df.select(*[F.col(c).cast("long").alias(c) for c in ("src", "dst", "tag", "seq")], F.lit(received).alias("received"))
    both = one(sends, 0).unionByName(one(recvs, 1))
    return both.groupBy("src", "dst", "tag").transformWithStateInPandas(Matching(), "src bigint, dst bigint, tag bigint, k bigint, send_seq bigint, recv_seq bigint", "Append", "None")


class Pool(StatefulProcessor):
    """Symbols of one pool online: live objects, free ids and how many were ever used are the state."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.state = handle.getValueState("pool", "data binary")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        live, free, used = pickle.loads(self.state.get()[0]) if self.state.exists() else ({}, [], 0)
        out = []
        for t, birth, obj in sorted(x for batch in rows for x in zip(batch["t"].tolist(), batch["birth"].tolist(), batch["obj"].tolist(), strict=True)):
            if birth:
                live[obj] = heapq.heappop(free) if free else used
                used = max(used, live[obj] + 1)
                out.append((int(key[0]), str(key[1]), obj, t, live[obj]))
            elif obj in live:
                heapq.heappush(free, live.pop(obj))
        self.state.update((pickle.dumps((live, free, used)),))
        yield pd.DataFrame(out, columns=["rank", "pool", "obj", "born", "sym"]).astype({"rank": "int64", "obj": "int64", "born": "int64", "sym": "int64"})

    def close(self) -> None:
        pass


def symbol_ids(changes: DataFrame) -> DataFrame:
    """rank, pool, obj, born, sym of a stream of births and deaths (rank, pool, obj, t, birth: 1 or 0): the smallest
    free id of a pool of handles (by type), requests (by creating signature) or threads, as the batch form gives it.
    Each batch in order of time with deaths first, batches in order of arrival; state is the live objects."""
    return changes.groupBy("rank", "pool").transformWithStateInPandas(Pool(), "rank bigint, pool string, obj bigint, born bigint, sym bigint", "Append", "None")


class Recording(StatefulProcessor):
    """Partial tracing online: the switch of each process (on and off marks are functions) is the state."""

    def __init__(self, on: str, off: str, initial: bool = False):
        self.on, self.off, self.initial = on, off, initial

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.switch = handle.getValueState("switch", "lit boolean")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        lit = bool(self.switch.get()[0]) if self.switch.exists() else self.initial
        out: list[tuple] = []
        for t, i, sig in sorted(x for batch in rows for x in zip(batch["t_us"].tolist(), batch["id"].tolist(), batch["sig"].tolist(), strict=True)):
            if sig in (self.on, self.off):
                lit = sig == self.on
            elif lit:
                out.append((int(key[0]), t, i, sig))
        self.switch.update((lit,))
        yield pd.DataFrame(out, columns=["rank", "t_us", "id", "sig"]).astype({"rank": "int64", "t_us": "int64", "id": "int64"})

    def close(self) -> None:
        pass


def partial(calls: DataFrame, on: str, off: str, initial: bool = False) -> DataFrame:
    """Calls between marks; each batch in order of time, batches in order of arrival."""
    return calls.groupBy("rank").transformWithStateInPandas(Recording(on, off, initial), "rank bigint, t_us bigint, id bigint, sig string", "Append", "None")


class Dictionary(StatefulProcessor):
    """The histogram codec's dictionary online: frozen once the first samples of a signature are in."""

    def __init__(self, k: int = 8, first: int = 100):
        self.k, self.first = k, first

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.state = handle.getValueState("bins", "data binary")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        seen, n = pickle.loads(self.state.get()[0]) if self.state.exists() else ({}, 0)
        for b in (x for batch in rows for _, x in sorted(zip(batch["seq"].tolist(), batch["bin"].tolist(), strict=True))):
            if n < self.first:
                seen[b] = seen.get(b, 0) + 1
                n += 1
        self.state.update((pickle.dumps((seen, n)),))
        top = sorted(seen, key=lambda b: (-seen[b], b))[: 2**self.k]
        yield pd.DataFrame({"rank": int(key[0]), "key": key[1], "bin": top, "code": range(len(top))}).astype({"bin": "int32", "code": "int32"})

    def close(self) -> None:
        pass


def dictionary(values: DataFrame, k: int = 8, first: int = 100) -> DataFrame:
    """rank, key, bin, code of a stream of (rank, key, seq, bin)."""
    return values.groupBy("rank", "key").transformWithStateInPandas(Dictionary(k, first), "rank bigint, key string, bin int, code int", "Update", "None")


def finish(folded: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(grammars over global terminals, cst) of the last state of each process: what a batch job does at the end of
    input. Calls that still waited are folded on; tables are merged and grammars relabelled."""
    from ..functions.storage import numbered
    from ..operators.grammar import _grammars, concatenate
    from ..operators.merge import relabel

    def close(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for rank, n, data, tail in zip(*(batch.column(k).to_pylist() for k in range(4)), strict=True):
                parts = [g for g in (sq.unpack(data), sq.fold(tail)) if g[0]]
                out.append((rank, sq.pack(concatenate(parts)), n + len(tail), 0))
            yield _grammars(out)

    local = folded.select("rank", F.posexplode("signatures").alias("local_term", "sig"))
    first = local.groupBy("sig").agg(F.min(F.struct("rank", "local_term")).alias("at"))
    cst = numbered(first.select("sig", F.col("at.rank").alias("r"), F.col("at.local_term").alias("t")), "term", "r", "t").select("term", "sig")
    mapping = local.join(cst, "sig").select("rank", F.col("local_term").cast("long"), F.col("term").alias("global_term"))
    grammars = folded.select("rank", "n_calls", "grammar", "tail").mapInArrow(close, "rank bigint, grammar binary, n_calls bigint, peak bigint")
    return relabel(grammars, mapping), cst
