"""A trace from call records to one signature table and grammars, and back."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.storage import cut
from ..operators import grammar, merge, signature


@dataclass(frozen=True)
class Folded:
    cst: DataFrame
    grammars: DataFrame  # of each process

    def unique(self) -> DataFrame:
        return cut(merge.unique_grammars(self.grammars))

    def symbols(self) -> DataFrame:
        return grammar.expand(self.grammars)


def fold(calls: DataFrame, runs: bool = True, chunk: int = 10_000_000) -> Folded:
    """Global terminals first, then one grammar a process: induction sees only which symbols are equal, so the order
    of the two steps doesn't matter, and relabelling is saved. If any process has more than chunk calls, processes are
    folded in chunks of that length and the chunks' grammars joined."""
    encoded = signature.compose(calls)
    cst = cut(signature.merge_hash(encoded))
    symbols = signature.symbolise(encoded, cst)
    longest = calls.groupBy("rank").agg(F.count("*").alias("n")).agg(F.max("n").alias("n")).head()["n"] or 0
    return Folded(cst, cut(grammar.induce(symbols, runs) if longest <= chunk else grammar.induce_chunked(symbols, chunk, runs)))


def calls_of(symbols: DataFrame, cst: DataFrame) -> DataFrame:
    """rank, seq, func, tid, params (name -> value as structs) of decoded terminals."""
    return symbols.join(cst.select("term", "func", "tid", "sig"), "term").select("rank", "seq", "func", "tid", signature.parse(F.col("sig")).alias("params"))


def counts(folded: Folded) -> DataFrame:
    """func, n_calls from rule weights alone: grammars are not expanded."""
    from ..operators import analysis

    return analysis.counts(folded.grammars, folded.cst)
