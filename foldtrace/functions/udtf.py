"""Table functions for SQL: expansion of one grammar, call counts of one grammar."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from . import sequitur as sq


@udtf(returnType="seq bigint, term bigint")
class GrammarExpand:
    """grammar_expand(grammar): the terminals in order."""

    def eval(self, grammar: bytes):
        for k, t in enumerate(sq.expand(sq.unpack(bytes(grammar)))):
            yield k, t


@udtf(returnType="term bigint, n bigint")
class GrammarCounts:
    """grammar_counts(grammar): how often each terminal comes, without expansion."""

    def eval(self, grammar: bytes):
        yield from sq.weights(sq.unpack(bytes(grammar))).items()


@udtf(returnType="seq bigint, func string")
class SkeletonRun:
    """skeleton_run(text, gid): the calls that a generated program's routine for a grammar makes."""

    def eval(self, text: str, gid: int):
        made: list[str] = []
        names = {"call": lambda func, tid, params: made.append(func)}
        exec(compile(text, f"g{gid}", "exec"), names)  # the program that skeleton.generate() wrote
        names[f"g{gid}_r0"]()
        yield from enumerate(made)


def register(spark: SparkSession) -> None:
    """The SQL names: grammar_expand, grammar_counts, skeleton_run, fold_sequence."""
    from ..operators.grammar import fold_sequence

    spark.udtf.register("grammar_expand", GrammarExpand)
    spark.udtf.register("grammar_counts", GrammarCounts)
    spark.udtf.register("skeleton_run", SkeletonRun)
    spark.udf.register("fold_sequence", fold_sequence())
