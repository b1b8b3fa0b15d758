"""Skeleton programs: one routine for each rule of the grammar, a main that dispatches by process, and replay."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import sequitur as sq
from ..functions.storage import cut
from . import merge
from .signature import NULL, PART

LINES = "gid bigint, fn_id int, line_no int, text string"


def decode_cst(cst: DataFrame, catalogue: DataFrame) -> DataFrame:
    """The signature table with each function's catalogue entry (null for functions it lacks)."""
    return cst.join(F.broadcast(catalogue), "func", "left")  # the catalogue has a few dozen rows


def call_text(sig: str, dialect: str = "python") -> str:
    """One call with its parameters inlined: constants by name, the rest as quoted values."""
    func, tid, *params = sig.split(PART)
    shown = []
    for p in params:
        if p:
            name, _, value = p.partition("=")
            shown.append((name, None if value == NULL else value))
    if dialect == "python":
        return f"call({func!r}, {tid!r}, {shown!r})"
    args = ", ".join(f"/* {n} */ " + ("NULL" if v is None else v if v.lstrip("-").isdigit() else '"' + v.replace("\\", "\\\\").replace('"', '\\"') + '"') for n, v in shown)
    return f"{func}({args});"


def routine(gid: int, rule: int, body: sq.Body, text: dict[int, str], dialect: str) -> list[str]:
    """Lines of one rule's routine: no parameters, no result; an exponent is a counted loop."""
    name = lambda r: f"g{gid}_r{r}"
    lines = [f"def {name(rule)}():"] if dialect == "python" else [f"static void {name(rule)}(void) {{"]
    for s, n in body:
        what = text[s] if s >= 0 else f"{name(-s)}()" + ("" if dialect == "python" else ";")
        if n == 1:
            lines.append(f"    {what}")
        elif dialect == "python":
            lines += [f"    for _ in range({n}):", f"        {what}"]
        else:
            lines += [f"    for (long i = 0; i < {n}L; i++)", f"        {what}"]
    if dialect == "python":
        return lines if body else [*lines, "    pass"]
    return [*lines, "}"]


def rule_index(unique: DataFrame) -> DataFrame:
    """gid, rule, body (symbols with their exponents; rules are negative, terminals not): one row for each rule of the
    different grammars, so a rule is found by its key without unpacking the grammar again."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        step = pa.list_(pa.struct([("sym", pa.int64()), ("times", pa.int64())]))
        for batch in batches:
            rows = []
            for gid, data in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                rows += [(gid, r, [{"sym": s, "times": n} for s, n in body]) for r, body in enumerate(sq.unpack(data))]
            cols = list(zip(*rows, strict=True)) or [[]] * 3
            types = [pa.int64(), pa.int32(), step]
            yield pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(cols, types, strict=True)], names=["gid", "rule", "body"])

    return unique.select("gid", "grammar").mapInArrow(run, "gid bigint, rule int, body array<struct<sym:bigint,times:bigint>>")


def expanded_lengths(index: DataFrame, max_depth: int = 64) -> DataFrame:
    """gid, rule, length: calls that a rule stands for, by lookups in the index. A rule is done once all rules in its
    body are, so rounds are as many as the grammar is deep, and nothing is expanded."""
    parts = cut(index.select("gid", "rule", F.explode_outer("body").alias("s")).select("gid", "rule", "s.sym", "s.times"))
    own = parts.groupBy("gid", "rule").agg(F.coalesce(F.sum(F.when(F.col("sym") >= 0, F.col("times"))), F.lit(0)).alias("own"), F.coalesce(F.sum(F.when(F.col("sym") < 0, 1)), F.lit(0)).alias("inner"))
    own = cut(own)
    uses = cut(parts.filter("sym < 0").select("gid", "rule", (-F.col("sym")).cast("int").alias("used"), "times"))
    done = cut(own.filter("inner = 0").select("gid", "rule", F.col("own").alias("length")))
    for _ in range(max_depth):
        met = uses.join(done.withColumnRenamed("rule", "used"), ["gid", "used"]).groupBy("gid", "rule").agg(F.sum(F.col("times") * F.col("length")).alias("more"), F.count("*").alias("met"))
        ready = own.join(met, ["gid", "rule"]).filter("met = inner").select("gid", "rule", (F.col("own") + F.col("more")).alias("length"))
        new = cut(ready.join(done.select("gid", "rule"), ["gid", "rule"], "left_anti"))
        if new.isEmpty():
            return done
        done = cut(done.unionByName(new))
    raise RuntimeError("rules are nested too deep")


def generate(unique: DataFrame, cst: DataFrame, dialect: str = "python") -> DataFrame:
    """gid, fn_id (rule), line_no, text: the routines of all different grammars. A grammar's own terminals come with
    it, so no task needs the whole signature table."""
    if dialect not in ("python", "c"):
        raise ValueError(f"unknown dialect {dialect!r}")
    from .analysis import term_counts

    used = term_counts(unique.select(F.col("gid").alias("rank"), "grammar")).select(F.col("rank").alias("gid"), "term")
    texts = used.join(cst.select("term", "sig"), "term").groupBy("gid").agg(F.collect_list(F.struct("term", "sig")).alias("terms"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for gid, data, terms in zip(*(batch.column(k).to_pylist() for k in range(3)), strict=True):
                text = {t["term"]: call_text(t["sig"], dialect) for t in terms or []}
                for r, body in enumerate(sq.unpack(data)):
                    rows += [(gid, r, k, line) for k, line in enumerate(routine(gid, r, body, text, dialect))]
            cols = list(zip(*rows, strict=True)) or [[]] * 4
            types = [pa.int64(), pa.int32(), pa.int32(), pa.string()]
            yield pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(cols, types, strict=True)], names=["gid", "fn_id", "line_no", "text"])

    return unique.select("gid", "grammar").join(texts, "gid", "left").select("gid", "grammar", "terms").mapInArrow(run, LINES)


def main_lines(ranges: DataFrame, dialect: str = "python") -> DataFrame:
    """gid, fn_id -1, line_no, text: one dispatch line for each range of processes with one grammar."""
    if dialect == "python":
        text = F.format_string("    if %d <= rank <= %d: g%d_r0()", "rank_lo", "rank_hi", "gid")
    else:
        text = F.format_string("    if (rank >= %d && rank <= %d) g%d_r0();", "rank_lo", "rank_hi", "gid")
    at = F.row_number().over(Window.partitionBy("gid").orderBy("rank_lo"))
    return ranges.select("gid", F.lit(-1).alias("fn_id"), at.cast("int").alias("line_no"), text.alias("text"))


def naive(calls: DataFrame) -> DataFrame:
    """rank, line_no, text: one line for each call of the trace (the baseline)."""
    vals = F.array_join(F.transform("params", lambda p: F.concat(p["name"], F.lit("="), F.coalesce(p["val"], F.lit("NULL")))), ", ")
    return calls.select("rank", F.col("seq").alias("line_no"), F.concat("func", F.lit("("), vals, F.lit(");")).alias("text"))


def variable_scope(unique: DataFrame) -> DataFrame:
    """gid, term, routines, scope: a symbol that one routine uses is local to it, others are global."""
    from .grammar import rules_of

    rows = rules_of(unique.select(F.col("gid").alias("rank"), "grammar"))
    used = rows.select(F.col("scope").cast("long").alias("gid"), "rule_id", F.explode("body").alias("x")).filter("x.sym >= 0")
    found = used.groupBy("gid", F.col("x.sym").alias("term")).agg(F.countDistinct("rule_id").alias("routines"))
    return found.withColumn("scope", F.when(F.col("routines") > 1, "global").otherwise("local"))


def place_buffers(uses: DataFrame, frees: DataFrame, all_calls: bool = False) -> DataFrame:
    """seg, first_use, freed_at: a buffer is allocated at its first use; its free is kept only if a call used it
    (all_calls: every free)."""
    first = uses.groupBy("seg").agg(F.min("seq").alias("first_use"))
    return first.join(frees.select("seg", F.col("seq").alias("freed_at")), "seg", "full" if all_calls else "left")


def nd_loops(calls: DataFrame, tests: tuple[str, ...]) -> DataFrame:
    """Loops around tests of completion: rank, first_seq, last_seq, n_tests, between. Consecutive tests with the same
    calls between them (as text) are one loop; it is replayed as a loop until all has completed."""
    is_test = F.col("func").isin(*tests)
    upto = Window.partitionBy("rank").orderBy("seq").rowsBetween(Window.unboundedPreceding, 0)
    marked = calls.withColumn("k", F.count(F.when(is_test, 1)).over(upto)).filter("k > 0")
    body = F.array_join(F.transform(F.array_sort(F.collect_list(F.when(~is_test, F.struct("seq", "func")))), lambda x: x["func"]), ",")
    each = marked.groupBy("rank", "k").agg(F.min("seq").alias("seq"), body.alias("between"))
    last = F.max("k").over(Window.partitionBy("rank"))
    each = each.withColumn("closed", F.col("k") < last)  # what follows the last test is no part of a loop
    island = F.col("k") - F.row_number().over(Window.partitionBy("rank", "between").orderBy("k"))
    runs = each.filter("closed").withColumn("island", island).groupBy("rank", "between", "island").agg(F.min("seq").alias("first_seq"), F.max("seq").alias("last_seq"), F.count("*").alias("n_tests"))
    return runs.filter("n_tests > 1").drop("island")


def replay(grammars: DataFrame, unique: DataFrame, cst: DataFrame) -> DataFrame:
    """rank, seq, sig: the generated python routines run for every process, their calls recorded."""
    texts = cut(program_text(generate(unique, cst)))
    own = merge.owners(grammars, unique).select("gid", F.explode("ranks").alias("rank"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for rank, gid, text in zip(*(batch.column(k).to_pylist() for k in range(3)), strict=True):
                made: list[str] = []

                def call(func, tid, params, made=made):
                    parts = [f"{n}={NULL if v is None else v}" for n, v in params] or [""]
                    made.append(PART.join([func, tid, *parts]))

                names = {"call": call}
                exec(compile(text, f"g{gid}", "exec"), names)  # the program that generate() wrote
                names[f"g{gid}_r0"]()
                yield pa.RecordBatch.from_arrays([pa.array([rank] * len(made), pa.int64()), pa.array(range(len(made)), pa.int64()), pa.array(made, pa.string())], names=["rank", "seq", "sig"])

    return own.join(texts, "gid").select("rank", "gid", "text").mapInArrow(run, "rank bigint, seq bigint, sig string")


def program_text(lines: DataFrame) -> DataFrame:
    """gid, text: a grammar's routines as one source text."""
    rows = F.array_sort(F.collect_list(F.struct("fn_id", "line_no", "text")))
    return lines.groupBy("gid").agg(F.array_join(F.transform(rows, lambda x: x["text"]), "\n").alias("text"))
