"""Quality rules: text statistics as Spark expressions and a decision list learned from labels.
DataFrame functions only on the data's path; the list is learned on the driver from a bounded sample.

Words are runs of anything but ASCII white space. The learner is sequential covering: it grows a
conjunction of thresholds on two thirds of what is left of the sample (by gain in information), prunes
it on the last third, keeps it if it is precise enough there, removes what it covers and goes on. The
rules become one ordered conditional expression: the first rule that holds decides.

Defined cases: a null text has no words; no labels at all, or labels of one kind only, give an empty
list, which keeps everything; labels that are null are left out; repeated rows count each.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import filled

#: ASCII white space as a pattern, and the symbols counted as markup.
SPACE, SYMBOLS = r"[\x20\x09-\x0D]+", "#*$%&|<>"


def base_stats(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """Adds n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words and further counts that rules may use."""
    text = filled(text_col)
    solid = F.translate(text, " \t\n\x0b\f\r", "")
    lines = F.filter(F.split(text, "\n"), lambda x: F.translate(x, " \t\n\x0b\f\r", "") != "")
    counted = _let(
        F.filter(F.split(text, SPACE), lambda w: w != ""),
        lambda w: F.struct(F.size(w).alias("words"), F.size(F.array_distinct(w)).alias("kinds"), _repeated(w).alias("repeated")),
    )
    lined = _let(lines, lambda x: F.struct(F.size(x).alias("lines"), F.size(F.array_distinct(x)).alias("kinds")))
    less = lambda cut: (F.char_length(text) - F.char_length(cut)).cast("long")
    df = docs.withColumn("_w", counted).withColumn("_l", lined)
    return df.withColumns(
        {
            "n_words": F.col("_w.words").cast("long"),
            "word_chars": F.char_length(solid).cast("long"),
            "n_symbols": less(F.translate(text, SYMBOLS, "")),
            "n_dup_lines": (F.col("_l.lines") - F.col("_l.kinds")).cast("long"),
            "n_repeat_words": F.col("_w.repeated").cast("long"),
            "n_upper": less(F.regexp_replace(text, r"\p{Lu}", "")),
            "n_digits": less(F.translate(text, "0123456789", "")),
            "n_marks": less(F.translate(text, ".,;:!?", "")),
            "n_lines": F.col("_l.lines").cast("long"),
            "n_kinds": F.col("_w.kinds").cast("long"),
        }
    ).drop("_w", "_l")


def _let(value: Column, body) -> Column:
    """body(value) with the value computed once, wherever the optimizer moves the expression."""
    return F.get(F.transform(F.array(value), body), 0)


def _repeated(words: Column) -> Column:
    """How many words lie in windows of three words that come twice or more; windows are 64-bit keys."""
    last = F.size(words) - 3
    starts = F.sequence(F.lit(0), F.greatest(last, F.lit(0)))
    keys = F.transform(starts, lambda i: F.xxhash64(F.get(words, i), F.get(words, i + 1), F.get(words, i + 2)))

    def marked(order: Column) -> Column:
        same = lambda x, n: (x["k"] == F.get(order, n - 1)["k"]) | (x["k"] == F.get(order, n + 1)["k"])
        twice = F.filter(order, lambda x, n: F.coalesce(same(x, n), F.lit(False)))
        return F.size(F.array_distinct(F.flatten(F.transform(twice, lambda x: F.array(x["i"], x["i"] + 1, x["i"] + 2)))))

    found = _let(
        keys,
        lambda k: F.when(
            F.size(F.array_distinct(k)) < F.size(k),
            _let(F.sort_array(F.transform(k, lambda x, i: F.struct(x.alias("k"), i.alias("i")))), marked),
        ).otherwise(0),
    )
    return F.when(last >= 1, found).otherwise(0)


def base_failed() -> Column:
    return (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))


def ratios() -> dict[str, Column]:
    """The features that rules put thresholds on."""
    n = F.greatest(F.col("n_words"), F.lit(1))
    c = F.greatest(F.col("word_chars"), F.lit(1))
    return {
        "n_words": F.col("n_words").cast("double"),
        "mean_word": F.col("word_chars") / n,
        "symbols_a_word": F.col("n_symbols") / n,
        "upper_a_char": F.col("n_upper") / c,
        "digits_a_char": F.col("n_digits") / c,
        "marks_a_word": F.col("n_marks") / n,
        "dup_lines": F.col("n_dup_lines") / F.greatest(F.col("n_lines"), F.lit(1)),
        "repeats": F.col("n_repeat_words") / n,
        "kinds": F.col("n_kinds") / n,
        "words_a_line": F.col("n_words") / F.greatest(F.col("n_lines"), F.lit(1)),
    }


@dataclass(frozen=True)
class Rule:
    """All of (feature, ">=" or "<=", threshold) hold -> reject."""

    terms: tuple[tuple[str, str, float], ...]

    def holds(self, row: dict[str, float]) -> bool:
        return all(row[f] >= t if op == ">=" else row[f] <= t for f, op, t in self.terms)

    def column(self) -> Column:
        cols, out = ratios(), F.lit(True)
        for f, op, t in self.terms:
            out = out & (cols[f] >= t if op == ">=" else cols[f] <= t)
        return out


def _gain(p0: int, n0: int, p: int, n: int) -> float:
    """Information gained on the covered positives."""
    return p * (math.log2(p / (p + n)) - math.log2(p0 / (p0 + n0))) if p and p0 else 0.0


def _grow(rows: list[tuple[dict, bool]], features: list[str], max_terms: int) -> Rule:
    terms: list[tuple[str, str, float]] = []
    while len(terms) < max_terms:
        p0 = sum(bad for _, bad in rows)
        n0 = len(rows) - p0
        if not p0 or not n0:
            break
        best = (0.0, None)
        for f in features:
            order = sorted(((x[f], bad) for x, bad in rows), key=lambda v: v[0])
            total_p, p, n = p0, 0, 0
            for k, (v, bad) in enumerate(order[:-1]):
                p, n = p + bad, n + (not bad)
                if order[k + 1][0] == v:
                    continue
                cut = (v + order[k + 1][0]) / 2
                best = max(best, (_gain(p0, n0, p, n), (f, "<=", cut)), (_gain(p0, n0, total_p - p, n0 - n), (f, ">=", cut)), key=lambda b: b[0])
        if best[1] is None:
            break
        terms.append(best[1])
        rule = Rule((best[1],))
        rows = [r for r in rows if rule.holds(r[0])]
    return Rule(tuple(terms))


def _prune(rule: Rule, rows: list[tuple[dict, bool]]) -> Rule:
    def worth(r: Rule) -> float:
        hit = [bad for x, bad in rows if r.holds(x)]
        return (2 * sum(hit) - len(hit)) / len(hit) if hit else -1.0

    while len(rule.terms) > 1:
        shorter = [Rule(rule.terms[:k] + rule.terms[k + 1 :]) for k in range(len(rule.terms))]
        best = max(shorter, key=worth)
        if worth(best) < worth(rule):
            break
        rule = best
    return rule


def learn(rows: list[tuple[dict, bool]], features: list[str], min_precision: float = 0.98, min_cover: int = 5, max_rules: int = 12, max_terms: int = 4) -> list[Rule]:
    """Sequential covering of the rows marked bad. The order of rows is part of the input."""
    rules: list[Rule] = []
    left = list(rows)
    while len(rules) < max_rules and sum(bad for _, bad in left) >= min_cover:
        grow, prune = [r for k, r in enumerate(left) if k % 3], left[::3]
        rule = _prune(_grow(grow, features, max_terms), prune)
        hit = [bad for x, bad in rows if rule.holds(x)]
        if not rule.terms or sum(hit) < min_cover or sum(hit) < min_precision * len(hit):
            break
        rules.append(rule)
        left = [r for r in left if not rule.holds(r[0])]
    return rules


def learn_from(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", max_rows: int = 6000, **how) -> list[Rule]:
    """A decision list from at most max_rows labelled ids, those with the smallest hash (a documented bound on the
    sample; documents that fail the base rules teach nothing and are left out). An id labelled or met more than once
    counts once: with its worst label and its smallest text. Only the wanted documents' statistics are computed."""
    wanted = (
        labels.filter(F.col(id_col).isNotNull() & F.col(label_col).isNotNull())
        .groupBy(F.col(id_col).alias("_id"))
        .agg(F.min(label_col).alias("_good"))
        .withColumn("_h", F.xxhash64("_id"))
        .orderBy("_h", "_id")
        .limit(max_rows)
    )
    known = spark_rows(wanted)  # at most max_rows rows
    texts = docs.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_text")).join(F.broadcast(known.select("_id")), "_id", "left_semi")
    stats = base_stats(texts.groupBy("_id").agg(F.min("_text").alias("_text")), "_text").join(F.broadcast(known), "_id")
    cols = ratios()
    found = stats.select("_h", "_id", base_failed().alias("_failed"), (F.col("_good") == 0).alias("_bad"), *[c.alias(f) for f, c in cols.items()]).collect()
    rows = [({f: r[f] for f in cols}, r["_bad"]) for r in sorted(found, key=lambda r: (r["_h"], r["_id"])) if not r["_failed"]]
    return learn(rows, list(cols), **how)


def spark_rows(rows: DataFrame) -> DataFrame:
    """A few rows, taken to the driver and given back as a table of its own: used twice, found once."""
    return rows.sparkSession.createDataFrame(rows.collect(), rows.schema)


def decide(rules: list[Rule]) -> Column:
    """The list as an ordered conditional: number of the first rule that holds (from 1), 0 for none."""
    out = None
    for k, r in enumerate(rules, 1):
        out = F.when(r.column(), k) if out is None else out.when(r.column(), k)
    return F.lit(0) if out is None else out.otherwise(0)


def apply_rules(docs: DataFrame, labels: DataFrame, text_col: str = "text", id_col: str = "doc_id", **how) -> DataFrame:
    """docs with their statistics, base_failed, rule (0: none) and kept."""
    rules = learn_from(docs, labels, id_col, text_col, **how)
    stats = base_stats(docs, text_col).withColumn("base_failed", base_failed()).withColumn("rule", F.when(F.col("base_failed"), 0).otherwise(decide(rules)))
    return stats.withColumn("kept", ~F.col("base_failed") & (F.col("rule") == 0))
