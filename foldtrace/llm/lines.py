"""Site-relative line frequency: lines that too large a share of a host's pages hold are boilerplate.
DataFrame functions only.

A line is compared by the 64-bit hash of its trimmed text inside its host. Per host, the pages that hold
a line are counted (each page once) and divided by all pages of the host; a line above ``ratio`` that at
least ``min_pages`` pages hold is dropped from every page of that host. A page all of whose lines would go
is left whole: so are the copies of a page that has many, which belong to the near-duplicate operators.
Every other page loses its boilerplate lines, however much of it they are.

At most (mean distinct lines a page) / ratio lines of a host can be boilerplate, so a host's list is
bounded however many pages it has. The lists are broadcast below ``broadcast_lines`` entries, else joined
by host, where adaptive execution splits the hot hosts' pages.

Defined cases: a null text stays null and counts as a page without lines; blank lines are kept; a null
host is a host of its own; repeated rows are pages of their own; a dropped line takes its line break
along; an empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import as_row, frozen, from_row


def _keys(lines: Column) -> Column:
    return F.transform(lines, lambda x: F.when(F.trim(x) != "", F.xxhash64(F.trim(x))))


def boilerplate_lines(docs: DataFrame, host_col: str = "source", text_col: str = "text", ratio: float = 0.05, min_pages: int = 5) -> DataFrame:
    """host, lines (list of line keys): what is boilerplate on each host."""
    host = F.coalesce(F.col(host_col).cast("string"), F.lit(""))
    lines = F.split(F.coalesce(F.col(text_col), F.lit("")), "\n")
    each = docs.select(host.alias("host"), F.explode(F.array_distinct(F.array_compact(_keys(lines)))).alias("line"))
    counts = each.groupBy("host", "line").agg(F.count("*").alias("n")).filter(F.col("n") >= min_pages)
    pages = docs.groupBy(host.alias("host")).agg(F.count("*").alias("pages"))
    common = counts.join(pages, "host").filter(F.col("n") > ratio * F.col("pages"))
    return common.groupBy("host").agg(F.array_sort(F.collect_list("line")).alias("lines"))


def drop_boilerplate(
    docs: DataFrame,
    host_col: str = "source",
    text_col: str = "text",
    ratio: float = 0.05,
    min_pages: int = 5,
    broadcast_lines: int = 500_000,
    report: bool = True,
) -> DataFrame:
    """docs with the cleaned text; with report, also n_lines and n_dropped, the lines before and those dropped."""
    found = frozen(boilerplate_lines(docs, host_col, text_col, ratio, min_pages).withColumnRenamed("lines", "drop"))
    size = found.agg(F.coalesce(F.sum(F.size("drop") + 4), F.lit(0)).alias("n")).head()["n"]
    rows = docs.select(as_row(docs), F.coalesce(F.col(host_col).cast("string"), F.lit("")).alias("host"), F.col(text_col).alias("text"))
    if size <= broadcast_lines:
        joined = rows.join(F.broadcast(found), "host", "left")
    else:
        key = F.xxhash64("host")
        joined = rows.withColumn("k", key).join(found.select(key.alias("k"), "drop"), "k", "left")
    lines = F.split("text", "\n")
    kept = F.filter(lines, lambda x: (F.trim(x) == "") | ~F.array_contains("drop", F.xxhash64(F.trim(x))))
    joined = joined.withColumn("kept", F.when(F.col("drop").isNull(), lines).otherwise(kept))
    text = F.array_join("kept", "\n")
    fewer = F.size("kept") < F.size(lines)
    whole = F.col("text").isNull() | ~fewer | ~F.exists("kept", lambda x: F.trim(x) != "")
    joined = joined.withColumn("whole", whole)
    n_lines = F.when(F.col("text").isNull(), 0).otherwise(F.size(lines))
    n_dropped = F.when(F.col("whole"), 0).otherwise(F.size(lines) - F.size("kept"))
    out = from_row(docs, **{text_col: F.when(F.col("whole"), F.col("text")).otherwise(text)})
    return joined.select(*out, *([n_lines.alias("n_lines"), n_dropped.alias("n_dropped")] if report else []))
