"""What is recorded of a call before it and after it, and which calls are recorded at all."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def split_dir(calls: DataFrame) -> DataFrame:
    """Adds inputs (known before the call) and outputs (known after it)."""
    return calls.withColumns(
        {
            "inputs": F.filter("params", lambda p: p["dir"].isin("in", "inout")),
            "outputs": F.filter("params", lambda p: p["dir"].isin("out", "inout")),
        }
    )


def status(calls: DataFrame) -> DataFrame:
    """Only the status parameters of each call: rank, seq, func, name, val; unsuccessful tests included."""
    return calls.select("rank", "seq", "func", F.explode(F.filter("params", lambda p: (p["kind"] == "status") & (p["dir"] != "in"))).alias("p")).select("rank", "seq", "func", "p.name", "p.val")


def between_marks(calls: DataFrame, on: str, off: str, initial: bool = False) -> DataFrame:
    """Calls while recording is on; marks are functions and are dropped. One window by process."""
    mark = F.when(F.col("func") == on, True).when(F.col("func") == off, False)
    before = Window.partitionBy("rank").orderBy("seq").rowsBetween(Window.unboundedPreceding, -1)
    state = F.coalesce(F.last(mark, ignorenulls=True).over(before), F.lit(initial))
    return calls.withColumn("_on", state).filter(F.col("_on") & ~F.col("func").isin(on, off)).drop("_on")
