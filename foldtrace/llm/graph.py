"""Connected components by hooking and pointer jumping; edges and labels stay distributed."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import frozen


def unplaced(df: DataFrame, *cols: str) -> DataFrame:
    """df, with Spark unaware of how the columns are partitioned: a join then deals both sides out itself, and
    adaptive execution can split the hot keys of either. What the optimizer can see through doesn't do: it folds x + 0
    away, and carries what it infers from other forms from one checkpoint to the next."""
    return df.withColumns({c: F.when(F.spark_partition_id() >= 0, F.col(c)) for c in cols})


def _both(df: DataFrame, *pairs: tuple[str, str]) -> DataFrame:
    ends = [F.struct(F.col(a).alias("node"), F.col(b).alias("component")) for a, b in pairs]
    return df.select(F.explode(F.array(*ends)).alias("x")).select("x.*")


def components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """edges (u, v) of long ids -> node, component (smallest id reachable), for all nodes with an edge to another.

    Each round gives the ends of an edge, and the nodes their labels name, the smaller label of the two, and then
    every node the label of its label; rounds grow with the logarithm of the longest path, and the first round that
    changes nothing is the last."""
    edges = frozen(edges.select("u", "v").filter("u <> v").distinct())
    start = edges.withColumn("m", F.least("u", "v"))
    labels = _both(start, ("u", "m"), ("v", "m")).groupBy("node").agg(F.min("component").alias("component"))
    labels = frozen(labels.withColumn("moved", F.lit(True)))
    for _ in range(max_rounds):
        at = unplaced(labels, "node").select("node", "component")
        open_ = unplaced(edges, "u", "v").join(at.toDF("u", "lu"), "u").join(at.toDF("v", "lv"), "v").filter("lu <> lv")
        told = _both(open_.withColumn("m", F.least("lu", "lv")), ("u", "m"), ("v", "m"), ("lu", "m"), ("lv", "m"))
        told = told.withColumn("old", F.lit(None).cast("long")).unionByName(labels.select("node", "component", F.col("component").alias("old")))
        new = told.groupBy("node").agg(F.min("component").alias("component"), F.max("old").alias("old"))
        jump = unplaced(new, "node").select(F.col("node").alias("component"), F.col("component").alias("further"))
        best = F.least("component", "further")
        labels = unplaced(new, "component").join(jump, "component", "left").select("node", best.alias("component"), (best != F.col("old")).alias("moved"))
        labels = frozen(labels)
        if labels.filter("moved").isEmpty():
            return labels.drop("moved")
    raise RuntimeError(f"components did not settle in {max_rounds} rounds")
