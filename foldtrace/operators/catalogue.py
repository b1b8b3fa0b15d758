"""Functions known to the engine: their parameters, what a build supports, what each tool keeps."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: function, family, kind of completion; parameters as name:kind:dir[:length], where the length of an array is a
#: constant, "arg NAME", "last NAME" (last element of another array) or "group" (size of the group).
_ROWS = """
send p2p blocking buf:buffer:in count:value:in peer:rank:in tag:tag:in group:handle.group:in
recv p2p blocking buf:buffer:out count:value:in peer:rank:in tag:tag:in group:handle.group:in status:status:out
isend p2p start buf:buffer:in count:value:in peer:rank:in tag:tag:in group:handle.group:in req:handle.request:out
irecv p2p start buf:buffer:out count:value:in peer:rank:in tag:tag:in group:handle.group:in req:handle.request:out
sendrecv p2p blocking buf:buffer:in count:value:in peer:rank:in tag:tag:in group:handle.group:in status:status:out
wait completion wait req:handle.request:inout status:status:out
waitall completion wait count:value:in reqs:handle.request:inout:arg.count statuses:status:out:arg.count
waitsome completion wait count:value:in reqs:handle.request:inout:arg.count done:value:out indices:value:out:arg.count
test completion test req:handle.request:inout flag:value:out status:status:out
testsome completion test count:value:in reqs:handle.request:inout:arg.count done:value:out indices:value:out:arg.count
barrier collective blocking group:handle.group:in
bcast collective blocking buf:buffer:inout count:value:in root:rank:in group:handle.group:in
reduce collective blocking buf:buffer:in count:value:in root:rank:in group:handle.group:in
allreduce collective blocking buf:buffer:in count:value:in group:handle.group:in
gather collective blocking buf:buffer:in count:value:in root:rank:in group:handle.group:in
scatter collective blocking buf:buffer:in count:value:in root:rank:in group:handle.group:in
gatherv collective blocking buf:buffer:in counts:value:in:group root:rank:in group:handle.group:in
graph_create topology blocking group:handle.group:in nodes:value:in index:value:in:arg.nodes edges:value:in:last.index made:handle.group:out
group_split group blocking group:handle.group:in color:color:in key:key:in made:handle.group:out
group_split_start group start group:handle.group:in color:color:in key:key:in made:handle.group:out req:handle.request:out
group_free group blocking group:handle.group:inout
type_contiguous datatype blocking count:value:in old:handle.type:in made:handle.type:out
alloc memory blocking size:value:in base:buffer:out
alloc_zero memory blocking size:value:in base:buffer:out
resize memory blocking base:buffer:inout size:value:in
free memory blocking base:buffer:in
"""

_PARAM = "struct<pos:int,name:string,kind:string,dir:string,length:string>"

#: Kinds of parameters that not every tool keeps.
KINDS = ("status", "requests", "intergroups", "type_layout", "pointers")
#: What each tool records: functions, status, requests, groups between groups, layouts of types, pointers (fixed values).
PROFILES = [
    ("full", 446, True, True, True, True, True),
    ("P", 56, True, False, False, False, False),
    ("Q", 125, True, True, True, True, False),
]


def load(spark: SparkSession) -> DataFrame:
    """func, family, completion, params (list of pos, name, kind, dir, length). A few dozen rows."""
    rows = []
    for line in _ROWS.strip().splitlines():
        func, family, completion, *params = line.split()
        made = []
        for pos, p in enumerate(params):
            name, kind, way, *length = p.split(":")
            made.append((pos, name, kind.replace(".", ":"), way, length[0].replace(".", " ") if length else None))
        rows.append((func, family, completion, made))
    return spark.createDataFrame(rows, f"func string, family string, completion string, params array<{_PARAM}>")


def coverage(calls: DataFrame) -> DataFrame:
    """What each tool keeps of calls (number: place of the function among all that there are, kind: of a parameter):
    tool, functions (different ones it records), and for each kind whether it keeps a parameter of it."""
    tools = calls.sparkSession.createDataFrame(PROFILES, "tool string, known int, " + ", ".join(f"{k} boolean" for k in KINDS))
    seen = calls.select("number", "kind").distinct()
    kept = [F.coalesce(F.max(F.col(k) & (F.col("kind") == k) & (F.col("number") < F.col("known"))), F.lit(False)).alias(k) for k in KINDS]
    return seen.crossJoin(F.broadcast(tools)).groupBy("tool").agg(F.countDistinct(F.when(F.col("number") < F.col("known"), F.col("number"))).alias("functions"), *kept)  # three tools


def array_len(rule: Column, args: Column, arrays: Column, group_size: Column) -> Column:
    """Length of an array parameter: args is a map name -> number, arrays a map name -> array of numbers."""
    other = F.substring_index(rule, " ", -1)
    return (
        F.when(rule.startswith("arg "), F.try_element_at(args, other))
        .when(rule.startswith("last "), F.try_element_at(F.try_element_at(arrays, other), F.lit(-1)))
        .when(rule == "group", group_size)
        .otherwise(rule.try_cast("bigint"))
    )


def supported(calls: DataFrame, caps: DataFrame, invert: bool = False) -> DataFrame:
    """Calls of functions that the build has (caps: func), or of those it lacks."""
    return calls.join(caps.select("func").distinct(), "func", "left_anti" if invert else "left_semi")
