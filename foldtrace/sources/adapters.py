"""Tables as call traces: a Spec says which columns are the process, the order, the function, the parameters
and the times; as_calls makes call records of any table."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Spec:
    rank: str
    order: tuple[str, ...]
    func: str
    params: tuple[tuple[str, str, str, str], ...] = field(default=())  # name, kind, direction, expression
    start: str = "cast(null as bigint)"
    duration: str = "cast(null as double)"
    thread: str = "cast('0' as string)"
    where: str | None = None


def params_of(items) -> Column:
    if not items:
        return F.array().cast("array<struct<pos:int,name:string,kind:string,dir:string,val:string>>")
    made = []
    for pos, (name, kind, way, expr) in enumerate(items):
        value = F.expr(expr) if isinstance(expr, str) else expr
        made.append(F.struct(F.lit(pos).alias("pos"), F.lit(name).alias("name"), F.lit(kind).alias("kind"), F.lit(way).alias("dir"), value.cast("string").alias("val")))
    return F.array(*made)


def as_calls(table: DataFrame, spec: Spec) -> DataFrame:
    """One shuffle by process; the call number inside a process is dense and never taken from file order."""
    if spec.where:
        table = table.filter(spec.where)
    inside = Window.partitionBy("rank").orderBy(*[F.expr(c) for c in spec.order])
    return table.withColumn("rank", F.expr(spec.rank).cast("long")).select(
        "rank",
        (F.row_number().over(inside) - 1).cast("long").alias("seq"),
        F.expr(spec.thread).alias("tid_raw"),
        F.expr(spec.func).alias("func"),
        params_of(spec.params).alias("params"),
        F.expr(spec.start).cast("long").alias("t_start_us"),
        F.expr(spec.duration).cast("double").alias("dur"),
    )


EPOCH = "timestamp_ntz'1970-01-01 00:00:00'"
MICROS = f"timestampdiff(MICROSECOND, {EPOCH}, {{}})"

EVENTS = Spec(
    rank="user_id",
    order=("ts", "event_id"),
    func="event_type",
    params=(("k", "value", "in", "get_json_object(props, '$.k')"),),
    start=MICROS.format("ts"),
    duration="value",
    thread="cast(cast(get_json_object(props, '$.k') as int) % 4 as string)",
)
LINEITEM = Spec(
    rank="l_suppkey",
    order=("l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus"),
    func="concat(l_returnflag, l_linestatus)",
    params=(("peer", "rank", "in", "l_partkey % 100"), ("tag", "tag", "in", "l_linenumber"), ("size", "value", "in", "cast(l_quantity as int)")),
    start=MICROS.format("l_shipdate"),
    duration="l_extendedprice",
)
ORDERS = Spec(
    rank="o_custkey % 64",
    order=("o_orderdate", "o_orderkey"),
    func="o_orderstatus",
    params=(("priority", "value", "in", "o_orderpriority"),),
    start=MICROS.format("o_orderdate"),
    duration="o_totalprice",
)
CONVERSATIONS = Spec(rank="conv_id", order=("turn", "role", "text"), func="role")


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def scan(spark: SparkSession, path: str, form: str, schema: str | None = None) -> DataFrame:
    """A table of call records in any of Spark's file forms. JSON and CSV need a schema, so that nothing is read twice
    to infer one; text gives a column value, binaryFile Spark's own columns."""
    if form not in ("parquet", "orc", "json", "csv", "text", "binaryFile"):
        raise ValueError(f"unknown form {form!r}")
    if form in ("json", "csv") and schema is None:
        raise ValueError(f"{form} needs a schema")
    reader = spark.read.format(form)
    return (reader.schema(schema) if form in ("json", "csv") else reader).option("header", True).load(path)


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return as_calls(read(spark, sf_dir, "events"), EVENTS)


def lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    return as_calls(read(spark, sf_dir, "lineitem"), LINEITEM)


def orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    return as_calls(read(spark, sf_dir, "orders"), ORDERS)


def conversations(spark: SparkSession, sf_dir: str) -> DataFrame:
    return as_calls(read(spark, sf_dir, "conversations"), CONVERSATIONS)


def pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Start and end tags of web pages, in page order."""
    tags = read(spark, sf_dir, "pages").select("page_id", F.posexplode(F.regexp_extract_all("html", F.lit("(</?[a-zA-Z][a-zA-Z0-9]*)"), 1)).alias("at", "tag"))
    return _numbered(tags, "page_id", "at", F.lower(F.substring("tag", 2, 100)))


def lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Lines of documents as calls with their text as parameter."""
    each = read(spark, sf_dir, "documents").select("doc_id", "lang", F.posexplode(F.split("text", "\n")).alias("at", "line"))
    return _numbered(each, "doc_id", "at", F.lit("line"), (("text", "value", "in", F.col("line")), ("lang", "value", "in", F.col("lang"))))


def _numbered(df: DataFrame, rank: str, at: str, func: Column, params=()) -> DataFrame:
    """Calls of rows whose number in their process is a column already: no window."""
    return df.select(
        F.col(rank).cast("long").alias("rank"),
        F.col(at).cast("long").alias("seq"),
        F.lit("0").alias("tid_raw"),
        func.alias("func"),
        params_of(params).alias("params"),
        F.lit(None).cast("long").alias("t_start_us"),
        F.lit(None).cast("double").alias("dur"),
    )


TRACES = {"events": events, "lineitem": lineitem, "orders": orders, "conv": conversations, "pages": pages, "docs": lines}
