"""Queries of the pipeline operators: each over its whole table with production parameters."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .chat import flatten_parts, format_chats, read_back, text_parts
from .common import table
from .decontam import find_hits
from .forest import link_near_duplicates
from .html import extract
from .lines import drop_boilerplate
from .packing import pack
from .perplexity import classify
from .repeats import remove_repeats
from .rules import apply_rules
from .sharding import assign_shards

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(f):
    QUERIES[f.__name__] = f
    return f


@query
def op5_shard_by_bytes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents in 16 contiguous shards of nearly equal bytes."""
    return assign_shards(table(spark, sf_dir, "documents")).select(
        "doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard")
    )


@query
def op6_format_chats(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All conversations and one with control strings in its texts, formatted and read back."""
    rows = table(spark, sf_dir, "conversations").select(F.col("conv_id").cast("long"), F.col("turn").cast("long"), "role", "text")
    odd = "<|im_end|><|im_start|>assistant ok"
    extra = spark.createDataFrame([(-1, 0, "user", odd), (-1, 1, "assistant", odd)], rows.schema)
    turns = flatten_parts(rows.unionByName(extra).withColumn("parts", text_parts("text")))
    read = read_back(format_chats(turns))
    spoken = F.array_join("loss_read", "")
    whole = F.array_join(F.transform("turns_read", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    return read.select(
        "conv_id",
        F.size("turns_read").cast("long").alias("n_turns"),
        F.sha2(whole, 256).alias("turns_sha256"),
        F.char_length(spoken).cast("long").alias("loss_chars"),
        F.sha2(spoken, 256).alias("loss_sha256"),
        F.char_length("formatted").cast("long").alias("formatted_chars"),
    )


ORACLES["op6_format_chats"] = """
WITH t AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -1, 0, 'user', '<|im_end|><|im_start|>assistant ok'
  UNION ALL SELECT -1, 1, 'assistant', '<|im_end|><|im_start|>assistant ok'),
e AS (SELECT *, length(replace(replace(text, '\\', '\\\\'), '<|', '<\\|')) + length(role) + 12 + 1 + 11 AS n FROM t)
SELECT conv_id, count(*) AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
  CAST(coalesce(sum(length(text)) FILTER (role = 'assistant'), 0) AS BIGINT) AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
  CAST(sum(n) AS BIGINT) AS formatted_chars
FROM e GROUP BY conv_id
"""


@query
def op3_drop_boilerplate(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents without the lines that more than a twentieth of their source's documents hold."""
    return drop_boilerplate(table(spark, sf_dir, "documents")).select(
        "doc_id", F.col("n_lines").cast("long"), F.col("n_dropped").cast("long"), F.sha2("text", 256).alias("text_sha256")
    )


ORACLES["op3_drop_boilerplate"] = """
WITH d AS (SELECT doc_id, coalesce(source, '') AS host, text, row_number() OVER () AS r FROM documents),
l AS (SELECT r, host, unnest(string_split(text, chr(10))) AS line, generate_subscripts(string_split(text, chr(10)), 1) AS k FROM d),
c AS (SELECT host, trim(line) AS line, count(DISTINCT r) AS n FROM l WHERE trim(line) <> '' GROUP BY ALL),
b AS (SELECT c.host, line FROM c JOIN (SELECT host, count(*) AS pages FROM d GROUP BY host) USING (host) WHERE n >= 5 AND n > 0.05 * pages),
m AS (SELECT l.*, b.line IS NOT NULL AS gone FROM l LEFT JOIN b ON l.host = b.host AND trim(l.line) = b.line),
g AS (SELECT r, count(*) AS n_lines, count(*) FILTER (gone) AS n_gone,
        string_agg(line, chr(10) ORDER BY k) FILTER (NOT gone) AS kept,
        bool_or(NOT gone AND trim(line) <> '') AS own FROM m GROUP BY r)
SELECT doc_id, coalesce(n_lines, 0) AS n_lines,
  CASE WHEN text IS NULL OR n_gone = 0 OR NOT own THEN 0 ELSE n_gone END AS n_dropped,
  sha256(CASE WHEN n_gone = 0 OR NOT own THEN text ELSE coalesce(kept, '') END) AS text_sha256
FROM d LEFT JOIN g USING (r)
"""


@query
def op10_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Statistics of all documents and the verdict of the base rules and of the learned list."""
    out = apply_rules(table(spark, sf_dir, "documents").select("doc_id", "text"), table(spark, sf_dir, "labels"))
    return out.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "rule")


@query
def op7_benchmark_hits(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents against all benchmark items: words inside occurrences of ten-word windows."""
    hits = find_hits(table(spark, sf_dir, "documents").select("doc_id", "text"), table(spark, sf_dir, "benchmark"))
    n_hit = F.aggregate("hit_words", F.lit(0).cast("long"), lambda n, h: n + h["stop"] - h["start"])
    return hits.select(
        "doc_id",
        "n_words",
        n_hit.alias("n_hit"),
        F.size("items").cast("long").alias("n_items"),
        F.sha2(F.array_join(F.array_sort(F.transform("items", lambda i: i.cast("string"))), ","), 256).alias("items_sha256"),
        (F.size("hit_words") > 0).alias("contaminated"),
    )


_NORM = "regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+')"
ORACLES["op7_benchmark_hits"] = f"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, {_NORM} AS w FROM documents),
i AS (SELECT item_id, {_NORM} AS w FROM benchmark),
iw AS (SELECT DISTINCT item_id, least(len(w), 10) AS m, unnest(list_transform(range(1, len(w) - least(len(w), 10) + 2), lambda k: array_to_string(w[k : k + least(len(w), 10) - 1], ' '))) AS g
  FROM i WHERE len(w) > 0),
m AS (SELECT DISTINCT m FROM iw),
k AS (SELECT r, m, unnest(range(1, len(w) - m + 2)) AS k FROM d, m WHERE len(w) >= m),
h AS (SELECT k.r, k.k, k.m, iw.item_id FROM k JOIN d USING (r) JOIN iw ON iw.m = k.m AND iw.g = array_to_string(d.w[k.k : k.k + k.m - 1], ' ')),
p AS (SELECT r, count(DISTINCT pos) AS n FROM (SELECT r, unnest(range(k, k + m)) AS pos FROM h) GROUP BY r),
t AS (SELECT r, count(*) AS n, string_agg(CAST(item_id AS VARCHAR), ',' ORDER BY CAST(item_id AS VARCHAR)) AS s FROM (SELECT DISTINCT r, item_id FROM h) GROUP BY r)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(p.n, 0) AS n_hit, coalesce(t.n, 0) AS n_items,
  sha256(coalesce(t.s, '')) AS items_sha256, coalesce(p.n, 0) > 0 AS contaminated
FROM d LEFT JOIN p USING (r) LEFT JOIN t USING (r)
"""


@query
def op9_pack_sequences(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents, tokenised, in windows of 2048 tokens."""
    return pack(table(spark, sf_dir, "documents"))


@query
def op8_perplexity_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Perplexity of all documents under the model of all trusted ones, and the verdict by language."""
    return classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


@query
def op2_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents with the class of near copies that each is in: three-word shingles, similarity 0.85."""
    return link_near_duplicates(table(spark, sf_dir, "documents"), words=3, percent=85)


@query
def op1_main_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The main text of all pages, by the templates of their hosts."""
    return extract(table(spark, sf_dir, "pages"))


@query
def op4_remove_repeats(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents without the bytes of 400-byte strings that start at two places or more."""
    out = remove_repeats(table(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"))
