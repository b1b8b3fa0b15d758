"""Chat formatting with typed content parts. DataFrame functions only.

A turn is a list of parts, each of a type: text, image, audio or document. The visitor goes through
the parts in order: text is written with control strings escaped, every other part becomes a numbered
placeholder, is recorded as an attachment and adds its expanded token count (images by tiles of
pixels, audio by frames of time, documents by pages).

Template of a turn: ``<|im_start|>`` role newline text ``<|im_end|>`` newline.
Escaping doubles each backslash and then puts one backslash inside each ``<|``; an unescaped text has
no ``<|``, and ``<`` backslash ``|`` with one backslash comes from escaping alone, so the two
replacements undo in the reverse order exactly.

Defined cases: a null text is empty, a null role is the empty role, parts of null or unknown type are
skipped as attachments of type "unknown" with 0 tokens, a conversation's rows are ordered by turn
(nulls first), then role, then text; repeated rows stay. An empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import filled

START, END = "<|im_start|>", "<|im_end|>\n"

#: One part: the fields that its type doesn't use are null.
PART = "struct<type:string,text:string,ref:string,width:int,height:int,seconds:double,pages:int>"


def escape(text: Column) -> Column:
    return F.replace(F.replace(text, F.lit("\\"), F.lit("\\\\")), F.lit("<|"), F.lit("<\\|"))


def unescape(text: Column) -> Column:
    return F.replace(F.replace(text, F.lit("<\\|"), F.lit("<|")), F.lit("\\\\"), F.lit("\\"))


def text_parts(text: str | Column) -> Column:
    """A plain text as a list of one part."""
    none = "cast(null as string) ref, cast(null as int) width, cast(null as int) height, cast(null as double) seconds, cast(null as int) pages"
    fields = [F.lit("text").alias("type"), filled(text).alias("text")]
    for field in none.split(", "):
        fields.append(F.expr(field.rsplit(" ", 1)[0]).alias(field.rsplit(" ", 1)[1]))
    return F.array(F.struct(*fields))


def expanded_tokens(part: Column, tile: int, tokens_per_tile: int, tokens_per_second: float, tokens_per_page: int) -> Column:
    """How many tokens a placeholder stands for."""
    tiles = F.ceil(F.coalesce(part["width"], F.lit(0)) / tile) * F.ceil(F.coalesce(part["height"], F.lit(0)) / tile)
    return (
        F.when(part["type"] == "image", tiles * tokens_per_tile)
        .when(part["type"] == "audio", F.ceil(F.coalesce(part["seconds"], F.lit(0.0)) * tokens_per_second))
        .when(part["type"] == "document", F.coalesce(part["pages"], F.lit(0)) * tokens_per_page)
        .otherwise(0)
        .cast("long")
    )


def flatten_parts(
    turns: DataFrame,
    parts_col: str = "parts",
    tile: int = 28,
    tokens_per_tile: int = 1,
    tokens_per_second: float = 25.0,
    tokens_per_page: int = 1024,
) -> DataFrame:
    """Adds ``body`` (escaped text with placeholders ``<|image:0|>`` in order), ``attachments`` (list of
    no, type, ref, n_tokens) and ``n_media_tokens``; drops the parts."""
    parts = F.coalesce(F.col(parts_col), F.array().cast(f"array<{PART}>"))
    parts = F.filter(parts, lambda p: p.isNotNull())
    other = F.filter(parts, lambda p: F.coalesce(p["type"], F.lit("unknown")) != "text")
    numbered = F.transform(
        other,
        lambda p, i: F.struct(
            i.alias("no"),
            F.when(p["type"].isin("image", "audio", "document"), p["type"]).otherwise("unknown").alias("type"),
            p["ref"].alias("ref"),
            expanded_tokens(p, tile, tokens_per_tile, tokens_per_second, tokens_per_page).alias("n_tokens"),
        ),
    )
    start = F.struct(F.lit("").alias("body"), F.lit(0).alias("no"))

    def visit(done: Column, p: Column) -> Column:
        kind = F.when(p["type"].isin("image", "audio", "document"), p["type"]).otherwise("unknown")
        is_text = F.coalesce(p["type"], F.lit("unknown")) == "text"
        mark = F.concat(F.lit("<|"), kind, F.lit(":"), done["no"].cast("string"), F.lit("|>"))
        piece = F.when(is_text, escape(F.coalesce(p["text"], F.lit("")))).otherwise(mark)
        return F.struct(F.concat(done["body"], piece).alias("body"), (done["no"] + F.when(is_text, 0).otherwise(1)).alias("no"))

    return (
        turns.withColumn("body", F.aggregate(parts, start, visit)["body"])
        .withColumn("attachments", numbered)
        .withColumn("n_media_tokens", F.aggregate("attachments", F.lit(0).cast("long"), lambda n, a: n + a["n_tokens"]))
        .drop(parts_col)
    )


def format_chats(turns: DataFrame, conv_col: str = "conv_id", turn_col: str = "turn", role_col: str = "role") -> DataFrame:
    """Turns with a ``body`` -> one row a conversation: ``formatted``; ``loss_spans``, the code point ranges
    (start from 0, length) of the assistant's texts in it; ``attachments`` of all turns with their turn's place."""
    kept = turns.columns
    media = F.col("attachments") if "attachments" in kept else F.array().cast("array<struct<no:int,type:string,ref:string,n_tokens:bigint>>")
    row = F.struct(F.col(turn_col).alias("turn"), filled(role_col).alias("role"), F.col("body").alias("body"), media.alias("media"))
    chats = turns.groupBy(F.col(conv_col).alias("conv_id")).agg(F.array_sort(F.collect_list(row)).alias("turns"))
    chats = chats.withColumn(
        "pieces",
        F.transform(
            "turns",
            lambda t: F.struct(
                F.concat(F.lit(START), escape(t["role"]), F.lit("\n")).alias("head"), t["body"].alias("body"), (t["role"] == "assistant").alias("loss")
            ),
        ),
    )
    step = F.aggregate(
        "pieces",
        F.struct(F.lit(0).alias("at"), F.array().cast("array<struct<start:int,length:int>>").alias("spans")),
        lambda done, p: F.struct(
            (done["at"] + F.char_length(p["head"]) + F.char_length(p["body"]) + len(END)).alias("at"),
            F.when(
                p["loss"],
                F.concat(
                    done["spans"],
                    F.array(F.struct((done["at"] + F.char_length(p["head"])).alias("start"), F.char_length(p["body"]).alias("length"))),
                ),
            )
            .otherwise(done["spans"])
            .alias("spans"),
        ),
    )
    return chats.select(
        "conv_id",
        F.array_join(F.transform("pieces", lambda p: F.concat(p["head"], p["body"], F.lit(END))), "").alias("formatted"),
        step["spans"].alias("loss_spans"),
        F.flatten(F.transform("turns", lambda t, i: F.transform(t["media"], lambda a: F.struct(i.alias("turn_no"), a.alias("attachment"))))).alias(
            "attachments"
        ),
    )


def read_back(chats: DataFrame) -> DataFrame:
    """Adds ``turns_read`` (role and text of each turn, unescaped) and ``loss_read`` (the texts under the
    loss mask, unescaped), both taken from ``formatted`` alone. Roles hold no newline."""
    chunk = F.filter(F.split("formatted", r"<\|im_end\|>\n"), lambda x: x.startswith(START))
    turn = F.transform(
        chunk,
        lambda x: F.struct(
            unescape(F.substring_index(F.substr(x, F.lit(len(START) + 1)), "\n", 1)).alias("role"),
            unescape(F.substr(x, F.instr(x, "\n") + 1)).alias("text"),
        ),
    )
    loss = F.transform("loss_spans", lambda s: unescape(F.substr("formatted", s["start"] + 1, s["length"])))
    return chats.withColumn("turns_read", turn).withColumn("loss_read", loss)
