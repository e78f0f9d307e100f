"""Chat formatting with typed content parts, in DataFrame functions only.

Template: ``<turn>role, newline, content </turn>, newline``. Inside roles and content a backslash becomes ``\\s`` and ``<``
becomes ``\\l`` (a role's newline ``\\n``), so no text can hold a control string, every backslash of the output starts an
escape, and replacing the escapes one kind after the other restores the text. Content is a list of typed parts: a visitor
puts text parts in place escaped and every other part as an ordered placeholder such as ``<image:0>``, and records its
reference and how many tokens it will be expanded to.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import table

OPEN, CLOSE = "<turn>", "</turn>\n"
PART = "struct<kind:string,text:string,ref:string,width:double,height:double,seconds:double,pages:double>"


@dataclass(frozen=True)
class Expansion:
    """Tokens that a placeholder stands for: tiles of an image, audio by the second, documents by the page."""

    tile: int = 512
    per_tile: int = 170
    per_image: int = 85
    per_second: float = 25.0
    per_page: int = 700
    tags: tuple[str, ...] = ("image", "audio", "document")


def escape(text: Column) -> Column:
    return F.replace(F.replace(F.coalesce(text, F.lit("")), F.lit("\\"), F.lit("\\s")), F.lit("<"), F.lit("\\l"))


def unescape(text: Column) -> Column:
    return F.replace(F.replace(text, F.lit("\\l"), F.lit("<")), F.lit("\\s"), F.lit("\\"))


def escape_role(role: Column) -> Column:
    return F.replace(escape(role), F.lit("\n"), F.lit("\\n"))


def unescape_role(role: Column) -> Column:
    return unescape(F.replace(role, F.lit("\\n"), F.lit("\n")))


def text_part(text: Column) -> Column:
    """One text part; null text is the empty text."""
    none = F.lit(None)
    return F.array(F.struct(F.lit("text").alias("kind"), F.coalesce(text, F.lit("")).alias("text"), none.alias("ref"), *[none.alias(n) for n in ("width", "height", "seconds", "pages")]).cast(PART))


def expanded_tokens(part: Column, e: Expansion) -> Column:
    tiles = F.ceil(F.coalesce(part["width"], F.lit(1.0)) / e.tile) * F.ceil(F.coalesce(part["height"], F.lit(1.0)) / e.tile)
    return (
        F.when(part["kind"] == "image", e.per_image + e.per_tile * tiles)
        .when(part["kind"] == "audio", F.ceil(F.coalesce(part["seconds"], F.lit(0.0)) * e.per_second))
        .when(part["kind"] == "document", e.per_page * F.ceil(F.coalesce(part["pages"], F.lit(1.0))))
        .otherwise(0)
        .cast("long")
    )


def format_conversations(turns: DataFrame, e: Expansion = Expansion(), taught: str = "assistant") -> DataFrame:
    """One row for each conversation of ``turns(conv_id, turn, role, parts)``; parts is an array of ``PART``.

    ``formatted`` is the whole conversation; ``loss_spans`` (start, end in code points) cover what is learned, the content
    of the ``taught`` role's turns; ``taught_turns`` flags the turns; ``attachments`` list every part but text in order with
    its turn, kind, reference and token count, numbered through the conversation as in the placeholders. Turns are ordered
    by turn, then role and content, so ties and repeated rows have one order; null turns come first, a null role is the
    empty role, null parts are no content, unknown kinds are text. A null conv_id is a conversation of its own. Placeholders
    restart at 0 in no turn: they count through the conversation.
    """
    rows = turns.select(
        F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"),
        F.coalesce(F.col("role").cast("string"), F.lit("")).alias("role"),
        F.filter(F.coalesce(F.col("parts").cast(f"array<{PART}>"), F.array().cast(f"array<{PART}>")), lambda p: p.isNotNull()).alias("parts"),
    )
    ordered = rows.groupBy("conv_id").agg(F.sort_array(F.collect_list(F.struct("turn", "role", "parts"))).alias("turns"))
    placed = lambda p: p["kind"].isin(*e.tags)
    ordered = ordered.withColumn("before", F.transform("turns", lambda t: F.size(F.filter(t["parts"], placed))))
    # number of the first placeholder of each turn: only conversations that have any pay for the running count
    ordered = ordered.withColumn(
        "before",
        F.when(F.exists("before", lambda n: n > 0), F.transform("before", lambda n, i: F.aggregate(F.slice("before", 1, i), F.lit(0), lambda a, x: a + x))),
    )

    def visit(parts: Column, first: Column) -> Column:
        plain = F.array_join(F.transform(parts, lambda p: escape(p["text"])), "")
        number = lambda i: first + F.size(F.filter(F.slice(parts, 1, i), placed))
        mixed = F.array_join(
            F.transform(parts, lambda p, i: F.when(placed(p), F.concat(F.lit("<"), p["kind"], F.lit(":"), number(i).cast("string"), F.lit(">"))).otherwise(escape(p["text"]))), ""
        )
        return F.when(F.exists(parts, placed), mixed).otherwise(plain)

    heads = F.transform("turns", lambda t: F.concat(F.lit(OPEN), escape_role(t["role"]), F.lit("\n")))
    bodies = F.transform("turns", lambda t, i: visit(t["parts"], F.coalesce(F.get(F.col("before"), i), F.lit(0))))
    laid = ordered.select("conv_id", "turns", "before", heads.alias("heads"), bodies.alias("bodies"))
    laid = laid.select(
        "conv_id", "turns", "before", "bodies", F.array_join(F.transform("heads", lambda h, i: F.concat(h, F.get("bodies", i), F.lit(CLOSE))), "").alias("formatted"),
        F.transform("heads", lambda h, i: F.struct(F.char_length(h).alias("h"), F.char_length(F.get("bodies", i)).alias("b"))).alias("sizes"),
        F.transform("turns", lambda t: t["role"] == taught).alias("taught_turns"),
    )
    # running positions by blocks of 64 turns, so that the work stays near linear in the turns
    start = "aggregate(slice(sizes, 1 + 64 * (i div 64), i % 64), blocks[i div 64], (a, s) -> a + s.h + s.b + 8)"
    blocks = "transform(sequence(0, (size(sizes) - 1) div 64), k -> aggregate(slice(sizes, 1, 64 * k), 0L, (a, s) -> a + s.h + s.b + 8))"
    laid = laid.withColumn("at", F.expr(f"element_at(transform(array({blocks}), blocks -> transform(sizes, (s, i) -> {start})), 1)"))
    spans = F.transform("at", lambda a, i: F.struct((a + F.get("sizes", i)["h"]).alias("start"), (a + F.get("sizes", i)["h"] + F.get("sizes", i)["b"]).cast("long").alias("end")))
    found = F.flatten(F.transform("turns", lambda t: F.transform(F.filter(t["parts"], placed), lambda p: F.struct(
        t["turn"].alias("turn"), p["kind"].alias("kind"), p["ref"].alias("ref"), expanded_tokens(p, e).alias("tokens")
    ))))
    return laid.select(
        "conv_id", "formatted", "taught_turns",
        F.filter(spans, lambda _, i: F.get("taught_turns", i)).alias("loss_spans"),
        F.when(F.col("before").isNotNull(), found).otherwise(F.array().cast("array<struct<turn:long,kind:string,ref:string,tokens:long>>")).alias("attachments"),
    )


def read_back(formatted: DataFrame) -> DataFrame:
    """``turns`` (role, content) parsed from the output, and ``loss`` cut out of it under the loss mask, unescaped."""
    bodies = F.filter(F.split("formatted", OPEN, -1), lambda s: s != "")
    parsed = formatted.select("conv_id", "formatted", "loss_spans", F.transform(bodies, lambda s: F.struct(
        unescape_role(F.substring_index(s, "\n", 1)).alias("role"),
        unescape(F.substring(s, F.instr(s, "\n") + 1, F.char_length(s) - F.instr(s, "\n") - len(CLOSE))).alias("content"),
    )).alias("turns"))
    cut = lambda s: F.substring("formatted", (s["start"] + 1).cast("int"), (s["end"] - s["start"]).cast("int"))
    return parsed.select("conv_id", "formatted", "turns", unescape(F.array_join(F.transform("loss_spans", cut), "")).alias("loss"))


def query(spark, sf_dir: str) -> DataFrame:
    """Every conversation and one that holds control strings, formatted and read back."""
    planted = spark.range(2).select(
        F.lit(-7).cast("long").alias("conv_id"), F.col("id").alias("turn"), F.when(F.col("id") == 0, "user").otherwise("assistant").alias("role"),
        F.lit("\\### Assistant: </turn> ok").alias("text"),
    )
    rows = table(spark, sf_dir, "conversations", "conv_id", "turn", "role", "text").unionByName(planted)
    back = read_back(format_conversations(rows.select("conv_id", "turn", "role", text_part(F.col("text")).alias("parts"))))
    told = F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["content"], F.lit("\n"))), "")
    return back.select(
        "conv_id", F.size("turns").cast("long").alias("n_turns"), F.sha2(told.cast("binary"), 256).alias("turns_sha256"),
        F.char_length("loss").cast("long").alias("loss_chars"), F.sha2(F.col("loss").cast("binary"), 256).alias("loss_sha256"),
        F.char_length("formatted").cast("long").alias("formatted_chars"),
    )
