"""Chat formatting with DataFrame functions only.

The turns of a conversation are collected as structs, sorted, merged by an array aggregation where neighbours have the same role, and
written as one string of marked blocks; control strings inside roles and texts are escaped reversibly. The
loss mask is a list of (start, length) in code points of the written string, one for each assistant text.

Block: ``<|turn|>role<|text|>text``, then ``<|more|>text`` for each further turn of the same role, then ``<|end|>``.
Escaping doubles every backslash and then puts one behind the first character of every control string, so a
lone backslash never stands in an escaped text unless escaping put it there.

Defined results: null text and null role count as empty, a null conversation id is a conversation of its own,
a null turn sorts first, equal turn numbers sort by role and text, repeated rows are repeated turns; an empty
table gives an empty result. A conversation is one output row, so its turns must fit one row.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import pick

BEGIN, TURN, TEXT, MORE, END = "<|begin|>", "<|turn|>", "<|text|>", "<|more|>", "<|end|>"
#: Control strings of this and other common templates.
CONTROL = ("<|", "<s>", "</s>", "[INST]", "[/INST]", "<<SYS>>", "<</SYS>>")


def escape(text: Column) -> Column:
    out = F.replace(text, F.lit("\\"), F.lit("\\\\"))
    for c in CONTROL:
        out = F.replace(out, F.lit(c), F.lit(f"{c[0]}\\{c[1:]}"))
    return out


def unescape(text: Column) -> Column:
    for c in reversed(CONTROL):
        text = F.replace(text, F.lit(f"{c[0]}\\{c[1:]}"), F.lit(c))
    return F.replace(text, F.lit("\\\\"), F.lit("\\"))


def format_conversations(turns: DataFrame, trained_role: str = "assistant") -> DataFrame:
    """conv_id, formatted string, loss_spans array<struct<start,len>> (0-based code points)."""
    rows = pick(turns, "conv_id", "turn", "role", "text").select(
        "conv_id", F.struct("turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text")).alias("t")
    )
    sorted_turns = rows.groupBy("conv_id").agg(F.array_sort(F.collect_list("t")).alias("turns"))
    # neighbours of one role become one (role, texts)
    merged = F.expr(
        """aggregate(turns, cast(array() AS array<struct<role:string,texts:array<string>>>),
           (a, t) -> if(size(a) > 0 AND element_at(a, -1).role = t.role,
                        concat(slice(a, 1, size(a) - 1), array(struct(t.role AS role, concat(element_at(a, -1).texts, array(t.text)) AS texts))),
                        concat(a, array(struct(t.role AS role, array(t.text) AS texts)))))"""
    )
    head = lambda i, m, k: F.when(k > 0, F.lit(MORE)).otherwise(F.concat(F.when(i > 0, F.lit(END)).otherwise(F.lit(BEGIN)), F.lit(TURN), escape(m["role"]), F.lit(TEXT)))
    block = lambda m, i: F.transform(m["texts"], lambda t, k: F.struct(head(i, m, k).alias("head"), escape(t).alias("body"), (m["role"] == F.lit(trained_role)).alias("trained")))
    written = sorted_turns.select("conv_id", merged.alias("merged")).select("conv_id", F.flatten(F.transform("merged", block)).alias("pieces"))
    spans = F.expr(
        """aggregate(pieces, struct(0 AS pos, cast(array() AS array<struct<start:int,len:int>>) AS spans),
           (a, p) -> struct(a.pos + char_length(p.head) + char_length(p.body) AS pos,
                            if(p.trained, concat(a.spans, array(struct(a.pos + char_length(p.head) AS start, char_length(p.body) AS len))), a.spans) AS spans),
           a -> a.spans)"""
    )
    return written.select(
        "conv_id",
        F.concat(F.array_join(F.transform("pieces", lambda p: F.concat(p["head"], p["body"])), ""), F.lit(END)).alias("formatted"),
        spans.alias("loss_spans"),
    )


def _quoted(mark: str) -> str:
    return "\\Q" + mark + "\\E"


def read_turns(formatted: Column) -> Column:
    """array<struct<role,text>> read back from a formatted string."""
    body = F.substring(formatted, len(BEGIN) + len(TURN) + 1, 2**31 - 1)
    blocks = F.split(body, _quoted(END + TURN))

    def block(b: Column) -> Column:
        role = unescape(F.substring_index(b, TEXT, 1))
        texts = F.split(F.replace(F.substring(b, F.length(F.substring_index(b, TEXT, 1)) + F.lit(len(TEXT) + 1), F.lit(2**31 - 1)), F.lit(END), F.lit("")), _quoted(MORE))
        return F.transform(texts, lambda t: F.struct(role.alias("role"), unescape(t).alias("text")))

    return F.flatten(F.transform(blocks, block))


def loss_text(formatted: Column, spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: unescape(F.substring(formatted, s["start"] + 1, s["len"]))), "")


def digest(done: DataFrame) -> DataFrame:
    """What the written strings and masks hold, read back from them alone."""
    back = done.select("conv_id", "formatted", read_turns(F.col("formatted")).alias("turns"), loss_text(F.col("formatted"), F.col("loss_spans")).alias("under"))
    return back.select(
        "conv_id",
        F.size("turns").cast("long").alias("n_turns"),
        F.sha2(F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), ""), 256).alias("turns_sha256"),
        F.length("under").cast("long").alias("loss_chars"),
        F.sha2("under", 256).alias("loss_sha256"),
        F.length("formatted").cast("long").alias("formatted_chars"),
    )
