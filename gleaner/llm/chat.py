"""Chat formatting by prefix-target expansion, by DataFrame functions alone.

A turn is written MARK_TURN role MARK_TEXT text MARK_END. Roles and texts are escaped first: a backslash is doubled, then "<|" becomes
"<\\|", so no text can hold a mark, and the steps undone in reverse order give the text back. Every assistant turn becomes an
example of its own: the formatted turns up to and with it, and a loss span (start and length in code points) that covers just
its escaped text. Turns after the last assistant turn make one more example with an empty span, so nothing is lost.

The mask is part of the output; `turns_read` and `loss_read` read turns and trainable texts back from it. A conversation is one row's
worth of text by nature; turns order by number, then role, then text, so ties and repeated rows are kept in a fixed order. A null
turn number comes first, a null role or text is empty, rows with a null conversation id are one conversation. Two conversations never
share a group however common their texts.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

MARK_TURN, MARK_TEXT, MARK_END = "<|turn|>", "<|text|>", "<|end|>"


def escaped(c: Column) -> Column:
    return F.replace(F.replace(c, F.lit("\\"), F.lit("\\\\")), F.lit("<|"), F.lit("<\\|"))


def unescaped(c: Column) -> Column:
    return F.replace(F.replace(c, F.lit("<\\|"), F.lit("<|")), F.lit("\\\\"), F.lit("\\"))


def conversations_of(rows: DataFrame, key: str = "conv_id") -> DataFrame:
    """(key, turns): turns in order, each (turn, role, text)."""
    turn = F.struct(F.col("turn").cast("long").alias("turn"), F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    # A sort of structs puts null turn numbers first.
    return rows.select(key, turn.alias("t")).groupBy(key).agg(F.sort_array(F.collect_list("t")).alias("turns"))


def examples(rows: DataFrame, key: str = "conv_id", target: str = "assistant") -> DataFrame:
    """(key, example, text, loss_start, loss_chars): loss_start is zero-based; an example without a target has loss_chars 0
    and loss_start null."""
    pieces = F.transform("turns", lambda t: F.struct((t["role"] == target).alias("own"), F.concat(F.lit(MARK_TURN), escaped(t["role"]), F.lit(MARK_TEXT)).alias("head"), escaped(t["text"]).alias("body")))
    made = conversations_of(rows, key).select(key, pieces.alias("pieces")).select(key, F.inline(F.array(F.struct("pieces"))))
    last = F.size("pieces") - 1
    at = F.filter(F.sequence(F.lit(0), last), lambda i: F.get("pieces", i)["own"] | (i == last))
    each = made.select(key, "pieces", F.posexplode(at).alias("example", "i"))
    own = F.get("pieces", F.col("i"))
    before = F.array_join(F.transform(F.slice("pieces", 1, F.col("i")), lambda p: F.concat(p["head"], p["body"], F.lit(MARK_END))), "")
    cut = each.select(key, F.col("example"), F.concat(before, own["head"]).alias("prompt"), own["body"].alias("body"), own["own"].alias("own"))
    return cut.select(
        key,
        "example",
        F.concat("prompt", "body", F.lit(MARK_END)).alias("text"),
        F.when(F.col("own"), F.length("prompt")).alias("loss_start"),
        F.when(F.col("own"), F.length("body")).otherwise(0).alias("loss_chars"),
    )


def turns_read(text: str | Column) -> Column:
    """The turns of a formatted text, as (role, text), unescaped."""
    pieces = F.split(text, r"<\|end\|>")
    whole = F.slice(pieces, 1, F.size(pieces) - 1)
    parts = F.transform(whole, lambda p: F.split(F.substr(p, F.lit(len(MARK_TURN) + 1)), r"<\|text\|>"))
    return F.transform(parts, lambda p: F.struct(unescaped(F.get(p, F.lit(0))).alias("role"), unescaped(F.get(p, F.lit(1))).alias("text")))


def loss_read(text: str = "text", start: str = "loss_start", chars: str = "loss_chars") -> Column:
    """The unescaped text under the loss mask."""
    return F.when(F.col(start).isNull(), F.lit("")).otherwise(unescaped(F.substr(F.col(text), F.col(start) + 1, F.col(chars))))
