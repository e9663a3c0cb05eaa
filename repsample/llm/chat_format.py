r"""Chat formatting of typed content parts, with DataFrame functions only.

A conversation is an ordered list of turns; a turn has a role and content parts.  A part is a
struct ``(kind, text, ref, width, height, seconds, pages)``.  A visitor, one branch for each kind, flattens the
parts of a turn in order: a text part gives its escaped text, an image, audio or document part
gives a placeholder ``<|kind:N|>`` whose N counts attachments through the whole conversation.
The reference, kind and expanded token count of every attachment are kept in an array beside the
text.  Unknown kinds and null kinds are treated as text; a null text is empty.

The template writes ``<|im_start|>role\ncontent<|im_end|>\n`` for each turn.  Inside texts and
roles every ``<``, backslashes, ``|`` sequence gets one more backslash, so ``<|`` never appears
there and the step can be undone exactly; in roles ``%`` and line feed are percent-encoded too.

Turns are ordered by turn number, nulls first, ties by role and then by content, repeated rows
are all kept.  A null role is an empty one.  A null conversation id is one conversation.  An empty
table gives an empty result.  One row holds a whole conversation, since its text is one value.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

START, END = "<|im_start|>", "<|im_end|>"
PART = "struct<kind:string,text:string,ref:string,width:int,height:int,seconds:double,pages:int>"
#: Expanded token counts: an image has one token for each patch of 28 x 28 pixels begun, audio
#: 25 tokens a second begun, a document 640 tokens a page; each at least one.
PATCH, AUDIO_RATE, PAGE_TOKENS = 28, 25, 640


def escape(x: Column) -> Column:
    return F.regexp_replace(x, r"<(\\*)\|", r"<\\$1|")


def unescape(x: Column) -> Column:
    return F.regexp_replace(x, r"<\\(\\*)\|", r"<$1|")


def escape_role(x: Column) -> Column:
    return escape(F.replace(F.replace(x, F.lit("%"), F.lit("%25")), F.lit("\n"), F.lit("%0A")))


def unescape_role(x: Column) -> Column:
    return F.replace(F.replace(unescape(x), F.lit("%0A"), F.lit("\n")), F.lit("%25"), F.lit("%"))


def text_part(text: Column) -> Column:
    """One text part as a parts array."""
    return F.array(F.struct(F.lit("text").alias("kind"), text.alias("text"))).cast(f"array<struct<kind:string,text:string>>")


def full_parts(text: Column) -> Column:
    null = lambda kind: F.lit(None).cast(kind)
    return F.array(F.struct(F.lit("text").alias("kind"), text.alias("text"), null("string").alias("ref"), null("int").alias("width"), null("int").alias("height"), null("double").alias("seconds"), null("int").alias("pages")))


def is_attachment(p: Column) -> Column:
    return F.coalesce(p["kind"].isin("image", "audio", "document"), F.lit(False))


def expanded_tokens(p: Column) -> Column:
    one = F.lit(1).cast("bigint")
    of = lambda name: F.coalesce(p[name], F.lit(0))
    return F.greatest(
        one,
        F.when(p["kind"] == "image", F.ceil(of("width") / PATCH) * F.ceil(of("height") / PATCH))
        .when(p["kind"] == "audio", F.ceil(of("seconds") * AUDIO_RATE))
        .otherwise((of("pages") * PAGE_TOKENS).cast("bigint")),
    )


def visit(p: Column, number: Column) -> Column:
    """The formatted content of one part; number: its place among the attachments."""
    return F.when(is_attachment(p), F.concat(F.lit("<|"), p["kind"], F.lit(":"), number.cast("string"), F.lit("|>"))).otherwise(escape(F.coalesce(p["text"], F.lit(""))))


def conversations(df: DataFrame, conv: str, turn: str, role: str, parts: Column) -> DataFrame:
    """(conv, turns): one row for each conversation with its turns in order."""
    return (
        df.select(F.col(conv).alias("conv_id"), F.struct(F.col(turn).alias("turn"), F.coalesce(F.col(role), F.lit("")).alias("role"), F.coalesce(parts, F.array().cast(f"array<{PART}>")).cast(f"array<{PART}>").alias("parts")).alias("t"))
        .groupBy("conv_id")
        .agg(F.sort_array(F.collect_list("t")).alias("turns"))
    )


def format_conversations(df: DataFrame, conv: str, turn: str, role: str, parts: Column, loss_role: str = "assistant") -> DataFrame:
    """(conv_id, formatted, loss, attachments).

    ``loss`` has an entry for each turn: where the loss mask begins and how long it is, in
    characters of that turn's segment (what follows its start mark); length -1 where the turn
    has no loss.  ``attachments`` has (number, kind, ref, tokens) in order."""
    turns = conversations(df, conv, turn, role, parts)
    before = F.transform(
        F.sequence(F.lit(1), F.size("turns")),
        lambda i: F.aggregate(F.slice("turns", 1, i - 1), F.lit(0), lambda n, t: n + F.size(F.filter(t["parts"], is_attachment))),
    )
    any_media = F.exists("turns", lambda t: F.exists(t["parts"], is_attachment))
    turns = turns.withColumn("before", F.when(any_media, before).otherwise(F.array_repeat(F.lit(0), F.size("turns"))))

    def content(t: Column, n: Column) -> Column:
        number = lambda i: n + F.size(F.filter(F.slice(t["parts"], 1, i + 1), is_attachment))
        return F.array_join(F.transform(t["parts"], lambda p, i: visit(p, number(i))), "")

    made = turns.withColumn("made", F.transform(F.arrays_zip("turns", "before"), lambda x: F.struct(escape_role(x["turns"]["role"]).alias("head"), content(x["turns"], x["before"]).alias("body"), (x["turns"]["role"] == loss_role).alias("learn"))))
    return made.select(
        "conv_id",
        F.array_join(F.transform("made", lambda m: F.concat(F.lit(START), m["head"], F.lit("\n"), m["body"], F.lit(END), F.lit("\n"))), "").alias("formatted"),
        F.transform("made", lambda m: F.struct((F.length(m["head"]) + 1).alias("begin"), F.when(m["learn"], F.length(m["body"])).otherwise(-1).alias("length"))).alias("loss"),
        F.when(
            F.exists("turns", lambda t: F.exists(t["parts"], is_attachment)),
            F.transform(F.filter(F.flatten(F.transform("turns", lambda t: t["parts"])), is_attachment), lambda p, i: F.struct((i + 1).alias("number"), p["kind"].alias("kind"), p["ref"].alias("ref"), expanded_tokens(p).alias("tokens"))),
        ).otherwise(F.array().cast("array<struct<number:int,kind:string,ref:string,tokens:bigint>>")).alias("attachments"),
    )


def read_back(formatted: DataFrame) -> DataFrame:
    """(conv_id, turns array<(role, text)>, learned, formatted_chars) parsed from the formatted
    text alone; ``learned`` is the unescaped text under the loss mask."""
    segments = F.filter(F.split("formatted", r"<\|im_start\|>"), lambda s, i: i > 0)
    body = lambda s: F.regexp_extract(s, r"(?s)^[^\n]*\n(.*)<\|im_end\|>\n$", 1)
    return formatted.withColumn("segments", segments).select(
        "conv_id",
        F.transform("segments", lambda s: F.struct(unescape_role(F.substring_index(s, "\n", 1)).alias("role"), unescape(body(s)).alias("text"))).alias("turns"),
        F.array_join(F.transform(F.filter(F.arrays_zip("segments", "loss"), lambda x: x["loss"]["length"] > 0), lambda x: unescape(F.substring(x["segments"], x["loss"]["begin"] + 1, x["loss"]["length"]))), "").alias("learned"),
        F.length("formatted").cast("bigint").alias("formatted_chars"),
    )


def digests(read: DataFrame) -> DataFrame:
    """The digest columns of conversations that were read back."""
    return read.select(
        "conv_id",
        F.size("turns").cast("bigint").alias("n_turns"),
        F.sha2(F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), ""), 256).alias("turns_sha256"),
        F.length("learned").cast("bigint").alias("loss_chars"),
        F.sha2("learned", 256).alias("loss_sha256"),
        "formatted_chars",
    )
