"""Chat formatting with a grammar round trip (native: DataFrame functions only).

Grammar of the rendered text of a conversation::

    conversation = turn*
    turn         = OPEN role NEWLINE body CLOSE NEWLINE

The reader splits at OPEN, takes the role up to the first line break and the body up to
CLOSE, and undoes escapes in both.  The writer renders the turns as they are, reads them
back and compares; a conversation that does not come back the same is escaped where its
content conflicts, rendered and read again.  Escaping puts one more backslash
between ``<`` and ``|`` (also where there are some already), so it can always be undone,
and an escaped body holds no control string; one escape is therefore enough, and
``round_trip`` shows it by its column ``identical``.

Defined results: a null text or role counts as an empty one; a null turn number sorts
first; turns with equal numbers are ordered by role, then text; repeated rows are turns
of their own; an empty table gives an empty result; a null ``conv_id`` is a conversation
of its own.  Other columns of the input are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# Fixed values of the template.
OPEN = "<|im_start|>"
CLOSE = "<|im_end|>"


def escape_body(x: Column) -> Column:
    return F.regexp_replace(x, r"<(\\*)\|", r"<$1\\|")


def unescape_body(x: Column) -> Column:
    return F.regexp_replace(x, r"<(\\*)\\\|", r"<$1|")


def escape_role(x: Column) -> Column:
    return F.replace(F.replace(F.replace(x, F.lit("%"), F.lit("%25")), F.lit("\n"), F.lit("%0A")), F.lit("<|"), F.lit("%3C|"))


def unescape_role(x: Column) -> Column:
    return F.replace(F.replace(F.replace(x, F.lit("%3C"), F.lit("<")), F.lit("%0A"), F.lit("\n")), F.lit("%25"), F.lit("%"))


def render(turns: Column) -> Column:
    """The text of an array of (role, text)."""
    return F.array_join(F.transform(turns, lambda t: F.concat(F.lit(OPEN), t["role"], F.lit("\n"), t["text"], F.lit(CLOSE + "\n"))), "")


def _pieces(rendered: Column) -> Column:
    """What follows each OPEN."""
    return F.filter(F.split(rendered, r"<\|im_start\|>"), lambda p, i: i > 0)


def parse(rendered: Column) -> Column:
    """Turns of a rendered conversation, by the grammar alone."""
    pieces = _pieces(rendered)

    def turn(p: Column) -> Column:
        body = F.substr(p, F.instr(p, F.lit("\n")) + F.lit(1))
        return F.struct(
            unescape_role(F.substring_index(p, "\n", 1)).alias("role"),
            unescape_body(F.substring_index(body, CLOSE, 1)).alias("text"),
        )

    return F.transform(pieces, turn)


def collect_turns(conversations: DataFrame) -> DataFrame:
    """One row a conversation: ``conv_id``, ``source`` (array of role and text in order).

    Rendering needs a conversation in one string, so a row is as long as the conversation: the
    bound is one conversation a row (2 GB, Spark's limit of a value), whatever their number.
    """
    one = F.struct(
        F.col("turn"),
        F.coalesce(F.col("role").cast("string"), F.lit("")).alias("role"),
        F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"),
    )
    return (
        conversations.select("conv_id", one.alias("t"))
        .groupBy("conv_id").agg(F.sort_array(F.collect_list("t")).alias("t"))
        .select("conv_id", F.transform("t", lambda t: F.struct(t["role"].alias("role"), t["text"].alias("text"))).alias("source"))
    )


def round_trip(conversations: DataFrame) -> DataFrame:
    """``conv_id, source, rendered, parsed, escaped_turns, identical``."""
    c = collect_turns(conversations)
    src = F.col("source")
    c = c.withColumn("_first", parse(render(src)))
    escaped = F.transform(src, lambda t: F.struct(escape_role(t["role"]).alias("role"), escape_body(t["text"]).alias("text")))
    # escapes leave content without conflicts as it is
    c = c.withColumn("_sent", F.when(F.col("_first") == src, src).otherwise(escaped))
    c = c.withColumn("rendered", render(F.col("_sent")))
    c = c.withColumn("parsed", parse(F.col("rendered")))
    return c.select(
        "conv_id", "source", "rendered", "parsed",
        F.size(F.filter(F.zip_with("source", "_sent", lambda a, b: a != b), lambda x: x)).cast("long").alias("escaped_turns"),
        (F.col("parsed") == F.col("source")).alias("identical"),
    )


def loss_text(turns: Column, role: str = "assistant") -> Column:
    """All text under the loss mask: the bodies of one role, in order."""
    return F.array_join(F.transform(F.filter(turns, lambda t: t["role"] == role), lambda t: t["text"]), "")


def loss_spans(rendered: Column, role: str = "assistant") -> Column:
    """Character ranges (from 0, end excluded) of the loss mask in the rendered text."""
    pieces = _pieces(rendered)
    state = "array<struct<start:int,end:int>>"

    def add(acc: Column, p: Column) -> Column:
        body = acc["at"] + len(OPEN) + F.instr(p, F.lit("\n"))
        size = F.char_length(F.substring_index(F.substr(p, F.instr(p, F.lit("\n")) + F.lit(1)), CLOSE, 1))
        hit = F.substring_index(p, "\n", 1) == role
        grown = F.concat(acc["spans"], F.array(F.struct(body.cast("int").alias("start"), (body + size).cast("int").alias("end"))))
        return F.struct((acc["at"] + len(OPEN) + F.char_length(p)).cast("int").alias("at"), F.when(hit, grown).otherwise(acc["spans"]).alias("spans"))

    return F.aggregate(pieces, F.struct(F.lit(0).alias("at"), F.array().cast(state).alias("spans")), add, lambda acc: acc["spans"])
