"""Chat formatting with DataFrame expressions only: no Python runs on the executors.

A conversation becomes one string. Adjacent turns of one role share a message:

    <|im_start|>ROLE \\n TEXT [<|im_sep|> TEXT]... <|im_end|> \\n

Inside texts and roles a backslash is doubled and ``<|`` becomes ``<\\|``, so a
control string in the output is always the template's own; line breaks in roles
become ``<|im_nl|>``. Both are undone exactly on reading back.

The loss mask is an array of (start, length) spans in UTF-8 bytes of the output, one
for each assistant text, so a reader cuts spans without decoding what precedes them.

Defined results: null texts and null roles are empty; turns are taken by turn number
(nulls first), ties by role, then text; repeated rows are repeated turns; rows with a
null conversation id form one conversation; an empty table gives no rows; extra
columns are left out. One conversation is one output string, so the engine's limit of
2 GB for a string bounds it.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

START, END, SEP, NL = "<|im_start|>", "<|im_end|>", "<|im_sep|>", "<|im_nl|>"
#: Running sums go over chunks of so many turns.
CHUNK = 512


def escape(text: Column) -> Column:
    return F.replace(F.replace(text, F.lit("\\"), F.lit("\\\\")), F.lit("<|"), F.lit("<\\|"))


def unescape(text: Column) -> Column:
    return F.replace(F.replace(text, F.lit("<\\|"), F.lit("<|")), F.lit("\\\\"), F.lit("\\"))


def _escaped_role(role: Column) -> Column:
    return F.replace(escape(role), F.lit("\n"), F.lit(NL))


def _role(escaped: Column) -> Column:
    return unescape(F.replace(escaped, F.lit(NL), F.lit("\n")))


def _let(value: Column, body) -> Column:
    """``body`` of a value that is computed once for the row, however often ``body`` names it."""
    return F.element_at(F.transform(F.array(value), body), 1)


def _messages(turns: Column) -> Column:
    """Adjacent turns of one role merged: an array of (role, texts), escaped; linear in the turns."""

    def merged(ts: Column, firsts: Column) -> Column:
        ends = F.concat(F.slice(firsts, 2, F.size(firsts)), F.array(F.size(ts)))
        texts = lambda a, b: F.transform(F.slice(ts, a + 1, b - a), lambda t: escape(t["text"]))
        return F.zip_with(
            firsts, ends, lambda a, b: F.struct(_escaped_role(F.get(ts, a)["role"]).alias("role"), texts(a, b).alias("texts"))
        )

    def cut(ts: Column) -> Column:
        roles = F.transform(ts, lambda t: t["role"])
        before = F.concat(F.array(F.lit(None).cast("string")), F.slice(roles, 1, F.size(ts) - 1))
        changed = F.zip_with(roles, before, lambda role, old: ~role.eqNullSafe(old))
        firsts = F.filter(F.transform(changed, lambda new, i: F.when(new, i)), lambda i: i.isNotNull())
        return _let(firsts, lambda f: merged(ts, f))

    return _let(turns, cut)


def _sums(values: Column, first: Column) -> Column:
    """``first``, then the sum of it and each beginning of the values; for short arrays."""
    return F.aggregate(values, F.array(first), lambda done, x: F.concat(done, F.array(F.element_at(done, -1) + x)))


def _starts(lengths: Column) -> Column:
    """The sum of what precedes each length; sums go over chunks first, so long arrays are not copied for each element."""

    def placed(chunks: Column) -> Column:
        totals = F.transform(chunks, lambda c: F.aggregate(c, F.lit(0).cast("long"), lambda s, x: s + x))
        offsets = F.slice(_sums(totals, F.lit(0).cast("long")), 1, F.size(chunks))
        return F.flatten(F.zip_with(chunks, offsets, lambda c, o: F.slice(_sums(c, o), 1, F.size(c))))

    def cut(all_of: Column) -> Column:
        at = F.sequence(F.lit(0), F.size(all_of) - 1, F.lit(CHUNK))
        return _let(F.transform(at, lambda i: F.slice(all_of, i + 1, CHUNK)), placed)

    return _let(lengths, cut)


def _spans(messages: Column, loss_role: Column) -> Column:
    """The place and length in bytes of each text under the loss mask."""
    length = lambda text: F.octet_length(text).cast("long")

    def pieces(m: Column) -> Column:
        return F.transform(
            m["texts"],
            lambda text, i: F.struct(
                F.when(i == 0, length(m["role"]) + len(START) + 1).otherwise(len(SEP)).alias("lead"),
                length(text).alias("length"),
                F.when(i == F.size(m["texts"]) - 1, len(END) + 1).otherwise(0).alias("tail"),
                (m["role"] == loss_role).alias("loss"),
            ),
        )

    def spans(ps: Column) -> Column:
        starts = _starts(F.transform(ps, lambda p: p["lead"] + p["length"] + p["tail"]))
        masked = F.zip_with(
            ps, starts, lambda p, s: F.struct(p["loss"].alias("loss"), (s + p["lead"]).alias("start"), p["length"].alias("length"))
        )
        return F.transform(
            F.filter(masked, lambda p: p["loss"]), lambda p: F.struct(p["start"].alias("start"), p["length"].alias("length"))
        )

    return _let(F.flatten(F.transform(messages, pieces)), spans)


def format_conversations(
    turns: DataFrame,
    *,
    loss_role: str = "assistant",
    conv_col: str = "conv_id",
    turn_col: str = "turn",
    role_col: str = "role",
    text_col: str = "text",
) -> DataFrame:
    """One row per conversation: conv_id, formatted, loss_spans array<struct<start, length>> in bytes."""
    narrow = turns.select(
        turns[conv_col].alias("conv_id"),
        turns[turn_col].alias("turn"),
        F.coalesce(turns[role_col], F.lit("")).alias("role"),
        F.coalesce(turns[text_col], F.lit("")).alias("text"),
    )
    collected = narrow.groupBy("conv_id").agg(F.sort_array(F.collect_list(F.struct("turn", "role", "text"))).alias("turns"))
    merged = collected.select("conv_id", _messages(F.col("turns")).alias("messages"))
    shown = lambda m: F.concat(F.lit(START), m["role"], F.lit("\n"), F.array_join(m["texts"], SEP), F.lit(END + "\n"))
    return merged.select(
        "conv_id",
        F.array_join(F.transform("messages", shown), "").alias("formatted"),
        _spans(F.col("messages"), _escaped_role(F.lit(loss_role))).alias("loss_spans"),
    )


def read_back(formatted: DataFrame) -> DataFrame:
    """Turns and loss text of formatted conversations: conv_id, turns array<struct<role, text>>, loss_texts, formatted."""
    parts = F.filter(F.split(F.col("formatted"), r"<\|im_end\|>\n"), lambda p: p != "")
    body = lambda p: F.substring_index(p, START, -1)

    def turns_of(p: Column) -> Column:
        head = F.substring_index(body(p), "\n", 1)
        rest = F.substr(body(p), F.length(head) + 2)
        return F.transform(
            F.split(rest, r"<\|im_sep\|>"),
            lambda t: F.struct(_role(head).alias("role"), unescape(t).alias("text")),
        )

    def cut(raw: Column) -> Column:
        piece = lambda s: F.substr(raw, (s["start"] + 1).cast("int"), s["length"].cast("int"))
        return F.transform("loss_spans", lambda s: unescape(piece(s).cast("string")))

    return formatted.select(
        "conv_id",
        F.flatten(F.transform(parts, turns_of)).alias("turns"),
        _let(F.col("formatted").cast("binary"), cut).alias("loss_texts"),
        "formatted",
    )


def conversation_digest(formatted: DataFrame) -> DataFrame:
    """Counts and hashes of what :func:`read_back` finds."""
    lines = F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n")))
    loss = F.array_join("loss_texts", "")
    return read_back(formatted).select(
        "conv_id",
        F.size("turns").cast("long").alias("n_turns"),
        F.sha2(F.array_join(lines, ""), 256).alias("turns_sha256"),
        F.length(loss).cast("long").alias("loss_chars"),
        F.sha2(loss, 256).alias("loss_sha256"),
        F.length("formatted").cast("long").alias("formatted_chars"),
    )
