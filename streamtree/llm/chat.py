"""Chat formatting by relational expressions alone.

Turns are collected as structs by conversation and sorted; neighbours of one role are merged by array aggregation;
everything is concatenated by array expressions. Template:

    <|=role|>text<|+|>text of the next turn of the same role<|/|>

Control strings inside texts are escaped: backslashes are doubled, and a backslash is set behind the first character
of ``<|``, ``<s>``, ``</s>``, ``[INST]`` and ``[/INST]``; in roles behind every ``<`` and before every ``>``. So a marker
can't come from a text, and removing one backslash of each pair or mark gives the text back. The loss mask is an array of (start, length) in
characters of the formatted text, one span for each assistant turn.

Turns are ordered by number, then role and text, so ties have one order; repeated rows are turns of their own. Null texts and roles
count as empty; a null conv_id is a conversation.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

JOINT, STOP = "<|+|>", "<|/|>"
#: Pieces of a conversation that one fold takes.
_BLOCK = 256
_ESCAPE = r"'([<\\[])(?=\\||/?s>|/?INST\\])', '$1\\\\'"


def _escaped(x: str) -> str:
    return f"regexp_replace(replace({x}, '\\\\', '\\\\\\\\'), {_ESCAPE})"


def _escaped_role(x: str) -> str:
    return f"replace(replace(replace({x}, '\\\\', '\\\\\\\\'), '<', '<\\\\'), '>', '\\\\>')"


def _plain(x: str) -> str:
    return f"regexp_replace({x}, '(?s)\\\\\\\\(.)', '$1')"


def format_chats(turns: DataFrame, learn: str = "assistant") -> DataFrame:
    """(conv_id, formatted, loss) from rows (conv_id, turn, role, text); other columns are ignored."""
    rows = turns.select("conv_id", "turn", F.coalesce(F.col("role").cast("string"), F.lit("")).alias("role"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    by = rows.groupBy("conv_id").agg(F.array_sort(F.collect_list(F.struct("turn", "role", "text"))).alias("turns"))
    # a run of turns of one role starts where the role before differs; runs are read by position, so the work grows with the turns
    runs = by.withColumn("starts", F.expr("filter(sequence(0, size(turns) - 1), i -> coalesce(get(turns, i - 1).role <> get(turns, i).role, true))"))
    merged = runs.select(
        "conv_id",
        F.expr(
            "transform(starts, (s, k) -> named_struct('role', get(turns, s).role, "
            "'texts', transform(sequence(s, coalesce(get(starts, k + 1), size(turns)) - 1), i -> get(turns, i).text)))"
        ).alias("merged"),
    )
    pieces = merged.select(
        "conv_id",
        F.expr(
            f"flatten(transform(merged, b -> concat(array(named_struct('s', concat('<|=', {_escaped_role('b.role')}, '|>'), 'learn', false)), "
            f"flatten(transform(b.texts, (x, i) -> concat(if(i > 0, array(named_struct('s', '{JOINT}', 'learn', false)), cast(array() as array<struct<s:string,learn:boolean>>)), array(named_struct('s', {_escaped('x')}, 'learn', b.role = '{learn}'))))), "
            f"array(named_struct('s', '{STOP}', 'learn', false)))))"
        ).alias("pieces"),
    )
    # a fold copies the list that it makes at each step: so one fold for each block of pieces, and one over the blocks
    block = f"sequence({_BLOCK} * b, least({_BLOCK} * b + {_BLOCK}, size(pieces)) - 1)"
    sizes = pieces.withColumn("sizes", F.expr(f"transform(sequence(0, cast((size(pieces) - 1) div {_BLOCK} as int)), b -> aggregate({block}, 0, (n, i) -> n + length(get(pieces, i).s)))"))
    begun = sizes.withColumn("begun", F.expr("aggregate(sizes, named_struct('at', 0, 'all', cast(array() as array<int>)), (s, n) -> named_struct('at', s.at + n, 'all', concat(s.all, array(s.at))), s -> s.all)"))
    return begun.select(
        "conv_id",
        F.expr("array_join(transform(pieces, p -> p.s), '')").alias("formatted"),
        F.expr(
            f"flatten(transform(begun, (o, b) -> aggregate({block}, named_struct('at', o, 'spans', cast(array() as array<struct<start:int,length:int>>)), "
            "(s, i) -> named_struct('at', s.at + length(get(pieces, i).s), "
            "'spans', if(get(pieces, i).learn, concat(s.spans, array(named_struct('start', s.at, 'length', length(get(pieces, i).s)))), s.spans)), s -> s.spans)))"
        ).alias("loss"),
    )


_HEAD = r"(?s)^<\\|=(.*?)\\|>"


def read_chats(chats: DataFrame) -> DataFrame:
    """``chats`` with ``turns`` (array of role and text) and ``learnt`` (the texts under the loss mask), read from the formatted text alone."""
    role, body = f"regexp_extract(b, '{_HEAD}', 1)", f"regexp_replace(b, '{_HEAD}', '')"
    each = f"transform(split({body}, '<\\\\|\\\\+\\\\|>', -1), x -> named_struct('role', {_plain(role)}, 'text', {_plain('x')}))"
    return chats.withColumns(
        {
            "turns": F.expr(f"flatten(transform(filter(split(formatted, '<\\\\|/\\\\|>', -1), b -> b <> ''), b -> {each}))"),
            "learnt": F.expr(f"transform(loss, s -> {_plain('substring(formatted, s.start + 1, s.length)')})"),
        }
    )
