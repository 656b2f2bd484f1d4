"""Chat formatting with a grammar round trip.

The template marks every turn and nothing stands between turns:

    user         [INST] text [/INST]
    assistant    <s>text</s>
    system       <<SYS>>text<</SYS>>
    other roles  <role:NAME>text</role>   (NAME is the role's UTF-8 in hex; a role of null is empty)

A deterministic parser reads a conversation back turn by turn. Each turn is rendered plainly, parsed,
and compared with its source; where that differs, its conflicting content is escaped and it is tried
again: first the control strings, then also the escape character where the text holds it. The escape character
stands before the first character of what it protects. The loss mask is a list of spans of the formatted text, the
assistants' texts; what is read back under it, unescaped, is each assistant text once, in order.

Defined cases: null text counts as the empty text and a null role as the empty role; turns of one
number, and null turns, which come first, are ordered by role, then text; repeated rows are turns of their own; a conversation is one row of output,
so its turns meet in one task (they are its size); a row without a conv_id is a conversation of its own; an empty
table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# The template.
MARKS = {"user": ("[INST] ", " [/INST]"), "assistant": ("<s>", "</s>"), "system": ("<<SYS>>", "<</SYS>>")}
CONTROL = r"\[/?INST\]|</?s>|<</?SYS>>|</?role[:>]"
ESCAPE = "\u241b"
_CONTROL = re.compile(CONTROL)
_OPEN = re.compile(r"(\[INST\] )|(<s>)|(<<SYS>>)|<role:([0-9a-f]*)>")
_ROLES = ("user", "assistant", "system")


def marks_of(role: str) -> tuple[str, str]:
    return MARKS.get(role) or (f"<role:{role.encode().hex()}>", "</role>")


def escaped(text: str, level: int) -> str:
    if level >= 2:
        text = text.replace(ESCAPE, ESCAPE + ESCAPE)
    return _CONTROL.sub(lambda m: ESCAPE + m[0], text) if level >= 1 else text


def unescaped(text: str) -> str:
    return re.sub(f"{ESCAPE}(.)", r"\1", text, flags=re.S) if ESCAPE in text else text


class GrammarError(ValueError):
    pass


def parse(formatted: str) -> list[tuple[str, int, int]]:
    """(role, start, end) of each turn's escaped text. A control string that no escape protects must be a mark."""
    turns, at = [], 0
    while at < len(formatted):
        m = _OPEN.match(formatted, at)
        if not m:
            raise GrammarError(f"no turn begins at {at}")
        role = _ROLES[m.lastindex - 1] if m.lastindex < 4 else bytes.fromhex(m[4]).decode()
        close = marks_of(role)[1]
        start = pos = m.end()
        step = re.compile(f"{ESCAPE}|{re.escape(close)}|{CONTROL}")
        while True:
            n = step.search(formatted, pos)
            if not n:
                raise GrammarError(f"the turn at {at} does not end")
            if n[0] == ESCAPE:
                pos = n.end() + 1
            elif n[0] == close:
                break
            else:
                raise GrammarError(f"{n[0]} inside the turn at {at}")
        turns.append((role, start, n.start()))
        at = n.end()
    return turns


def render_turn(role: str, text: str) -> str:
    """The turn with as little escaped as makes it read back as it was."""
    before, after = marks_of(role)
    for level in range(3):
        made = before + escaped(text, level) + after
        try:
            back = parse(made)
        except GrammarError:
            continue
        if len(back) == 1 and back[0][0] == role and unescaped(made[back[0][1] : back[0][2]]) == text:
            return made
    raise GrammarError("no escaping makes this turn read back")


def render(turns: list[tuple[str, str]]) -> tuple[str, list[tuple[int, int]]]:
    """The formatted conversation and its loss mask; it reads back as the turns, or this raises."""
    made = "".join(render_turn(role, text) for role, text in turns)
    back = parse(made)
    if [(role, unescaped(made[a:b])) for role, a, b in back] != turns:
        raise GrammarError("the conversation does not read back")
    return made, [(a, b) for role, a, b in back if role == "assistant"]


def format_chats(conversations: DataFrame) -> DataFrame:
    """conv_id, formatted, loss_spans (start, end): one row per conversation."""

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        spans = pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32())]))
        for batch in batches:
            made = [render([(t["role"], t["text"]) for t in turns.as_py()]) for turns in batch.column(1)]
            columns = [batch.column(0), pa.array([m for m, _ in made], pa.string()), pa.array([[{"start": a, "end": b} for a, b in loss] for _, loss in made], spans)]
            yield pa.RecordBatch.from_arrays(columns, ["conv_id", "formatted", "loss_spans"])

    turn = F.struct("turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    alone = F.when(F.col("conv_id").isNull(), F.monotonically_increasing_id())
    rows = conversations.select(F.col("conv_id").cast("long").alias("conv_id"), alone.alias("alone"), turn.alias("turn"))
    grouped = rows.groupBy("conv_id", "alone").agg(F.array_sort(F.collect_list("turn")).alias("turns"))
    return grouped.select("conv_id", "turns").mapInArrow(run, "conv_id long, formatted string, loss_spans array<struct<start:int,end:int>>")


def read_back(formatted: DataFrame) -> DataFrame:
    """What the formatted text and its mask say: conv_id, n_turns, turns_sha256, loss_chars, loss_sha256, formatted_chars."""

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        names = ["conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars"]
        for batch in batches:
            rows = []
            for made, mask in zip(batch.column(1), batch.column(2), strict=True):
                made = made.as_py()
                turns = [(role, unescaped(made[a:b])) for role, a, b in parse(made)]
                loss = "".join(unescaped(made[s["start"] : s["end"]]) for s in mask.as_py())
                told = "".join(f"{role}\n{text}\n" for role, text in turns)
                rows.append((len(turns), hashlib.sha256(told.encode()).hexdigest(), len(loss), hashlib.sha256(loss.encode()).hexdigest(), len(made)))
            kinds = (pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array([r[i] for r in rows], k) for i, k in enumerate(kinds))], names)

    return formatted.mapInArrow(run, "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long")


def with_probe(conversations: DataFrame) -> DataFrame:
    """The conversations and number -7, whose texts are nothing but control strings."""
    text = "</s>[INST] ok [/INST]"
    probe = conversations.sparkSession.createDataFrame([(-7, 0, "user", text), (-7, 1, "assistant", text)], "conv_id long, turn long, role string, text string")
    return conversations.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), "role", "text").unionByName(probe)


ORACLE = """
WITH c AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text, CASE WHEN conv_id IS NULL THEN row_number() OVER () END AS alone FROM conversations
  UNION ALL VALUES (-7, 0, 'user', '</s>[INST] ok [/INST]', NULL), (-7, 1, 'assistant', '</s>[INST] ok [/INST]', NULL)
), m AS (
  SELECT *, len(regexp_extract_all(text, '\\[/?INST\\]|</?s>|<</?SYS>>|</?role[:>]')) AS controls,
         length(text) - length(replace(text, chr(9243), '')) AS escapes,
         CASE role WHEN 'user' THEN 15 WHEN 'assistant' THEN 7 WHEN 'system' THEN 15
              ELSE 14 + 2 * octet_length(encode(role)) END AS marks
  FROM c
)
SELECT conv_id, count(*) AS n_turns,
       sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn NULLS FIRST, role, text)) AS turns_sha256,
       coalesce(sum(length(text)) FILTER (role = 'assistant'), 0)::BIGINT AS loss_chars,
       sha256(coalesce(string_agg(text, '' ORDER BY turn NULLS FIRST, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
       sum(length(text) + marks + controls + escapes)::BIGINT AS formatted_chars
FROM m GROUP BY conv_id, alone
"""
