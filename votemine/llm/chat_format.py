"""Chat formatting: a finite-state machine over roles and a declarative template.

`format_turns` streams each conversation in turn order through the machine and emits one row
per turn: the formatted piece, its segments with loss flags, and whether the turn was legal
in the state it met. `read_turns` reads the formatted pieces back. Control strings inside a
text are escaped by a backslash after their first character, one more than are there already,
so that reading back takes exactly one away.

Rows are dealt by conversation and sorted by turn on disk if need be; the functions hold one
turn at a time, so a conversation of any length needs constant memory.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Template:
    """Marks around each role's text, which roles carry loss, and the legal role changes."""

    open_marks: dict[str, str] = field(default_factory=lambda: {"system": "[SYS]", "user": "[INST]", "assistant": "[/INST]"})
    close_mark: str = "</s>"
    other_mark: str = "[ROLE]"
    loss_roles: frozenset[str] = frozenset({"assistant"})
    moves: dict[str, frozenset[str]] = field(
        default_factory=lambda: {
            "start": frozenset({"system", "user"}),
            "system": frozenset({"user"}),
            "user": frozenset({"assistant"}),
            "assistant": frozenset({"user"}),
        }
    )

    def controls(self) -> list[str]:
        return [*self.open_marks.values(), self.close_mark, self.other_mark]

    def __post_init__(self) -> None:
        marks = self.controls()
        firsts = {m[0] for m in marks}
        if len(set(marks)) != len(marks) or any(len(m) < 2 or set(m[1:]) & (firsts | {"\\"}) or "\\" in m for m in marks):
            raise ValueError("marks must differ, have two characters at least, and keep their first characters and backslashes out of the rest")

    def escaper(self) -> re.Pattern[str]:
        by_first: dict[str, list[str]] = {}
        for m in self.controls():
            by_first.setdefault(m[0], []).append(re.escape(m[1:]))
        return re.compile("|".join(f"(?<={re.escape(a)})\\\\*(?={'|'.join(rest)})" for a, rest in by_first.items()))


def escape(text: str, rule: re.Pattern[str]) -> str:
    return rule.sub(lambda m: m[0] + "\\", text)


def unescape(text: str, rule: re.Pattern[str]) -> str:
    return rule.sub(lambda m: m[0][1:], text)


def segments(role: str, text: str, template: Template, rule: re.Pattern[str]) -> list[tuple[str, bool]]:
    """The pieces of one turn and whether each is trained on."""
    mark = template.open_marks.get(role)
    head = mark if mark is not None else f"{template.other_mark}{escape(role, rule)}\n{template.other_mark}"
    return [(head, False), (escape(text, rule), role in template.loss_roles), (template.close_mark, False)]


def read_piece(piece: str, template: Template, rule: re.Pattern[str]) -> tuple[str, str]:
    """Role and text of one formatted turn."""
    body = piece[: -len(template.close_mark)]
    for role, mark in template.open_marks.items():
        if body.startswith(mark):
            return role, unescape(body[len(mark) :], rule)
    other = template.other_mark
    end = body.index("\n" + other, len(other))
    return unescape(body[len(other) : end], rule), unescape(body[end + 1 + len(other) :], rule)


_TURN = pa.schema([("conv_id", pa.int64()), ("turn", pa.int64()), ("role", pa.string()), ("legal", pa.bool_()), ("formatted", pa.string()),
                   ("segments", pa.list_(pa.struct([("text", pa.string()), ("loss", pa.bool_())])))])
_TURN_DDL = "conv_id long, turn long, role string, legal boolean, formatted string, segments array<struct<text:string,loss:boolean>>"


def format_turns(conversations: DataFrame, template: Template | None = None) -> DataFrame:
    """One row per turn of `conversations(conv_id, turn, role, text)`, in turn order inside a conversation.

    Null text and null role: empty strings. Roles without a mark are written with the mark for
    other roles and are never legal. Equal turn numbers are ordered by role, then text; null turns come
    first; rows with a null conv_id form one conversation. Other columns are ignored.
    """
    template = template or Template()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rule, state, current, fresh = template.escaper(), "start", None, True
        for batch in batches:
            rows = []
            for conv, turn, role, text in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if fresh or conv != current:
                    state, current, fresh = "start", conv, False
                legal = role in template.moves.get(state, ())
                parts = segments(role, text, template, rule)
                rows.append((conv, turn, role, legal, "".join(p for p, _ in parts), [{"text": p, "loss": b} for p, b in parts]))
                state = role
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), _TURN.types, strict=True)], schema=_TURN)

    rows = conversations.select(F.col("conv_id").cast("long"), F.col("turn").cast("long"), F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    order = ["conv_id", "turn", "role", "text"]
    # dealt by an expression of its own: a repartition by the key of a join or grouping below is optimised out, and that may then run without it
    return rows.repartition(F.xxhash64("conv_id")).sortWithinPartitions(*order).mapInArrow(run, _TURN_DDL)


_SUM = pa.schema([("conv_id", pa.int64()), ("n_turns", pa.int64()), ("turns_sha256", pa.string()), ("loss_chars", pa.int64()), ("loss_sha256", pa.string()),
                  ("formatted_chars", pa.int64()), ("n_illegal", pa.int64())])
_SUM_DDL = "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long, n_illegal long"


def digest_turns(turns: DataFrame, template: Template | None = None) -> DataFrame:
    """Digests per conversation, read back from the formatted pieces and their loss flags.

    `turns` must come straight from format_turns: its rows are still dealt and sorted by conversation.
    """
    template = template or Template()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rule, held, current, started = template.escaper(), None, None, False

        def close():
            n, all_text, loss_n, loss_text, chars, bad = held
            return (current, n, all_text.hexdigest(), loss_n, loss_text.hexdigest(), chars, bad)

        def batch_of(rows):
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), _SUM.types, strict=True)], schema=_SUM)

        for batch in batches:
            done = []
            for conv, legal, piece, parts in zip(*(batch.column(k).to_pylist() for k in ("conv_id", "legal", "formatted", "segments")), strict=True):
                if not started or conv != current:
                    if started:
                        done.append(close())
                    held, current, started = [0, hashlib.sha256(), 0, hashlib.sha256(), 0, 0], conv, True
                role, text = read_piece(piece, template, rule)
                held[0] += 1
                held[1].update(f"{role}\n{text}\n".encode("utf-8", "surrogatepass"))
                for part in parts:
                    if part["loss"]:
                        plain = unescape(part["text"], rule)
                        held[2] += len(plain)
                        held[3].update(plain.encode("utf-8", "surrogatepass"))
                held[4] += len(piece)
                held[5] += not legal
            if done:
                yield batch_of(done)
        if started:
            yield batch_of([close()])

    return turns.mapInArrow(run, _SUM_DDL)


SQL = r"""
WITH rows AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -7, 0, 'user', '</s>[INST] ok [/INST]' UNION ALL SELECT -7, 1, 'assistant', '</s>[INST] ok [/INST]'),
made AS (
  SELECT *, length(regexp_replace(text, '(\[)(\\*)(SYS\]|INST\]|/INST\]|ROLE\])|(<)(\\*)(/s>)', '\1\4\\\2\5\3\6', 'g')) AS esc,
    coalesce(lag(role) OVER (PARTITION BY conv_id ORDER BY turn, role, text), 'start') AS before
  FROM rows)
SELECT conv_id, count(*) AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
  coalesce(sum(length(text)) FILTER (role = 'assistant'), 0)::BIGINT AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
  sum(esc + 4 + CASE role WHEN 'system' THEN 5 WHEN 'user' THEN 6 WHEN 'assistant' THEN 7 ELSE 13 + length(role) END)::BIGINT AS formatted_chars,
  count(*) FILTER (NOT ((before = 'start' AND role IN ('system', 'user')) OR (before = 'system' AND role = 'user')
    OR (before = 'user' AND role = 'assistant') OR (before = 'assistant' AND role = 'user'))) AS n_illegal
FROM made GROUP BY conv_id
"""
