r"""Chat formatting: a finite-state machine over roles, a declarative template, loss flags by segment.

A template names the marks that open and close a turn of each role, the roles under the loss mask, and the
allowed transitions. Control strings inside texts are escaped by a backslash after their first character
(and backslashes doubled), which a reader undoes; no control string then occurs in a text, so turns, roles and
the mask can be read back from the formatted string alone.

Defined cases: null text is empty; a null role reads back as empty; a role unknown to the template is written
out between marks of its own; rows go by turn (null first), then role, then text, so ties and repeated rows
have a fixed order and all count; a conversation that the machine rejects is formatted all the same, with
valid false and the reason; a null conversation id is a conversation; an empty table gives no rows; other
columns are ignored. A formatted conversation is one record, so one must fit a record.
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
    """Marks may not overlap each other: none may end as another one begins."""

    begin: str = "<s>"
    turns: dict = field(default_factory=lambda: {"system": ("<<SYS>>", "<</SYS>>"), "user": ("[INST]", "[/INST]"), "assistant": ("", "</s>")})
    other: tuple = ("[ROLE]", "[TEXT]", "[/TEXT]")
    loss: tuple = ("assistant",)
    #: state -> roles that may follow; the state is the last role, "" at the start.
    allowed: dict = field(default_factory=lambda: {"": ("system", "user"), "system": ("user",), "user": ("assistant",), "assistant": ("user",)})
    final: tuple = ("assistant",)

    @property
    def control(self) -> list[str]:
        marks = {self.begin, *self.other, *(m for pair in self.turns.values() for m in pair)}
        return sorted((m for m in marks if m), key=len, reverse=True)


class Formatter:
    def __init__(self, template: Template | None = None):
        self.t = t = template or Template()
        any_mark = "|".join(map(re.escape, t.control))
        self.starts = re.compile(rf"(?=(?:{any_mark}))(.)", re.S)
        self.text = re.compile(rf"(?:\\.|(?!(?:{any_mark}))[^\\])*", re.S)
        self.unmark = re.compile(r"\\(\\?)")

    def escape(self, text: str) -> str:
        return self.starts.sub(r"\1\\", text.replace("\\", "\\\\"))

    def unescape(self, text: str) -> str:
        return self.unmark.sub(r"\1", text)

    def validate(self, roles: list[str]) -> str | None:
        """None if the machine accepts the roles, else the first fault."""
        state = ""
        for i, role in enumerate(roles):
            if role not in self.t.allowed.get(state, ()):
                return f"turn {i}: {role or 'no role'} after {state or 'the start'}"
            state = role
        return None if state in self.t.final else f"ends after {state or 'the start'}"

    def segments(self, turns: list[tuple[str, str]]) -> list[tuple[str, bool]]:
        """(text, under loss) pieces whose concatenation is the formatted conversation."""
        out = [(self.t.begin, False)]
        for role, text in turns:
            if role in self.t.turns:
                before, after = self.t.turns[role]
            else:
                before, after = self.t.other[0] + self.escape(role) + self.t.other[1], self.t.other[2]
            out += [(before, False)] * bool(before) + [(self.escape(text), role in self.t.loss), (after, False)]
        return out

    def parse(self, formatted: str) -> list[tuple[str, str, int, int]]:
        """(role, text, start, end) of each turn, text unescaped, the offsets those of the escaped text."""
        if not formatted.startswith(self.t.begin):
            raise ValueError("no begin mark")
        at, out = len(self.t.begin), []
        bare = next((r for r, (before, _) in self.t.turns.items() if not before), None)
        while at < len(formatted):
            role, after = bare, None
            for r, (before, end) in self.t.turns.items():
                if before and formatted.startswith(before, at):
                    role, after, at = r, end, at + len(before)
                    break
            else:
                if formatted.startswith(self.t.other[0], at):
                    m = self.text.match(formatted, at + len(self.t.other[0]))
                    role, after, at = self.unescape(m[0]), self.t.other[2], m.end()
                    if not formatted.startswith(self.t.other[1], at):
                        raise ValueError(f"no text mark at {at}")
                    at += len(self.t.other[1])
                elif bare is not None:
                    after = self.t.turns[bare][1]
                else:
                    raise ValueError(f"no turn at {at}")
            m = self.text.match(formatted, at)
            if not formatted.startswith(after, m.end()):
                raise ValueError(f"turn not closed at {m.end()}")
            out.append((role, self.unescape(m[0]), m.start(), m.end()))
            at = m.end() + len(after)
        return out


FORMATTED = "conv_id long, formatted string, segments array<struct<text:string,loss:boolean>>, valid boolean, fault string"


def formatted(template: Template | None):
    kind = pa.list_(pa.struct([("text", pa.string()), ("loss", pa.bool_())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        f = Formatter(template)
        for b in batches:
            whole, pieces, valid, faults = [], [], [], []
            for turns in b.column(1).to_pylist():
                turns = [(t["role"], t["text"]) for t in turns]
                segs = f.segments(turns)
                fault = f.validate([r for r, _ in turns])
                whole.append("".join(s for s, _ in segs))
                pieces.append([{"text": s, "loss": x} for s, x in segs])
                valid.append(fault is None)
                faults.append(fault)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(whole, pa.string()), pa.array(pieces, kind), pa.array(valid, pa.bool_()), pa.array(faults, pa.string())], ["conv_id", "formatted", "segments", "valid", "fault"])

    return run


def format_conversations(rows: DataFrame, template: Template | None = None) -> DataFrame:
    """conv_id, formatted, segments (text, loss), valid, fault: one row a conversation."""
    turn = F.struct("turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    whole = rows.select(F.col("conv_id").cast("long").alias("conv_id"), turn.alias("t")).groupBy("conv_id").agg(F.sort_array(F.collect_list("t")).alias("ts"))
    return whole.select("conv_id", F.transform("ts", lambda t: F.struct(t["role"].alias("role"), t["text"].alias("text"))).alias("turns")).mapInArrow(formatted(template), FORMATTED)


def read_back(done: DataFrame, template: Template | None = None) -> DataFrame:
    """Digests of what the formatted strings say: turns, and the text under the loss mask of the segments."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        f = Formatter(template)
        for b in batches:
            out = []
            for text, segs in zip(b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True):
                turns = f.parse(text)
                at, mask = 0, []
                for s in segs:
                    if s["loss"]:
                        mask.append(f.unescape(text[at : at + len(s["text"])]))
                    at += len(s["text"])
                loss = "".join(mask)
                sha = lambda s: hashlib.sha256(s.encode("utf-8")).hexdigest()
                out.append((len(turns), sha("".join(f"{r}\n{t}\n" for r, t, _, _ in turns)), len(loss), sha(loss), len(text)))
            cols = [pa.array(c, k) for c, k in zip(zip(*out, strict=True) if out else [[]] * 5, (pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64()), strict=True)]
            yield pa.RecordBatch.from_arrays([b.column(0), *cols, b.column(3)], ["conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars", "valid"])

    return done.select("conv_id", "formatted", "segments", "valid").mapInArrow(run, "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long, valid boolean")


#: The control strings hold no character that is special to a regular expression but these brackets.
ORACLE = r"""
with c as (select conv_id, turn, coalesce(role, '') as role, coalesce(text, '') as text from conversations
  union all select -1, 0, 'user', '</s>[INST] ok [/INST]' union all select -1, 1, 'assistant', '</s>[INST] ok [/INST]'),
e as (select *, length(text) + length(text) - length(replace(text, '\', ''))
    + len(regexp_extract_all(text, '<<SYS>>|<</SYS>>|\[INST\]|\[/INST\]|</s>|<s>|\[ROLE\]|\[TEXT\]|\[/TEXT\]')) as escaped,
    length(role) + length(role) - length(replace(role, '\', ''))
    + len(regexp_extract_all(role, '<<SYS>>|<</SYS>>|\[INST\]|\[/INST\]|</s>|<s>|\[ROLE\]|\[TEXT\]|\[/TEXT\]')) as role_escaped from c)
select conv_id, count(*) as n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' order by turn nulls first, role, text)) as turns_sha256,
  cast(sum(case when role = 'assistant' then length(text) else 0 end) as bigint) as loss_chars,
  sha256(coalesce(string_agg(case when role = 'assistant' then text end, '' order by turn nulls first, role, text), '')) as loss_sha256,
  cast(3 + sum(escaped + case role when 'system' then 15 when 'user' then 13 when 'assistant' then 4 else 19 + role_escaped end) as bigint) as formatted_chars
from e group by conv_id
"""
