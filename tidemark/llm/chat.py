"""Chat formatting, and the span of each turn found by rendering prefixes with a template seen as a black box.

A template is any function from a list of turns to a text. The texts for k and k + 1 turns are compared: if
the longer starts with the shorter, turn k + 1 is what follows; if not, the template rewrites history, which is flagged, and
the turn's span starts where the two part. Where the text stands inside an assistant's span comes from two more
renderings with other texts in its place. Prefixes are whole, from the first turn on: a template may number turns, move the system
text or drop old turns at any length. That costs the square of a conversation's turns and holds the conversation in memory.

A template that says `by_turn = True` writes each turn from that turn alone, as the production template does; its prefixes
start anew every PREFIX turns: a conversation then costs in proportion to its turns and needs
the memory of a window. Wherever they start anew, the last turn is rendered without the turns before it and compared with its piece, and a template
that breaks its word raises ValueError.

Defined results: null texts and roles count as empty; turns with the same number stand in order of role and text; a
null conv_id is one conversation; conversations without rows do not exist; an empty table gives no rows (the fixed test
conversation of the query aside); columns beyond conv_id, turn, role and text are left out. Formatted text is written before it is read back.
"""

from __future__ import annotations

import hashlib
import math
import os.path
import re
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tidemark.llm.common import in_workers, parts_for, schema_plus, stored, table, text_bytes

PREFIX = 8
Turn = tuple[str, str]

#: The template's own strings (fixed values of the format).
OPEN, CLOSE, ESCAPE = "### ", "</turn>", "\\"
_CONTROL = re.compile(r"\\|###|</turn>")
_ROLE_CONTROL = re.compile(r"\\|###|</turn>|:|\n")
_ESCAPED = re.compile(r"\\(\\|###|</turn>|:|\n)")
_TURN = re.compile(r"### ((?:[^\\:\n]|\\(?:\\|###|</turn>|:|\n))*):\n((?:[^\\<]|\\(?:\\|###|</turn>)|<(?!/turn>))*)</turn>\n")


def escape(text: str, role: bool = False) -> str:
    return (_ROLE_CONTROL if role else _CONTROL).sub(lambda m: ESCAPE + m[0], text)


def unescape(text: str) -> str:
    return _ESCAPED.sub(lambda m: m[1], text)


def render(turns: list[Turn]) -> str:
    """The production template: each turn with its role in front and an end mark; texts can be got back from it."""
    return "".join(f"{OPEN}{escape(role, True)}:\n{escape(text)}{CLOSE}\n" for role, text in turns)


render.by_turn = True

def parse(text: str) -> list[Turn]:
    """The turns that `render` wrote."""
    out, at = [], 0
    while at < len(text):
        m = _TURN.match(text, at)
        if not m:
            raise ValueError(f"no turn at {at}")
        out.append((unescape(m[1]), unescape(m[2])))
        at = m.end()
    return out


class Spans:
    """Finds the span of each turn as turns come in. prefix: turns after which prefixes start anew; by default never, but for templates with by_turn."""

    def __init__(self, template: Callable[[list[Turn]], str], masked: str = "assistant", prefix: float | None = None):
        self.template, self.masked = template, masked
        self.prefix = prefix if prefix is not None else PREFIX if getattr(template, "by_turn", False) else math.inf
        self.window: list[Turn] = []
        self.before = template([])
        self.head, self.at = self.before, len(self.before)

    def add(self, role: str, text: str) -> dict:
        """piece, start, end of the turn in the whole text; loss_start, loss_end inside it (masked roles); rewrites."""
        if len(self.window) > self.prefix:
            self.window = self.window[-1:]
            self.before = self.template(self.window)
            if not self.before.endswith(self.piece) or self.template([]) + self.piece != self.before:
                raise ValueError("the template says by_turn, but a turn's text depends on turns before it")
        now = self.template([*self.window, (role, text)])
        same = len(self.before) if now.startswith(self.before) else len(os.path.commonprefix([self.before, now]))
        piece, rewrites = now[same:], same < len(self.before)
        lead = "" if self.at != len(self.head) or self.window else self.head
        start = self.at - (len(self.before) - same)
        out = {"piece": piece, "start": start, "end": start + len(piece), "rewrites": rewrites, "lead": lead, "loss_start": None, "loss_end": None}
        if role == self.masked:
            # Renderings with other texts part where the text starts, and meet again where it ends.
            a, b = (self.template([*self.window, (role, x)]) for x in ("a", "b"))
            first = len(os.path.commonprefix([a, b]))
            last = len(os.path.commonprefix([a[::-1], b[::-1]]))
            out |= {"loss_start": start + first - same, "loss_end": start + len(now) - last - same}
        self.at, self.before, self.piece = out["end"], now, piece
        self.window.append((role, text))
        return out


_FORMATTED = {"role": "string", "piece": "string", "start": "long", "end": "long", "loss_start": "long", "loss_end": "long", "rewrites": "boolean"}
_ARROW = {"string": pa.string(), "long": pa.int64(), "boolean": pa.bool_()}


def _emit(rows: list[dict], kinds: dict[str, str]) -> pa.RecordBatch:
    return pa.RecordBatch.from_pydict({k: pa.array([r[k] for r in rows], _ARROW[v]) for k, v in kinds.items()})


def format_turns(df: DataFrame, template: Callable[[list[Turn]], str] = render) -> DataFrame:
    """(conv_id, turn, role, piece, start, end, loss_start, loss_end, rewrites) of (conv_id, turn, role, text), conversations whole and in order in their partition.

    The pieces of a conversation, joined in order, are its formatted text (where nothing rewrites history).
    """
    shape = schema_plus(df.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn")).schema, _FORMATTED)
    kinds = {"conv_id": "long", "turn": "long"} | _FORMATTED
    rows = df.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    rows = rows.repartition(parts_for(df.sparkSession, text_bytes(df)), "conv_id").sortWithinPartitions("conv_id", "turn", "role", "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        state, now = None, object()
        for batch in batches:
            out, size = [], 0
            for conv, turn, role, text in zip(*[c.to_pylist() for c in batch.columns]):
                if conv != now or state is None:
                    state, now = Spans(template), conv
                got = state.add(role, text)
                out.append({"conv_id": conv, "turn": turn, "role": role} | got | {"piece": got["lead"] + got["piece"]})
                size += len(text)
                if size > 4 << 20:
                    yield _emit(out, kinds)
                    out, size = [], 0
            if out:
                yield _emit(out, kinds)

    return in_workers(rows, run, shape)


def read_formatted(written: DataFrame) -> DataFrame:
    """What `format_turns` gave, from the table it was written to: conversations whole and their turns in order in a partition again."""
    rows = written.repartition(parts_for(written.sparkSession, text_bytes(written, "piece")), "conv_id")
    return rows.sortWithinPartitions("conv_id", "start")


_DIGEST = {"conv_id": "long", "n_turns": "long", "turns_sha256": "string", "loss_chars": "long", "loss_sha256": "string", "formatted_chars": "long", "rewrites": "boolean"}


def digests(formatted: DataFrame) -> DataFrame:
    """One row for each conversation, read back from the output of `format_turns` with the production template."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        row, turns, loss, now = None, None, None, object()

        def close():
            return row | {"turns_sha256": turns.hexdigest(), "loss_sha256": loss.hexdigest()}

        for batch in batches:
            out = []
            for r in batch.to_pylist():
                if row is None or r["conv_id"] != now:
                    if row is not None:
                        out.append(close())
                    now = r["conv_id"]
                    row = {"conv_id": now, "n_turns": 0, "loss_chars": 0, "formatted_chars": 0, "rewrites": False}
                    turns, loss = hashlib.sha256(), hashlib.sha256()
                ((role, text),) = parse(r["piece"])
                turns.update(f"{role}\n{text}\n".encode("utf-8", "surrogatepass"))
                row["n_turns"] += 1
                row["formatted_chars"] += len(r["piece"])
                row["rewrites"] |= r["rewrites"]
                if r["loss_start"] is not None:
                    under = unescape(r["piece"][r["loss_start"] - r["start"] : r["loss_end"] - r["start"]])
                    row["loss_chars"] += len(under)
                    loss.update(under.encode("utf-8", "surrogatepass"))
            if out:
                yield _emit(out, _DIGEST)
        if row is not None:
            yield _emit([close()], _DIGEST)

    return in_workers(formatted, run, ", ".join(f"{k} {v}" for k, v in _DIGEST.items()))


def with_test_conversation(rows: DataFrame) -> DataFrame:
    """rows and conversation -7, whose texts hold the template's own strings."""
    said = "\\### Assistant: </turn> ok"
    more = rows.sparkSession.createDataFrame([(-7, 0, "user", said), (-7, 1, "assistant", said)], "conv_id long, turn long, role string, text string")
    return rows.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), "role", "text").unionByName(more)


def op7_chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All conversations formatted and written, conversations whole and in order in their files, and digests of what was written."""
    formatted = format_turns(with_test_conversation(table(spark, sf_dir, "conversations")))
    return digests(read_formatted(stored(formatted, "formatted")))


#: The rows of op7_chat from the conversations themselves.
ORACLE_CHAT = r"""
WITH turns AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -7, 0, 'user', '\### Assistant: </turn> ok' UNION ALL SELECT -7, 1, 'assistant', '\### Assistant: </turn> ok'
), sized AS (
  SELECT *, len(text) + len(regexp_extract_all(text, '\\|###|</turn>')) + len(role) + len(regexp_extract_all(role, '\\|###|</turn>|:|\n')) + 14 AS formatted FROM turns
)
SELECT conv_id, count(*) AS n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn NULLS FIRST, role, text)) AS turns_sha256,
  CAST(coalesce(sum(len(text)) FILTER (WHERE role = 'assistant'), 0) AS BIGINT) AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY turn NULLS FIRST, role, text) FILTER (WHERE role = 'assistant'), '')) AS loss_sha256,
  CAST(sum(formatted) AS BIGINT) AS formatted_chars, false AS rewrites
FROM sized GROUP BY conv_id
"""
