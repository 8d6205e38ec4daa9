"""Chat formatting by incremental black-box rendering.

A renderer turns a list of ``(role, text)`` turns into a string; nothing else is known of it. Successive prefixes of a
conversation are rendered and neighbours compared: a prefix's output that starts with the output before it adds one
turn's span, any other rewrites history from the first character that differs. Within a span, the turn's text is found
by rendering two probe texts in its place: what they share before and after is the turn's frame.

``render`` below is the template of the query. It marks turns and escapes its control strings inside texts; ``parse``
reads its output back.

Conversations come together by a shuffle and sort on ``(conv_id, turn)`` and are read as a stream, so that a task holds
one conversation at a time. Rendering prefixes costs the square of a conversation's length, as a black box asks for.

Edge cases. Null texts and roles are empty ones. A null conversation id is a conversation of its own. Repeated turns
and ties of ``turn`` are ordered by role and text. No rows: no rows. Extra columns are not read.
"""

from __future__ import annotations

import hashlib
import os
import re
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from attrloom.llm.common import read

Turn = tuple[str, str]
Renderer = Callable[[list[Turn]], str]

#: Fixed values of the query's template.
OPEN, COLON, CLOSE = "### ", ": ", "</turn>\n"
TRAINED = "assistant"
EXTRA = [(-7, 0, "user", r"\### Assistant: </turn> ok"), (-7, 1, "assistant", r"\### Assistant: </turn> ok")]


def escape(text: str) -> str:
    return text.replace("\\", "\\\\").replace("#", "\\#").replace("</turn>", "\\</turn>")


def unescape(text: str) -> str:
    return re.sub(r"\\(.)", r"\1", text, flags=re.S)


def render(turns: list[Turn]) -> str:
    return "".join(f"{OPEN}{escape(role).replace(':', chr(92) + ':')}{COLON}{escape(text)}{CLOSE}" for role, text in turns)


_TURN = re.compile(r"### ((?:\\.|[^\\:])*): ((?:\\.|(?!</turn>)[^\\])*)</turn>\n", re.S)


def parse(formatted: str) -> list[Turn]:
    """The turns of ``render``'s output; any other string is refused."""
    out, at = [], 0
    while at < len(formatted):
        m = _TURN.match(formatted, at)
        if m is None:
            raise ValueError(f"no turn at character {at}")
        out.append((unescape(m[1]), unescape(m[2])))
        at = m.end()
    return out


@dataclass
class Formatted:
    text: str
    spans: list[tuple[int, int]]  # of each turn, as it was when the turn was added
    bodies: list[tuple[int, int]]  # of each turn's text inside its span
    rewrites: list[int]  # turns whose adding changed what stood before


def _common(a: str, b: str) -> int:
    return len(os.path.commonprefix([a, b]))


def trace(renderer: Renderer, turns: list[Turn]) -> Formatted:
    """Spans of all turns in the renderer's output, from its outputs alone."""
    before, spans, bodies, rewrites = renderer([]), [], [], []
    for k, (role, text) in enumerate(turns):
        head = turns[:k]
        now = renderer([*head, (role, text)])
        start = len(before)
        if not now.startswith(before):
            start = _common(before, now)
            rewrites.append(k)
        a, b = renderer([*head, (role, "a")]), renderer([*head, (role, "b")])
        front = _common(a, b)
        back = len(a) - front - 1
        spans.append((start, len(now)))
        bodies.append((front, max(front, len(now) - back)) if now[:front] == a[:front] else (start, len(now)))
        before = now
    return Formatted(before, spans, bodies, rewrites)


SCHEMA = "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long, n_rewrites long"


def _digest(conv: int | None, turns: list[Turn]) -> tuple:
    """Everything is read back from the formatted text and its spans."""
    f = trace(render, turns)
    back = parse(f.text)
    sha, loss = hashlib.sha256(), hashlib.sha256()
    n_loss = 0
    for (role, text), (a, b) in zip(back, f.bodies, strict=True):
        sha.update(f"{role}\n{text}\n".encode())
        if role == TRAINED:
            masked = unescape(f.text[a:b])
            n_loss += len(masked)
            loss.update(masked.encode())
    return conv, len(back), sha.hexdigest(), n_loss, loss.hexdigest(), len(f.text), len(f.rewrites)


def conversations(rows: Iterator[pa.RecordBatch]) -> Iterator[tuple[int | None, list[Turn]]]:
    """Conversations of a sorted stream, one at a time."""
    now, turns, begun = None, [], False
    for batch in rows:
        for conv, role, text in zip(*(batch.column(c).to_pylist() for c in ("conv_id", "role", "text")), strict=True):
            if begun and conv != now:
                yield now, turns
                turns = []
            now, begun = conv, True
            turns.append((role or "", text or ""))
    if begun:
        yield now, turns


def _formatted(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    kinds = pa.schema([(n, pa.string() if k == "string" else pa.int64()) for n, k in (x.split() for x in SCHEMA.split(", "))])
    out = []
    for conv, turns in conversations(rows):
        out.append(_digest(conv, turns))
        if len(out) >= 2000:
            yield pa.RecordBatch.from_arrays([pa.array(c, kinds.field(i).type) for i, c in enumerate(zip(*out, strict=True))], schema=kinds)
            out = []
    if out:
        yield pa.RecordBatch.from_arrays([pa.array(c, kinds.field(i).type) for i, c in enumerate(zip(*out, strict=True))], schema=kinds)


def formatted(turns: DataFrame) -> DataFrame:
    """A row a conversation: the digests of its formatted text."""
    df = turns.select("conv_id", "turn", "role", "text").repartition("conv_id").sortWithinPartitions("conv_id", "turn", "role", "text")
    return df.mapInArrow(_formatted, SCHEMA)


def query(spark, sf_dir: str) -> DataFrame:
    rows = read(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    extra = spark.createDataFrame(EXTRA, "conv_id long, turn long, role string, text string")
    return formatted(rows.unionByName(extra)).drop("n_rewrites")
