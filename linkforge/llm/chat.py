"""Chat formatting: one training text a conversation, checked by a grammar round trip.

The template: each turn is a header, a space, the text, a space and the end mark `</turn>`, then \\n.
A header is `### User:`, `### Assistant:`, `### System:` or `### Tool:`; any other role is written as
`### Role "..":` with the role as a JSON string (null is the empty role). A backslash before a control string
(`</turn>`, `### User:` and so on, `### Role`) makes it ordinary text; a text in which backslashes stand before
a control string gets one more there, and the parser takes one away. Texts without control strings stay as they are.

Each conversation is rendered plainly first and reparsed by the deterministic grammar; while the recovered
turns differ from the source, the conflicting turns are escaped one level more. The loss mask is the list of
(begin, end) code-point spans of assistant texts in the rendered text.

Rows are shuffled by conversation and sorted by turn, and streamed, so a task holds one conversation at a time.

Defined results: null text is empty, null role is the empty role, a null turn comes first, rows of one turn are
ordered by role and text, equal rows are turns of their own, rows of null conv_id are one conversation. An empty
table gives an empty result. Other columns are not read.
"""

from __future__ import annotations

import hashlib
import json
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Fixed values of the template.
HEADERS = {"user": "### User:", "assistant": "### Assistant:", "system": "### System:", "tool": "### Tool:"}
END = "</turn>"
_CONTROL = r"</turn>|### (?:User|Assistant|System|Tool):|### Role "
_ESCAPABLE = re.compile(rf"(\\*)({_CONTROL})")
_ESCAPED = re.compile(rf"\\(\\*(?:{_CONTROL}))")
_HEADER = re.compile(r'### (?:(User|Assistant|System|Tool)|Role ("(?:[^"\\]|\\.)*")): ')
#: The end of a turn; inside a text a backslash parts the space from the mark.
_CLOSE = re.compile(r" </turn>\n")


def header(role: str) -> str:
    return HEADERS.get(role) or f"### Role {json.dumps(role)}:"


def escape(text: str) -> str:
    return _ESCAPABLE.sub(lambda m: "\\" + m[0], text)


def unescape(text: str) -> str:
    return _ESCAPED.sub(lambda m: m[1], text)


def render(turns: list[tuple[str, str]], levels: list[int]) -> str:
    out = []
    for (role, text), n in zip(turns, levels, strict=True):
        for _ in range(n):
            text = escape(text)
        out.append(f"{header(role)} {text} {END}\n")
    return "".join(out)


def parse(formatted: str) -> tuple[list[tuple[str, str]], list[tuple[int, int]]] | None:
    """(turns, spans of the texts as they stand), or None if it isn't of the grammar."""
    turns, spans, at = [], [], 0
    while at < len(formatted):
        head = _HEADER.match(formatted, at)
        close = head and _CLOSE.search(formatted, head.end())
        if not close:
            return None
        raw = formatted[head.end() : close.start()]
        role = head[1].lower() if head[1] else json.loads(head[2])
        bare = [m for m in _ESCAPABLE.finditer(raw) if not m[1]]
        if bare:
            return None  # a control string inside a text has to be escaped
        turns.append((role, unescape(raw)))
        spans.append((head.end(), close.start()))
        at = close.end()
    return turns, spans


def format_turns(turns: list[tuple[str, str]]) -> tuple[str, list[tuple[str, str]], list[tuple[int, int]]]:
    """(text, the turns read back from it, loss spans): rendered, reparsed, and escaped until the turns are the source's."""
    levels = [0] * len(turns)
    while True:
        text = render(turns, levels)
        read = parse(text)
        if read and read[0] == turns:
            return text, read[0], [s for s, (role, _) in zip(read[1], turns, strict=True) if role == "assistant"]
        before = list(levels)
        for k, turn in enumerate(turns):
            alone = parse(render([turn], [levels[k]]))
            if not alone or alone[0] != [turn]:
                levels[k] += 1
        if levels == before:
            raise ValueError("turns that read back one by one must read back together")


def _conversations(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int | None, list[tuple[str, str]]]]:
    conv, turns, any_ = None, [], False
    for batch in batches:
        for c, role, text in zip(*(batch.column(k).to_pylist() for k in (0, 2, 3)), strict=True):
            if not any_ or c != conv:
                if any_:
                    yield conv, turns
                conv, turns, any_ = c, [], True
            turns.append((role or "", text or ""))
    if any_:
        yield conv, turns


def _format(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    ids, texts, masks, held = [], [], [], 0

    def out() -> pa.RecordBatch:
        return pa.record_batch([pa.array(ids, pa.int64()), pa.array(texts, pa.string()), pa.array(masks, pa.list_(pa.struct([("begin", pa.int32()), ("end", pa.int32())])))], names=["conv_id", "formatted", "loss_spans"])

    for conv, turns in _conversations(batches):
        text, _, spans = format_turns(turns)
        ids.append(conv)
        texts.append(text)
        masks.append([{"begin": a, "end": b} for a, b in spans])
        held += len(text)
        if held > 1 << 22:
            yield out()
            ids, texts, masks, held = [], [], [], 0
    yield out()


def format_conversations(rows: DataFrame) -> DataFrame:
    """(conv_id, formatted, loss_spans) of every conversation of (conv_id, turn, role, text) rows."""
    picked = rows.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), F.col("role").cast("string").alias("role"), F.col("text").cast("string").alias("text"))
    ordered = picked.repartition("conv_id").sortWithinPartitions("conv_id", "turn", "role", "text")
    return ordered.mapInArrow(_format, "conv_id long, formatted string, loss_spans array<struct<begin:int,end:int>>")


def _read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        out = []
        for conv, text, spans in zip(*(batch.column(k).to_pylist() for k in range(3)), strict=True):
            turns, _ = parse(text)
            all_, loss, n = hashlib.sha256(), hashlib.sha256(), 0
            for role, t in turns:
                all_.update(f"{role}\n{t}\n".encode())
            for s in spans:
                t = unescape(text[s["begin"] : s["end"]])
                loss.update(t.encode())
                n += len(t)
            out.append((conv, len(turns), all_.hexdigest(), n, loss.hexdigest(), len(text)))
        types = [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64()]
        yield pa.record_batch([pa.array([r[k] for r in out], t) for k, t in enumerate(types)], names=["conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars"])


def read_back(formatted: DataFrame) -> DataFrame:
    """(conv_id, n_turns, turns_sha256, loss_chars, loss_sha256, formatted_chars), all by parsing the formatted text."""
    return formatted.select("conv_id", "formatted", "loss_spans").mapInArrow(_read, "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long")
