"""Chat formatting by columnar byte assembly.

A batch of turns becomes one buffer: the lengths of all segments (mark, role,
line feed, text, mark) are summed into offsets, and marks, roles and texts are
scattered into a single preallocated byte array, which Arrow then takes as the
values of the output column. No turn is handled alone.

Template: each turn is ``<|im_start|>role LF text<|im_end|> LF``. A control
string inside a text or role gets one more backslash after ``<|``, whatever
number it has; reading takes one away. Line feeds and backslashes of roles are
escaped by a backslash.

A conversation is one output value, so its rows meet in one task, ordered by
(turn, role, text); rows are streamed in batches, and only a conversation's own
bytes are ever held together.

Defined results: a null text or role is an empty one; rows with null conv_id
are one conversation; ties in turn are ordered by role and text; a null turn
comes first; repeated rows are repeated turns; other columns are left out; an
empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: The template's fixed strings.
OPEN, CLOSE = "<|im_start|>", "<|im_end|>"
CONTROL = r"<\|(\\*)im_(start|end)\|>"
LOSS_ROLE = "assistant"

_FORMATTED = "conv_id bigint, formatted string, n_turns bigint, loss_starts array<bigint>, loss_ends array<bigint>"


def _escaped(column: pa.Array) -> pa.Array:
    column = pc.fill_null(column, "")
    if pc.any(pc.match_substring(column, "im_")).as_py():
        column = pc.replace_substring_regex(column, CONTROL, r"<|\\\1im_\2|>")
    return column


def _escaped_role(column: pa.Array) -> pa.Array:
    column = pc.replace_substring(pc.fill_null(column, ""), "\\", "\\\\")
    return _escaped(pc.replace_substring(column, "\n", "\\n"))


def _bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and 64-bit offsets of a string column."""
    column = column.cast(pa.large_string())
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    _, offsets, data = column.buffers()
    o = np.frombuffer(offsets, np.int64)[column.offset : column.offset + len(column) + 1]
    return np.frombuffer(data or b"", np.uint8), o


def _scatter(out: np.ndarray, at: np.ndarray, data: np.ndarray, offsets: np.ndarray) -> None:
    """Copy each value of a string column to its place in ``out``."""
    lengths = np.diff(offsets)
    first = offsets[0]
    index = np.arange(offsets[-1] - first) + np.repeat(at - (offsets[:-1] - first), lengths)
    out[index] = data[first : offsets[-1]]


def assemble(conv: np.ndarray, role: pa.Array, text: pa.Array, starts: np.ndarray) -> pa.RecordBatch:
    """Conversations of whole turns; ``starts`` are the rows at which one begins."""
    masked = pc.equal(pc.fill_null(role, ""), LOSS_ROLE).to_numpy(zero_copy_only=False).astype(bool)
    (roles, r), (texts, t) = _bytes(_escaped_role(role)), _bytes(_escaped(text))
    begin = np.frombuffer(OPEN.encode(), np.uint8)
    end = np.frombuffer(f"{CLOSE}\n".encode(), np.uint8)
    role_len, text_len = np.diff(r), np.diff(t)
    lengths = len(begin) + role_len + 1 + text_len + len(end)
    offsets = np.concatenate([[0], np.cumsum(lengths)])
    out = np.empty(offsets[-1], np.uint8)
    at = offsets[:-1]
    out[at[:, None] + np.arange(len(begin))] = begin
    _scatter(out, at + len(begin), roles, r)
    feed = at + len(begin) + role_len
    out[feed] = 10
    _scatter(out, feed + 1, texts, t)
    out[(feed + 1 + text_len)[:, None] + np.arange(len(end))] = end
    # bytes to code points: what isn't a continuation byte starts one
    points = np.concatenate([[0], np.cumsum((out & 0xC0) != 0x80)])
    bounds = np.append(starts, len(lengths))
    origin = np.repeat(points[offsets[starts]], np.diff(bounds))
    mask_at = np.concatenate([[0], np.cumsum(masked)])[bounds].astype(np.int32)
    spans = [pa.ListArray.from_arrays(pa.array(mask_at), pa.array((points[x] - origin)[masked])) for x in (feed + 1, feed + 1 + text_len)]
    if np.diff(offsets[bounds]).max(initial=0) >= 1 << 31:
        raise ValueError("a conversation of 2 GB or more is no string value in Spark; split it before")
    formatted = pa.LargeStringArray.from_buffers(len(starts), pa.py_buffer(offsets[bounds].astype(np.int64)), pa.py_buffer(out))
    return pa.RecordBatch.from_arrays(
        [pa.array(conv), formatted.cast(pa.string()), pa.array(np.diff(bounds)), *spans],
        names=["conv_id", "formatted", "n_turns", "loss_starts", "loss_ends"],
    )


def _format(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Sorted turns in, conversations out; the last conversation of a batch waits for the next."""
    held: list[pa.Table] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        table = pa.Table.from_batches([batch])
        ids = table.column(0)
        last = ids[-1]
        if held and held[-1].column(0)[-1] == last and ids[0] == last:
            held.append(table)
            continue
        keep = pc.index(ids, last).as_py() if last.is_valid else 0
        done = [*held, table.slice(0, keep)]
        held = [table.slice(keep)]
        yield from _whole(pa.concat_tables(done))
    if held:
        yield from _whole(pa.concat_tables(held))


#: Bytes of texts that are assembled at once, about: conversations of more go alone.
AT_ONCE = 64 << 20


def _whole(turns: pa.Table, at_once: int = AT_ONCE) -> Iterator[pa.RecordBatch]:
    if not turns.num_rows:
        return
    turns = turns.cast(pa.schema([("conv_id", pa.int64()), ("role", pa.large_string()), ("text", pa.large_string())])).combine_chunks()
    conv, role, text = (turns.column(k).chunk(0) for k in range(3))
    ids = pc.fill_null(conv, 0).to_numpy(zero_copy_only=False)
    gone = pc.is_null(conv).to_numpy(zero_copy_only=False)
    new = np.flatnonzero((ids[1:] != ids[:-1]) | (gone[1:] != gone[:-1])) + 1
    bounds = np.concatenate([[0], new, [len(ids)]]).astype(np.int64)
    size = sum(pc.fill_null(pc.binary_length(x), 0).to_numpy(zero_copy_only=False).astype(np.int64) for x in (role, text))
    ends = np.concatenate([[0], np.cumsum(size)])[bounds[1:]]
    first = 0
    while first < len(ends):
        before = ends[first - 1] if first else 0
        last = max(first + 1, int(np.searchsorted(ends, before + at_once, "right")))
        low, high = bounds[first], bounds[last]
        yield assemble(conv.take(pa.array(bounds[first:last])), role.slice(low, high - low), text.slice(low, high - low), bounds[first:last] - low)
        first = last


def format_chats(turns: DataFrame) -> DataFrame:
    """conv_id, formatted, n_turns, and the loss mask as code point spans of assistant texts."""
    rows = turns.select(F.col("conv_id").cast("bigint"), "role", "text", "turn").repartition("conv_id")
    rows = rows.sortWithinPartitions(F.col("conv_id").asc_nulls_last(), "turn", "role", "text")
    return rows.drop("turn").mapInArrow(_format, _FORMATTED)


def unescaped(text: str) -> str:
    return re.sub(r"<\|\\(\\*)im_(start|end)\|>", r"<|\1im_\2|>", text)


def parsed(formatted: str) -> list[tuple[str, str]]:
    """The (role, text) turns of a formatted conversation."""
    out = []
    for turn in formatted.split(OPEN)[1:]:
        role, _, text = turn.partition("\n")
        role = re.sub(r"\\(.)", lambda m: "\n" if m[1] == "n" else m[1], unescaped(role))
        out.append((role, unescaped(text.removesuffix(f"{CLOSE}\n"))))
    return out


def _digests(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        rows = []
        for r in batch.to_pylist():
            turns, text = parsed(r["formatted"]), r["formatted"]
            every = hashlib.sha256("".join(f"{a}\n{b}\n" for a, b in turns).encode()).hexdigest()
            loss = "".join(unescaped(text[a:b]) for a, b in zip(r["loss_starts"], r["loss_ends"], strict=True))
            rows.append((r["conv_id"], len(turns), every, len(loss), hashlib.sha256(loss.encode()).hexdigest(), len(text)))
        yield pa.RecordBatch.from_arrays(
            [pa.array(c, k) for c, k in zip(zip(*rows, strict=True), _KINDS, strict=True)] if rows else [pa.array([], k) for k in _KINDS],
            names=["conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars"],
        )


_KINDS = [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64()]


def read_back(formatted: DataFrame) -> DataFrame:
    """Digests of what the formatted conversations and their loss masks say."""
    rows = formatted.select("conv_id", "formatted", "loss_starts", "loss_ends")
    return rows.mapInArrow(
        _digests, "conv_id bigint, n_turns bigint, turns_sha256 string, loss_chars bigint, loss_sha256 string, formatted_chars bigint"
    )
