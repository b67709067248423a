"""Chat formatting with loss masks aligned by offsets.

A conversation is rendered whole, encoded once, and the byte spans of the assistant's turns are intersected
with the token spans by binary search. What is stored of a turn are its tokens and how its bytes lie in them,
so the text under the mask is read from decoded ids, clipped to the turn. Turn marks and quotes that occur
inside texts are escaped with a backslash, so the output can be read back exactly.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bpe import codec

ASSISTANT = "assistant"
#: A conversation longer than this (characters) is written in parts that end between turns. A turn ends in a
#: newline after ">" and the next begins with "<": a pre-token always ends there, so the parts' ids are the whole's.
PART_CHARS = 1_000_000
_CONTROL = re.compile(r'\\|"|<(?=/turn>|turn )')
_ESCAPED = re.compile(r"\\(.)", re.DOTALL)
_TURN = re.compile(r'<turn role="((?:[^"\\]|\\.)*)">\n(.*?)\n</turn>\n', re.DOTALL)
_PART = "conv_id long, part int, formatted string, ids binary, loss array<struct<token_at:int,token_stop:int,skip:int,size:int>>"
_READ = "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long, n_tokens long, n_loss_tokens long"


def _schema(text: str) -> pa.Schema:
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import _parse_datatype_string

    return to_arrow_schema(_parse_datatype_string(text))


def escape(text: str) -> str:
    return _CONTROL.sub(lambda m: "\\" + m[0], text)


def unescape(text: str) -> str:
    return _ESCAPED.sub(r"\1", text)


def render(turns: list[tuple[str, str]]) -> tuple[str, list[tuple[int, int]]]:
    """The formatted text and the byte spans of the assistant's (escaped) texts."""
    out, spans, at = [], [], 0
    for role, text in turns:
        head, body = f'<turn role="{escape(role)}">\n', escape(text)
        begin = at + len(head.encode())
        stop = begin + len(body.encode())
        if role == ASSISTANT:
            spans.append((begin, stop))
        out += [head, body, "\n</turn>\n"]
        at = stop + 9
    return "".join(out), spans


def _formatted(rank_file: str, pattern: str):
    schema = _schema(_PART)

    def part(conv: int | None, number: int, turns: list[tuple[str, str]]) -> tuple:
        c = codec(rank_file, pattern)
        text, spans = render(turns)
        ids = c.encode(text)
        ends = np.cumsum([len(c.bytes_of[i]) for i in ids], dtype=np.int64)
        starts = np.concatenate([[0], ends[:-1]])
        begin, stop = np.array(spans, np.int64).reshape(-1, 2).T
        low, high = np.searchsorted(ends, begin, "right"), np.searchsorted(starts, stop, "left")
        # Tokens [low, high) touch the turn; ``skip`` of their bytes come before it and ``size`` are its own.
        skip = begin - np.append(starts, ends[-1:])[low] if len(ends) else begin
        loss = [dict(zip(("token_at", "token_stop", "skip", "size"), x, strict=True)) for x in zip(low.tolist(), np.maximum(low, high).tolist(), skip.tolist(), (stop - begin).tolist(), strict=True)]
        return conv, number, text, np.array(ids, "<u4").tobytes(), loss

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows, weight = [], 0
        conv, number, turns, size, begun = None, 0, [], 0, False

        def ready() -> pa.RecordBatch:
            cols = list(zip(*rows, strict=True))
            rows.clear()
            return pa.RecordBatch.from_arrays([pa.array(list(x), f.type) for x, f in zip(cols, schema, strict=True)], schema=schema)

        for batch in batches:
            for c, role, text in zip(*(batch.column(n).to_pylist() for n in ("conv_id", "role", "text")), strict=True):
                if begun and (c != conv or size > PART_CHARS):
                    rows.append(part(conv, number, turns))
                    weight += size
                    number, turns, size = (number + 1 if c == conv else 0), [], 0
                    if weight > 4 * PART_CHARS:
                        yield ready()
                        weight = 0
                conv, begun = c, True
                turns.append((role or "", text or ""))
                size += len(text or "")
        if begun:
            rows.append(part(conv, number, turns))
            yield ready()

    return run


def format_conversations(conversations: DataFrame, rank_file: str, pattern: str) -> DataFrame:
    """Rows (conv_id, part, formatted, ids, loss), in order within each partition; one part unless very long.

    Turns follow ``turn``; equal turns are ordered by role, then text; null texts and roles count as empty.
    Rows of a null conv_id make one conversation of their own. Rows stream in order, so memory holds one
    part, whatever a conversation's length. An empty table gives no rows; other columns are ignored.
    """
    rows = conversations.select("conv_id", F.col("turn").alias("turn"), F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    return rows.repartition("conv_id").sortWithinPartitions("conv_id", "turn", "role", "text").mapInArrow(_formatted(rank_file, pattern), _PART)


def read_back(formatted: DataFrame, rank_file: str, pattern: str) -> DataFrame:
    """One row a conversation: turns from the formatted text, what the mask covers from the ids under it.

    Keeps the order of ``format_conversations``; conversations without an assistant's turn have nothing under the mask.
    """
    schema = _schema(_READ)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(rank_file, pattern)
        done: list[tuple] = []
        state: list = []

        def close() -> None:
            conv, n, turns, chars, loss, size, tokens, masked = state
            done.append((conv, n, turns.hexdigest(), chars, loss.hexdigest(), size, tokens, masked))
            state.clear()

        for batch in batches:
            for conv, number, text, ids, spans in zip(*(batch.column(i).to_pylist() for i in range(5)), strict=True):
                if number == 0:
                    if state:
                        close()
                    state[:] = [conv, 0, hashlib.sha256(), 0, hashlib.sha256(), 0, 0, 0]
                for m in _TURN.finditer(text):
                    state[1] += 1
                    state[2].update(f"{unescape(m[1])}\n{unescape(m[2])}\n".encode("utf-8", "surrogatepass"))
                tokens = np.frombuffer(ids, "<u4")
                for x in spans:
                    raw = c.decode(tokens[x["token_at"] : x["token_stop"]].tolist())[x["skip"] : x["skip"] + x["size"]]
                    said = unescape(raw.decode("utf-8", "replace"))
                    state[3] += len(said)
                    state[4].update(said.encode("utf-8", "surrogatepass"))
                    state[7] += x["token_stop"] - x["token_at"]
                state[5] += len(text)
                state[6] += len(tokens)
            if len(done) > 20_000:
                yield pa.RecordBatch.from_arrays([pa.array(list(x), f.type) for x, f in zip(zip(*done, strict=True), schema, strict=True)], schema=schema)
                done.clear()
        if state:
            close()
        if done:
            yield pa.RecordBatch.from_arrays([pa.array(list(x), f.type) for x, f in zip(zip(*done, strict=True), schema, strict=True)], schema=schema)

    return formatted.mapInArrow(run, _READ)
