"""Chat formatting with offset-aligned loss masks.

A conversation is rendered whole, encoded once with character offsets, and the sorted
spans of its assistant texts are intersected with the sorted token spans by binary
search. Turn markers are special tokens, so no token crosses the edge of a text.

Template: ``<|turn|>role<|text|>text<|end|>`` and a line break for each turn. Control strings of this and
of other common templates cannot occur in a rendered role or text: a backslash is put
behind their first character (and doubled where a text has one itself), which
:func:`unescape` takes back.

Defined cases: null role and null text are empty strings; turns with equal numbers are ordered by role and text, null turns come
first; a null conv_id is a conversation of its own; empty tables give no rows; extra
columns are ignored. Rows stream through one conversation at a time; a task holds the
longest conversation, never all of a partition.
"""

from __future__ import annotations

import os
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hopreach.llm.common import in_arrow

TURN, TEXT, END = "<|turn|>", "<|text|>", "<|end|>"
LOSS_ROLE = "assistant"

#: First characters of control strings: <| openers, sentence marks, instruction and system brackets.
_CONTROL = regex.compile(r"\\|<(?=\||/?s>|</?SYS>>)|\[(?=/?INST\])")
_ESCAPED = regex.compile(r"\\(.)", regex.DOTALL)

SCHEMA = "conv_id long, formatted string, input_ids array<int>, token_starts array<int>, token_ends array<int>, loss_mask array<boolean>"


def escape(text: str) -> str:
    return _CONTROL.sub(lambda m: m[0] + "\\", text)


def unescape(text: str) -> str:
    return _ESCAPED.sub(r"\1", text)


def render(turns: list[tuple[str, str]]) -> tuple[str, list[tuple[int, int]]]:
    """The formatted conversation, and the spans of its loss texts in order."""
    parts, spans, at = [], [], 0
    for role, text in turns:
        head, body = f"{TURN}{escape(role)}{TEXT}", escape(text)
        if role == LOSS_ROLE:
            spans.append((at + len(head), at + len(head) + len(body)))
        parts += [head, body, END, "\n"]
        at += len(head) + len(body) + len(END) + 1
    return "".join(parts), spans


def parse(formatted: str) -> list[tuple[str, str]]:
    """The turns a formatted conversation was rendered from."""
    out = []
    for part in formatted.split(TURN)[1:]:
        role, _, rest = part.partition(TEXT)
        out.append((unescape(role), unescape(rest[: -len(END) - 1])))
    return out


@lru_cache(maxsize=2)
def _tokenizer(path: str):
    os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
    from tokenizers import AddedToken, Tokenizer

    tok = Tokenizer.from_file(path)
    tok.add_special_tokens([AddedToken(x, special=True, normalized=False) for x in (TURN, TEXT, END)])
    return tok


def vocabulary_file(name: str = "byte_bpe_50k.json") -> str:
    from hopreach import _tokenizer_assets

    return _tokenizer_assets.path(name)


def loss_mask(token_starts: np.ndarray, token_ends: np.ndarray, spans: list[tuple[int, int]]) -> np.ndarray:
    """Which tokens lie in a span: both lists are sorted, so each token needs one binary search."""
    if not spans:
        return np.zeros(len(token_starts), bool)
    begins, stops = np.array(spans).T
    at = np.searchsorted(begins, token_starts, side="right") - 1
    return (at >= 0) & (token_ends <= stops[at]) & (token_starts < stops[at])


def masked_runs(token_starts: list[int], token_ends: list[int], mask: list[bool]) -> list[tuple[int, int]]:
    """Character spans of the runs of tokens under the mask."""
    out: list[tuple[int, int]] = []
    open_ = False
    for a, b, keep in zip(token_starts, token_ends, mask, strict=True):
        if keep and open_:
            out[-1] = (out[-1][0], max(b, out[-1][1]))
        elif keep:
            out.append((a, b))
        open_ = keep
    return out


def format_conversations(conversations: DataFrame, vocabulary: str | None = None) -> DataFrame:
    """One row per conversation, ``SCHEMA``: the rendered text, its token ids and character
    offsets, and the loss mask over the tokens."""
    path = vocabulary or vocabulary_file()
    rows = conversations.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), F.coalesce(F.col("role").cast("string"), F.lit("")).alias("role"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    rows = rows.repartition("conv_id").sortWithinPartitions("conv_id", "turn", "role", "text")

    def grouped(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int | None, list]]:
        key, turns = None, []
        for batch in batches:
            for conv, role, text in zip(*(batch.column(c).to_pylist() for c in ("conv_id", "role", "text")), strict=True):
                if turns and conv != key:
                    yield key, turns
                    turns = []
                key = conv
                turns.append((role, text))
        if turns:
            yield key, turns

    def work(batches):
        tok, held, chars = _tokenizer(path), [], 0
        for key, turns in grouped(batches):
            formatted, spans = render(turns)
            held.append((key, formatted, spans))
            chars += len(formatted)
            if chars > 1 << 20:
                yield encoded(tok, held)
                held, chars = [], 0
        if held:
            yield encoded(tok, held)

    def encoded(tok, held):
        ids, starts, ends, masks = [], [], [], []
        for e, (_, _, spans) in zip(tok.encode_batch([x[1] for x in held], add_special_tokens=False), held, strict=True):
            offsets = np.array(e.offsets, np.int32).reshape(-1, 2)
            ids.append(np.array(e.ids, np.int32))
            starts.append(offsets[:, 0])
            ends.append(offsets[:, 1])
            masks.append(loss_mask(offsets[:, 0], offsets[:, 1], spans))
        ints = pa.list_(pa.int32())
        return pa.RecordBatch.from_arrays([pa.array([x[0] for x in held], pa.int64()), pa.array([x[1] for x in held], pa.string()), pa.array(ids, ints), pa.array(starts, ints), pa.array(ends, ints), pa.array(masks, pa.list_(pa.bool_()))], ["conv_id", "formatted", "input_ids", "token_starts", "token_ends", "loss_mask"])

    return in_arrow(rows, work, SCHEMA)
