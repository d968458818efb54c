"""Chat formatting with offset-aligned loss masks.

A conversation is rendered whole: each turn is ``<s>`` role ``[INST]`` text ``</s>``. Control strings inside roles and texts are broken
by a backslash after their first character, backslashes are doubled; both are undone exactly by ``unescape``. The rendered string is
encoded once, with offsets, by a tokenizer to which the control strings are added as special tokens, so no token spans a border. A token
is under the loss if it overlaps the text of a turn of the assistant: the turns' spans are sorted and searched by bisection.

A conversation is one row of the output, so it is what a task holds; conversations are dealt out by their id.

Defined results: null texts and roles are empty; rows of one turn number stand in order of role and text and repeated rows are turns of
their own; rows without a conversation id form one conversation without an id; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import tidy

#: Strings with a meaning in the template or in ones like it.
CONTROLS = ("<s>", "</s>", "[INST]", "[/INST]", "<<SYS>>", "<</SYS>>")
OPEN, BODY, CLOSE = "<s>", "[INST]", "</s>"
_ESCAPED = re.compile(r"\\(\\?)")


def escape(text: str) -> str:
    text = text.replace("\\", "\\\\")
    for c in CONTROLS:
        text = text.replace(c, f"{c[0]}\\{c[1:]}")
    return text


def unescape(text: str) -> str:
    return _ESCAPED.sub(r"\1", text)


def render(turns: list[tuple[str, str]]) -> tuple[str, list[tuple[int, int]]]:
    """The formatted conversation and the span of each turn's text in it."""
    parts, spans, at = [], [], 0
    for role, text in turns:
        head, body = f"{OPEN}{escape(role)}{BODY}", escape(text)
        spans.append((at + len(head), at + len(head) + len(body)))
        parts += [head, body, CLOSE]
        at = spans[-1][1] + len(CLOSE)
    return "".join(parts), spans


def parse(formatted: str) -> list[tuple[str, str]]:
    """The turns of a formatted conversation."""
    out = []
    for turn in formatted.split(CLOSE)[:-1]:
        role, _, text = turn.removeprefix(OPEN).partition(BODY)
        out.append((unescape(role), unescape(text)))
    return out


def loss_mask(spans: list[tuple[int, int]], starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Which tokens overlap one of the sorted, disjoint spans."""
    if not spans:
        return np.zeros(len(starts), bool)
    low, high = np.array(spans).T
    k = np.searchsorted(high, starts, side="right")  # the first span that ends after the token's start
    near = np.minimum(k, len(spans) - 1)
    return (k < len(spans)) & (low[near] < ends) & (ends > starts)


@cache
def _tokenizer(path: str):
    import os

    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    from tokenizers import AddedToken, Tokenizer, processors

    t = Tokenizer.from_file(path)
    t.add_special_tokens([AddedToken(c, normalized=False, special=True) for c in CONTROLS])
    t.post_processor = processors.ByteLevel(trim_offsets=False)
    return t


SCHEMA = "conv_id long, n_turns long, formatted string, ids array<int>, starts array<int>, ends array<int>, loss array<boolean>"


def format_chats(rows: DataFrame, tokenizer: str, loss_role: str = "assistant") -> DataFrame:
    """One row for each conversation: formatted text, token ids with offsets (code points), and whether a token is under the loss."""
    empty = lambda c: F.coalesce(F.col(c), F.lit(""))
    turn = F.struct("turn", empty("role").alias("role"), empty("text").alias("text"))
    whole = rows.groupBy(F.col("conv_id").cast("long").alias("conv_id")).agg(F.array_sort(F.collect_list(turn)).alias("turns"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = _tokenizer(tokenizer)
        for batch in batches:
            for conv, turns in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                pairs = [(x["role"], x["text"]) for x in turns]
                formatted, spans = render(pairs)
                code = t.encode(formatted, add_special_tokens=False)
                starts, ends = np.array(code.offsets, dtype=np.int32).reshape(-1, 2).T
                own = [s for s, (role, _) in zip(spans, pairs, strict=True) if role == loss_role]
                lists = [(code.ids, pa.int32()), (starts, pa.int32()), (ends, pa.int32()), (loss_mask(own, starts, ends), pa.bool_())]
                yield pa.RecordBatch.from_arrays(
                    [pa.array([conv], pa.int64()), pa.array([len(pairs)], pa.int64()), pa.array([formatted])] + [pa.array([x], pa.list_(k)) for x, k in lists],
                    names=["conv_id", "n_turns", "formatted", "ids", "starts", "ends", "loss"],
                )

    return whole.mapInArrow(tidy(run), SCHEMA)


def loss_text(formatted: str, starts: list[int], ends: list[int], loss: list[bool]) -> str:
    """What the mask covers, unescaped: neighbouring tokens under the loss are one piece."""
    out, low, high = [], None, None
    for a, b, on in zip(starts, ends, loss, strict=True):
        if on and low is None:
            low, high = a, b
        elif on:
            high = max(high, b)
        elif low is not None:
            out.append(unescape(formatted[low:high]))
            low = None
    if low is not None:
        out.append(unescape(formatted[low:high]))
    return "".join(out)


def digest(chats: DataFrame) -> DataFrame:
    """Counts and digests, read back from formatted conversations."""
    import hashlib

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            cols: list[list] = [[], [], [], [], [], []]
            for conv, formatted, starts, ends, loss in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                turns, loss_of = parse(formatted), loss_text(formatted, starts, ends, loss)
                sha = lambda s: hashlib.sha256(s.encode()).hexdigest()
                row = (conv, len(turns), sha("".join(f"{r}\n{x}\n" for r, x in turns)), len(loss_of), sha(loss_of), len(formatted))
                for c, x in zip(cols, row, strict=True):
                    c.append(x)
            kinds = [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64()]
            yield pa.RecordBatch.from_arrays(
                [pa.array(c, k) for c, k in zip(cols, kinds, strict=True)],
                names=["conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars"],
            )

    schema = "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long"
    return chats.select("conv_id", "formatted", "starts", "ends", "loss").mapInArrow(tidy(run), schema)
