"""Chat formatting with a grammar round trip.

conversation = turn*;  turn = START role SEP text STOP.  Role and text are
escaped so that no control string of this or a common foreign template is left in them;
a deterministic parser reads each rendered turn back, and escaping goes on
until what it recovers equals the source.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

START, SEP, STOP = "<|start|>", "<|sep|>", "<|stop|>"
# Control strings of common chat templates, which texts may hold.
CONTROL = re.compile(r"<\|[^|>]*\|>|</?s>|\[/?INST\]|<</?SYS>>|<(?:start|end)_of_turn>|<(?:bos|eos|pad|unk)>")
_UNESCAPE = re.compile(r"\\(.)", re.DOTALL)


def escape(text: str, rounds: int) -> str:
    """Double every backslash, then break each control string by a backslash after its first sign, ``rounds`` times."""
    text = text.replace("\\", "\\\\")
    for _ in range(rounds):
        text = CONTROL.sub(lambda m: f"{m[0][0]}\\{m[0][1:]}", text)
    return text


def unescape(text: str) -> str:
    return _UNESCAPE.sub(r"\1", text)


def parse(formatted: str) -> list[tuple[str, str, int, int]]:
    """Turns (role, text, start, end) of a rendered text; start and end bound the escaped text in it."""
    turns, at = [], 0
    while at < len(formatted):
        if not formatted.startswith(START, at):
            raise ValueError(f"no turn at {at}")
        sep = formatted.index(SEP, at)
        stop = formatted.index(STOP, sep)
        turns.append((unescape(formatted[at + len(START) : sep]), unescape(formatted[sep + len(SEP) : stop]), sep + len(SEP), stop))
        at = stop + len(STOP)
    return turns


def render(role: str, text: str) -> tuple[str, int, int]:
    """One turn and the bounds of its text in it."""
    for rounds in range(1, len(text) + len(role) + 3):
        who, what = escape(role, rounds), escape(text, rounds)
        if CONTROL.search(who) or CONTROL.search(what):
            continue
        formatted = f"{START}{who}{SEP}{what}{STOP}"
        start = len(START) + len(who) + len(SEP)
        if parse(formatted) == [(role, text, start, start + len(what))]:
            return formatted, start, start + len(what)
    raise AssertionError("escaping does not settle")


def format_turns(conversations: DataFrame, loss_roles: tuple[str, ...] = ("assistant",)) -> DataFrame:
    """A row per row of ``conversations(conv_id, turn, role, text)``: conv_id, turn, formatted, mask_start, mask_end.

    A conversation's text is its turns' ``formatted`` joined in order of turn (then of the text, for ties).  The mask
    is empty outside ``loss_roles``.  Null role and text are empty; null ids are one conversation; no shuffle.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = [render(r or "", t or "") for r, t in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True)]
            on = [r in loss_roles for r in batch.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), batch.column(1), pa.array([x[0] for x in out], pa.string()), pa.array([x[1] if m else 0 for x, m in zip(out, on, strict=True)], pa.int64()), pa.array([x[2] if m else 0 for x, m in zip(out, on, strict=True)], pa.int64())],
                ["conv_id", "turn", "formatted", "mask_start", "mask_end"],
            )

    rows = conversations.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), F.col("role").cast("string").alias("role"), F.col("text").cast("string").alias("text"))
    return rows.mapInArrow(run, "conv_id long, turn long, formatted string, mask_start long, mask_end long")


def read_back(turns: DataFrame) -> DataFrame:
    """Parse the output of :func:`format_turns` again: a row of digests per conversation.

    Turns are sorted inside each task and hashed one after another, so a conversation of any length takes a batch's memory.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, begun = None, False
        said, lost = hashlib.sha256(), hashlib.sha256()
        n = loss = chars = 0

        def row() -> tuple:
            return key, n, said.hexdigest(), loss, lost.hexdigest(), chars

        for batch in batches:
            done = []
            for conv, formatted, a, b in zip(*(batch.column(i).to_pylist() for i in (0, 2, 3, 4)), strict=True):
                if not begun or conv != key:
                    if begun:
                        done.append(row())
                    key, begun, said, lost, n, loss, chars = conv, True, hashlib.sha256(), hashlib.sha256(), 0, 0, 0
                for role, text, _, _ in parse(formatted):
                    said.update(f"{role}\n{text}\n".encode(errors="surrogatepass"))
                    n += 1
                masked = unescape(formatted[a:b])
                lost.update(masked.encode(errors="surrogatepass"))
                loss, chars = loss + len(masked), chars + len(formatted)
            yield _digests(done)
        if begun:
            yield _digests([row()])

    ordered = turns.repartition("conv_id").sortWithinPartitions("conv_id", "turn", "formatted")
    return ordered.mapInArrow(run, "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long")


def _digests(rows: list[tuple]) -> pa.RecordBatch:
    types = [("conv_id", pa.int64()), ("n_turns", pa.int64()), ("turns_sha256", pa.string()), ("loss_chars", pa.int64()), ("loss_sha256", pa.string()), ("formatted_chars", pa.int64())]
    columns = list(zip(*rows, strict=True)) or [[] for _ in types]
    return pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, (_, t) in zip(columns, types, strict=True)], [n for n, _ in types])
