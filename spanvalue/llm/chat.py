"""Chat formatting in budgeted windows.

Turns of a conversation are written through a template, escaped so that control strings
inside texts stay text. Prefix sums of turn tokens choose spans of whole turns within a
budget; every later window repeats the system turn and a limited history before its new
turns. Only assistant texts that are new in a window are under its loss mask, so each
counts once.

Conversations are hash-partitioned and sorted, and stream through the formatter: it holds
the turns of one window, whatever a conversation's length. A turn above the budget gets a
window of its own, whole. Null roles and texts are empty, null conversations form one
conversation, null turns come first, ties are ordered by role and text, repeated rows are
repeated turns, extra columns are ignored, an empty table gives no windows.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# The template's marks. A turn is OPEN role SEP text CLOSE.
OPEN, SEP, CLOSE = "### ", ":\n", "</turn>\n"
_ESCAPE = re.compile(r"\\|###|</turn>")
_UNESCAPE = re.compile(r"\\(\\|###|</turn>)")
_ROLE = re.compile(r"[\\:#<\n]")
_TURN = re.compile(r"### ((?:\\[\s\S]|[^\\:])*):\n((?:\\(?:\\|###|</turn>)|(?!</turn>)[^\\])*)</turn>\n")

WINDOW_SCHEMA = "conv_id long, window long, n_system long, n_history long, n_turns long, n_tokens long, formatted string, loss array<struct<start:long,end:long>>"
_WINDOW = pa.schema([
    *[(n, pa.int64()) for n in ("conv_id", "window", "n_system", "n_history", "n_turns", "n_tokens")],
    ("formatted", pa.string()), ("loss", pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))),
])


def escape(text: str) -> str:
    return _ESCAPE.sub(lambda m: "\\" + m[0], text)


def unescape(text: str) -> str:
    return _UNESCAPE.sub(lambda m: m[1], text)


def render(role: str, text: str) -> tuple[str, int, int]:
    """The turn as formatted, and where its text starts and ends in it."""
    head = OPEN + _ROLE.sub(lambda m: "\\" + m[0], role) + SEP
    body = escape(text)
    return head + body + CLOSE, len(head), len(head) + len(body)


def parse(formatted: str) -> list[tuple[str, str]]:
    """Roles and texts back from formatted turns; raises if anything is left over."""
    turns, at = [], 0
    while at < len(formatted):
        m = _TURN.match(formatted, at)
        if m is None:
            raise ValueError("not a formatted conversation")
        turns.append((re.sub(r"\\([\s\S])", r"\1", m[1]), unescape(m[2])))
        at = m.end()
    return turns


def n_tokens(text: str) -> int:
    """Default cost of a text: its words, plus two for the marks."""
    return len(text.split()) + 2


class _Windows:
    """Cuts one conversation into windows as its turns arrive."""

    def __init__(self, conv: int | None, budget: int, history: int):
        self.conv, self.budget, self.history = conv, budget, history
        self.system: list[tuple[str, str, int]] = []
        self.kept: list[tuple[str, str, int]] = []
        self.new: list[tuple[str, str, int]] = []
        self.number, self.used, self.begun = 0, 0, False

    def add(self, role: str, text: str) -> Iterator[tuple]:
        turn = (role, text, n_tokens(text))
        if not self.begun and role == "system":
            self.system, self.used = [turn], turn[2]
            self.begun = True
            return
        self.begun = True
        if self.new and self.used + turn[2] > self.budget:
            yield self.flush()
        while self.kept and not self.new and self.used + turn[2] > self.budget:
            self.used -= self.kept.pop(0)[2]  # history yields to what is new
        self.new.append(turn)
        self.used += turn[2]

    def flush(self) -> tuple:
        text, loss = [], []
        at = 0
        repeated = len(self.kept) + (len(self.system) if self.number else 0)
        turns = [*self.system, *self.kept, *self.new]
        for i, (role, body, _) in enumerate(turns):
            made, start, end = render(role, body)
            if role == "assistant" and i >= repeated:
                loss.append({"start": at + start, "end": at + end})
            text.append(made)
            at += len(made)
        row = (self.conv, self.number, len(self.system), len(self.kept), len(turns), self.used, "".join(text), loss)
        kept, room = [], self.history
        for turn in reversed(self.new):
            if turn[2] > room:
                break
            kept.insert(0, turn)
            room -= turn[2]
        self.kept, self.new = kept, []
        self.number += 1
        self.used = sum(t[2] for t in [*self.system, *kept])
        return row

    def close(self) -> Iterator[tuple]:
        if self.new or (self.system and not self.number):
            yield self.flush()


def windows(conversations: DataFrame, budget: int = 512, history: int = 128) -> DataFrame:
    """Formatted windows of all conversations, sorted by conversation and window within partitions."""
    rows = conversations.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    ordered = rows.repartition("conv_id").sortWithinPartitions("conv_id", "turn", "role", "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now: _Windows | None = None
        out: list[tuple] = []

        def batch() -> pa.RecordBatch:
            made = pa.RecordBatch.from_arrays([pa.array(v, f.type) for v, f in zip(zip(*out, strict=True), _WINDOW, strict=True)], schema=_WINDOW)
            out.clear()
            return made

        for b in batches:
            for conv, role, text in zip(b.column(0).to_pylist(), b.column(2).to_pylist(), b.column(3).to_pylist(), strict=True):
                if now is None or now.conv != conv:
                    if now is not None:
                        out += now.close()
                    now = _Windows(conv, budget, history)
                out += now.add(role, text)
                if len(out) >= 256:
                    yield batch()
        if now is not None:
            out += now.close()
        if out:
            yield batch()

    return ordered.mapInArrow(run, WINDOW_SCHEMA)


def digests(formatted: DataFrame) -> DataFrame:
    """Per conversation, read back from its windows: conv_id, n_turns, turns_sha256, loss_chars, loss_sha256, formatted_chars, n_windows.

    ``formatted`` must come from ``windows``: the windows of a conversation follow each other in one partition.
    """
    names = ("conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars", "n_windows")
    kinds = (pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64(), pa.int64())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        state: list = []
        out: list[tuple] = []

        def close() -> None:
            if state:
                conv, n, turns, chars, loss, total, count = state
                out.append((conv, n, turns.hexdigest(), chars, loss.hexdigest(), total, count))

        def batch() -> pa.RecordBatch:
            made = pa.RecordBatch.from_arrays([pa.array(v, k) for v, k in zip(zip(*out, strict=True), kinds, strict=True)], names=list(names))
            out.clear()
            return made

        for b in batches:
            for w in b.to_pylist():
                if not state or w["window"] == 0:
                    close()
                    state = [w["conv_id"], 0, hashlib.sha256(), 0, hashlib.sha256(), 0, 0]
                skip = w["n_history"] + (w["n_system"] if w["window"] else 0)
                for role, text in parse(w["formatted"])[skip:]:
                    state[1] += 1
                    state[2].update(f"{role}\n{text}\n".encode())
                for span in w["loss"]:
                    text = unescape(w["formatted"][span["start"] : span["end"]])
                    state[3] += len(text)
                    state[4].update(text.encode())
                state[5] += len(w["formatted"])
                state[6] += 1
            if len(out) >= 1000:
                yield batch()
        close()
        if out:
            yield batch()

    return formatted.mapInArrow(run, "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long, n_windows long")


def with_probe(conversations: DataFrame) -> DataFrame:
    """Adds conversation -7, whose texts look like the template's own marks."""
    text = "\\### Assistant: </turn> ok"
    probe = conversations.sparkSession.createDataFrame([(-7, 0, "user", text), (-7, 1, "assistant", text)], "conv_id long, turn long, role string, text string")
    return conversations.select("conv_id", "turn", "role", "text").unionByName(probe)
