"""Chat formatting in budgeted windows.

A conversation becomes windows of at most ``BUDGET`` tokens that begin and end at
turns; a turn's tokens are those of all that is written for it, marks and role
included. Running token totals choose the spans: after the leading system turn, which
every window repeats, come as many of the latest earlier turns as fit ``HISTORY``
tokens, then new turns up to the budget. Only new assistant turns lie under the loss
mask, so each is a target once. A turn that is larger than the budget keeps a window
to itself, whole.

Turns are written ``<s>role\\ntext</s>``. Control strings inside roles and texts get a
backslash behind their first character, and those that already have backslashes there
one more, so reading back is exact.

Conversations stream through sorted partitions: a task holds one window and one
history, however long a conversation is. Ties in ``turn`` are ordered by role and
text; null turns come first; a null role or text is empty; a null conversation id is
a conversation; repeated rows are turns of their own; an empty table gives no
windows; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import re
from collections import deque
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bpe import codec, vocabulary_path
from .words import chunks

BUDGET, HISTORY = 2048, 512
TARGET = "assistant"

_CONTROL = re.compile(r"([<\[])(\\*)(/?s>|/?INST\])")
_ESCAPED = re.compile(r"([<\[])\\(\\*)(/?s>|/?INST\])")


def escape(text: str) -> str:
    return _CONTROL.sub(r"\1\\\2\3", text)


def unescape(text: str) -> str:
    return _ESCAPED.sub(r"\1\2\3", text)


def _one_line(role: str) -> str:
    """A role without line breaks, as the first line of a turn ends it; ``_role`` turns it back."""
    return role.replace("\\", "\\\\").replace("\n", "\\n")


def _role(line: str) -> str:
    return re.sub(r"\\(.)", lambda m: "\n" if m[1] == "n" else m[1], line)


def written(role: str, text: str) -> tuple[str, str, str]:
    """A turn as it is written: what stands before its text, the text, what stands behind."""
    return f"<s>{escape(_one_line(role))}\n", escape(text), "</s>"


def parse(window: str) -> list[tuple[str, str]]:
    """The turns of a formatted window."""
    out = []
    for part in window.split("</s>")[:-1]:
        role, _, text = part.removeprefix("<s>").partition("\n")
        out.append((_role(unescape(role)), unescape(text)))
    return out


class _Writer:
    """State of one conversation: what each window repeats, the latest turns, the window being filled."""

    def __init__(self, conv_id: int | None, budget: int, history: int):
        self.conv_id, self.budget, self.history = conv_id, budget, history
        self.system: list[tuple[str, str, int]] = []
        self.recent: deque[tuple[str, str, int]] = deque()
        self.recent_tokens = 0
        self.number = 0
        self.turns: list[tuple[str, str, int]] = []
        self.repeated = 0
        self.total = 0
        self.seen = 0

    def add(self, role: str, text: str, n: int) -> Iterator[tuple]:
        turn = (role, text, n)
        if len(self.turns) > self.repeated and self.total + n > self.budget:
            yield self.close()
        if not self.turns:
            self._begin(n)
        self.turns.append(turn)
        self.total += n
        if self.seen == 0 and role == "system":
            self.system = [turn]
        else:
            self.recent.append(turn)
            self.recent_tokens += n
            while self.recent and self.recent_tokens > self.history:
                self.recent_tokens -= self.recent.popleft()[2]
        self.seen += 1

    def _begin(self, n: int) -> None:
        """Repeats the system turn, and of the history what leaves room for a turn of n tokens."""
        room = self.budget - n - sum(t[2] for t in self.system)
        back: list[tuple[str, str, int]] = []
        for t in reversed(self.recent):
            if t[2] > room:
                break
            room -= t[2]
            back.append(t)
        self.turns = [*self.system, *reversed(back)]
        self.repeated = len(self.turns)
        self.total = sum(t[2] for t in self.turns)

    def close(self) -> tuple:
        parts, loss, at = [], [], 0
        for i, (role, text, _) in enumerate(self.turns):
            head, body, tail = written(role, text)
            if i >= self.repeated and role == TARGET:
                loss.append({"start": at + len(head), "stop": at + len(head) + len(body)})
            part = head + body + tail
            parts.append(part)
            at += len(part)
        out = (self.conv_id, self.number, self.repeated, len(self.turns), self.total, "".join(parts), loss)
        self.number += 1
        self.turns, self.repeated, self.total = [], 0, 0
        return out


_WINDOW = pa.schema([("conv_id", pa.int64()), ("window", pa.int64()), ("n_repeated", pa.int32()), ("n_turns", pa.int32()), ("n_tokens", pa.int64()), ("text", pa.string()), ("loss", pa.list_(pa.struct([("start", pa.int64()), ("stop", pa.int64())])))])


def _out(rows: list[tuple]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(list(c), f.type) for c, f in zip(zip(*rows, strict=True), _WINDOW, strict=True)], schema=_WINDOW)


def windows(conversations: DataFrame, budget: int = BUDGET, history: int = HISTORY, path: str | None = None) -> DataFrame:
    """``conv_id, window, n_repeated, n_turns, n_tokens, text, loss``: formatted windows; the first ``n_repeated`` turns of each repeat earlier ones, ``loss`` has the places of targets."""
    path = path or vocabulary_path()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        writer, rows, size = None, [], 0
        for b in chunks(batches, "text"):
            said = [b.column(k).to_pylist() for k in ("conv_id", "role", "text")]
            _, offsets = codec(path).encode(pa.array(["".join(written(role, text)) for role, text in zip(*said[1:], strict=True)], pa.string()))
            for conv, role, text, n in zip(*said, (offsets[1:] - offsets[:-1]).tolist(), strict=True):
                if writer is None or writer.conv_id != conv:
                    if writer is not None:
                        rows.append(writer.close())
                    writer = _Writer(conv, budget, history)
                rows.extend(writer.add(role, text, n))
                size += len(text)
                if size > 4 << 20 and rows:
                    yield _out(rows)
                    rows, size = [], 0
        if writer is not None:
            rows.append(writer.close())
        if rows:
            yield _out(rows)

    own = conversations.select(F.col("conv_id").cast("long").alias("conv_id"), "turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    ordered = own.repartition("conv_id").sortWithinPartitions("conv_id", "turn", "role", "text")
    return ordered.mapInArrow(run, "conv_id long, window long, n_repeated int, n_turns int, n_tokens long, text string, loss array<struct<start:long,stop:long>>")


def read_back(formatted: DataFrame) -> DataFrame:
    """Digests of each conversation, parsed from its windows alone: ``conv_id, n_turns, turns_sha256, loss_chars, loss_sha256, formatted_chars``."""
    names = ["conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list | None = None

        def row() -> pa.RecordBatch:
            conv, n, turns, chars, loss, written = held
            return pa.RecordBatch.from_arrays([pa.array([x], t) for x, t in zip((conv, n, turns.hexdigest(), chars, loss.hexdigest(), written), (pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64()), strict=True)], names)

        done: list[pa.RecordBatch] = []
        for b in chunks(batches, "text"):
            for conv, repeated, text, spans in zip(*(b.column(k).to_pylist() for k in ("conv_id", "n_repeated", "text", "loss")), strict=True):
                if held is None or held[0] != conv:
                    if held is not None:
                        done.append(row())
                    held = [conv, 0, hashlib.sha256(), 0, hashlib.sha256(), 0]
                for role, said in parse(text)[repeated:]:
                    held[1] += 1
                    held[2].update(f"{role}\n{said}\n".encode())
                for s in spans:
                    said = unescape(text[s["start"] : s["stop"]])
                    held[3] += len(said)
                    held[4].update(said.encode())
                held[5] += len(text)
            if done:
                yield pa.Table.from_batches(done).combine_chunks().to_batches()[0]
                done = []
        if held is not None:
            yield row()

    ordered = formatted.select("conv_id", "window", "n_repeated", "text", "loss").repartition("conv_id").sortWithinPartitions("conv_id", "window")
    return ordered.mapInArrow(run, "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long")
