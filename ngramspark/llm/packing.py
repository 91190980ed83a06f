"""Bounded-space online packing of token sequences.

Each partition keeps a fixed number of open windows. A document goes to the open
window that it fills best; where it fits none, the fullest window is topped up with
the document's head and emitted, and the rest is placed in turn (documents may be
cut freely, so an emitted window is full). What is left open at a partition's end is
merged: first within the partition, then across partitions in rounds of at most
``FAN`` windows a group, so no task and not the driver ever holds more than a group.
One window of the whole table stays short at most.

Defined results: a null or empty text is the end token alone; a null id is kept;
repeated rows are packed each; a text of any length is taken whole, over as many
sequences as it needs; other columns are ignored; an empty table gives no pieces.
"""

from __future__ import annotations

import zlib
from bisect import bisect_left, insort
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bpe import CHUNK, codec, vocabulary_path
from .frames import cut
from .words import chunks

WINDOW = 4096
OPEN = 16
FAN = 64
#: Sequence numbers: the round of merging, the partition or group, the window in it.
_ROUND, _GROUP = 58, 28

PIECE = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


class Packer:
    """Open windows of one partition or group. A piece is (doc_id, start, ids, doc_tokens)."""

    def __init__(self, window: int = WINDOW, most_open: int = OPEN):
        self.window, self.most_open = window, most_open
        self.open: list[tuple[int, int]] = []  # (free, number), fullest first
        self.pieces: dict[int, list[tuple]] = {}
        self.done: list[tuple[int, list[tuple]]] = []
        self.next = 0

    def _new(self) -> int:
        self.next += 1
        self.pieces[self.next - 1] = []
        return self.next - 1

    def _put(self, number: int, free: int, doc: tuple, at: int, n: int) -> None:
        self.pieces[number].append((doc[0], doc[1] + at, doc[2][at : at + n], doc[3]))
        if free == n:
            self.done.append((number, self.pieces.pop(number)))
        else:
            insort(self.open, (free - n, number))

    def add(self, doc: tuple) -> None:
        at, n = 0, len(doc[2])
        while n - at >= self.window:
            self._put(self._new(), self.window, doc, at, self.window)
            at += self.window
        while at < n:
            i = bisect_left(self.open, (n - at, -1))
            if i < len(self.open):  # the least room that suffices
                free, number = self.open.pop(i)
            elif len(self.open) < self.most_open:
                free, number = self.window, self._new()
            else:
                free, number = self.open.pop(0)
            take = min(free, n - at)
            self._put(number, free, doc, at, take)
            at += take

    def close(self) -> None:
        """Merges the open windows, so that one stays open at most."""
        left = [p for _, number in self.open for p in self.pieces.pop(number)]
        self.open = []
        self.most_open = 1
        for p in left:
            self.add(p)


def _rows(windows: list[tuple[int, list[tuple]]], base: int, keep_ids: bool) -> dict:
    out: dict = {k: [] for k in ("doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset", "ids")}
    for number, pieces in windows:
        offset = 0
        for doc, start, ids, total in pieces:
            raw = ids.tobytes()
            for k, v in (("doc_id", doc), ("start", start), ("length", len(ids)), ("ids_crc32", zlib.crc32(raw)), ("doc_tokens", total), ("sequence_id", base + number), ("offset", offset), ("ids", raw if keep_ids else None)):
                out[k].append(v)
            offset += len(ids)
    return out


def _merged(group: int, rounds: int, window: int):
    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["sequence_id", "offset"])
        own = int(pdf["part"].iloc[0]) // group
        p = Packer(window, 1)
        for doc, start, total, raw in zip(pdf["doc_id"], pdf["start"], pdf["doc_tokens"], pdf["ids"], strict=True):
            p.add((None if pd.isna(doc) else int(doc), int(start), np.frombuffer(raw, "<u4"), int(total)))
        base = (rounds << _ROUND) | (own << _GROUP)
        parts = [pd.DataFrame(_rows(p.done, base, False)), pd.DataFrame(_rows(sorted(p.pieces.items()), base, True))]
        out = pd.concat(parts, ignore_index=True) if len(parts[1]) else parts[0]
        out["doc_id"] = out["doc_id"].astype("Int64")
        return out.assign(part=own)[["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset", "ids", "part"]]

    return run


def pack(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", end: int = 2, path: str | None = None, window: int = WINDOW, most_open: int = OPEN, fan: int = FAN) -> DataFrame:
    """Pieces: where each stretch of each document's tokens (with the end token) lies in which sequence."""
    path = path or vocabulary_path()
    schema = f"{PIECE}, ids binary, part long"

    def batch(rows: dict, part: int) -> pa.RecordBatch:
        n = len(rows["doc_id"])
        return pa.RecordBatch.from_arrays([*(pa.array(rows[k], pa.int64()) for k in list(rows)[:-1]), pa.array(rows["ids"], pa.binary()), pa.array([part] * n, pa.int64())], [*rows, "part"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part = TaskContext.get().partitionId()
        p = Packer(window, most_open)
        for b in chunks(batches, "text", CHUNK):
            ids, offsets = codec(path).encode(b.column("text"))
            tail = np.array([end], "<u4")
            for doc, s, e in zip(b.column("doc_id").to_pylist(), offsets[:-1], offsets[1:], strict=True):
                p.add((doc, 0, np.concatenate([ids[s:e], tail]), int(e - s + 1)))
            if p.done:
                yield batch(_rows(p.done, part << _GROUP, False), part)
                p.done = []
        p.close()
        yield batch(_rows(p.done, part << _GROUP, False), part)
        yield batch(_rows(sorted(p.pieces.items()), part << _GROUP, True), part)

    own = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text"))
    pieces = cut(own.mapInArrow(run, schema))
    names = [x.split()[0] for x in PIECE.split(", ")]
    done = [pieces.filter("ids IS NULL").select(names)]
    left = pieces.filter("ids IS NOT NULL")
    top, rounds = pieces.agg(F.max("part")).first()[0] or 0, 0
    while top > 0:
        rounds += 1
        merged = cut(left.groupBy((F.col("part") / fan).cast("long").alias("group")).applyInPandas(_merged(fan, rounds, window), schema))
        done.append(merged.filter("ids IS NULL").select(names))
        left, top = merged.filter("ids IS NOT NULL"), top // fan
    out = left.select(names)
    for d in done:
        out = out.unionByName(d)
    return out
