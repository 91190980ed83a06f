"""Substring deduplication by rolling hashes of fixed-length word windows.

Every window of ``WIDTH`` words gets a Rabin-Karp hash (96 bits). Counting all of
them would move more bytes than the texts have, so counting runs in two steps, each
exact:

1. Each window names an anchor, the least hash among its ``ANCHOR``-word grams. Equal
   windows have equal anchors. Anchor positions (about one in thirteen words) are
   counted over all documents; a window whose anchor occurs once can't repeat.
2. The windows with a repeated anchor are grouped by hash. A chunk of documents
   sends each of its distinct windows once, so a passage that a third of all
   documents share gives a row a chunk, not a row a document.

Repeated windows merge into maximal word intervals, which are cut out of the texts.

Defined results: null and empty texts have no words; a text under ``WIDTH`` words
keeps all; repeated rows count as occurrences of their own, also under one id; null
ids are kept; an empty table gives an empty result. A window's own overlap with its
repeat in one document counts too. Extra columns are ignored (``report``) or passed
on (``remove``).
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import bits
from .frames import cut, fresh
from .words import Words, chunks, mix, per_row, rolling

WIDTH = 35
#: Bytes of text handled at once: equal windows are combined within it before the exchange.
CHUNK = 2 << 20
ANCHOR = 12
_ANCHOR_BASE, _FIRST, _SECOND = 0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9


def _slide(x: np.ndarray, width: int, f: Callable) -> np.ndarray:
    """f over each ``width`` neighbouring values, by doubling."""
    n = len(x) - width + 1
    if n <= 0:
        return x[:0]
    have = 1
    while have * 2 <= width:
        x = f(x[:-have], x[have:])
        have *= 2
    return f(x[:n], x[width - have : width - have + n])


class Windows:
    """Windows of a chunk, and the anchors of those that lie in one row."""

    def __init__(self, texts: pa.Array, width: int, anchor: int):
        self.words = w = Words(texts)
        self.width, self.hashes = width, w.hashes()
        rows = w.rows()
        n = len(w) - width + 1
        self.inside = rows[:n] == rows[width - 1 :] if n > 0 else np.zeros(0, bool)
        self.rows = rows[: max(n, 0)]
        self.grams = mix(rolling(self.hashes, anchor, _ANCHOR_BASE))
        self.anchors = _slide(self.grams, width - anchor + 1, np.minimum)

    def anchor_positions(self) -> np.ndarray:
        """Values at the positions that some window has as its anchor."""
        if not len(self.anchors):
            return self.grams[:0]
        reach = len(self.grams) - len(self.anchors) + 1
        low = np.where(self.inside, self.anchors, np.uint64(0))
        pad = np.zeros(reach - 1, np.uint64)
        most = _slide(np.concatenate([pad, low, pad]), reach, np.maximum)
        any_inside = _slide(np.concatenate([pad.astype(bool), self.inside, pad.astype(bool)]), reach, np.logical_or)
        return self.grams[(most == self.grams) & any_inside]

    def keys(self, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        first = mix(rolling(self.hashes, self.width, _FIRST))[at]
        second = mix(rolling(self.hashes, self.width, _SECOND))[at] >> np.uint64(32)
        return first, second


def _anchors(docs: DataFrame, width: int, anchor: int) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in chunks(batches, "text", CHUNK):
            value, n = np.unique(Windows(b.column("text"), width, anchor).anchor_positions(), return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(value.view(np.int64)), pa.array(np.minimum(n, 2).astype(np.int32))], ["anchor", "n"])

    return docs.select("text").mapInArrow(run, "anchor long, n int").groupBy("anchor").agg(F.sum("n").alias("n")).filter("n > 1").select("anchor")


def _runs(rows: np.ndarray, at: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Merges windows that overlap or touch, given in order: row, first word, past the last word."""
    if not len(at):
        return rows, at, at
    new = np.ones(len(at), bool)
    new[1:] = (rows[1:] != rows[:-1]) | (at[1:] > at[:-1] + width)
    first = np.flatnonzero(new)
    last = np.append(first[1:], len(at)) - 1
    return rows[first], at[first], at[last] + width


#: A row's key: 128 bits over its id and its text, so that rows of one id, or without one, are told apart.
_KEY = ["key_a", "key_b"]
_SPAN = "key_a long, key_b long, start int, stop int"


def repeated_spans(docs: DataFrame, width: int = WIDTH, anchor: int = ANCHOR) -> DataFrame:
    """``key_a, key_b, start, stop``: word intervals that repeated windows cover; they may overlap. ``docs``: text, key_a, key_b."""
    found = cut(_anchors(docs, width, anchor))
    filter_ = docs.sparkSession.sparkContext.broadcast(bits.build(found, "anchor", found.count()).data)

    def windows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = bits.BitFilter(filter_.value)
        for b in chunks(batches, "text", CHUNK):
            w = Windows(b.column("text"), width, anchor)
            at = np.flatnonzero(w.inside)
            at = at[known.has(w.anchors[at])]
            h1, h2 = w.keys(at)
            order = np.lexsort((h2, h1))
            a, c = h1[order], h2[order]
            same = (a[1:] == a[:-1]) & (c[1:] == c[:-1])
            head = np.append(True, ~same)[: len(a)]
            group = np.cumsum(head) - 1
            twice = np.bincount(group, minlength=1)[group] > 1 if len(group) else np.zeros(0, bool)
            doc, key = b.column("key_a"), b.column("key_b")
            # each distinct window once; its place only if it is alone in the chunk
            sent = order[head]
            alone = ~twice[head]
            row = w.rows[at[sent]]
            start = at[sent] - w.words.first[row]
            yield _batch(h1[sent], h2[sent], doc.take(pa.array(row)), key.take(pa.array(row)), np.where(alone, start, -1), np.full(len(sent), -1))
            own = np.sort(order[twice])
            row, begin, end = _runs(w.rows[at[own]], at[own], width)
            base = w.words.first[row]
            doc, key = doc.take(pa.array(row)), key.take(pa.array(row))
            spread = mix(doc.to_numpy(zero_copy_only=False).view(np.uint64) ^ key.to_numpy(zero_copy_only=False).view(np.uint64))
            yield _batch(spread, np.full(len(row), 1 << 32, np.uint64), doc, key, begin - base, end - base)

    def repeated(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = None
        for b in batches:
            b = pa.Table.from_batches([held, b]).combine_chunks().to_batches()[0] if held is not None and held.num_rows else b
            if not b.num_rows:
                continue
            h1, h2 = b.column("h1").to_numpy(), b.column("h2").to_numpy()
            whole = (h1 != h1[-1]) | (h2 != h2[-1])
            done = int(np.count_nonzero(whole))  # sorted: the last group may go on in the next batch
            # of a group that goes on, two rows that await their fellows are enough to know that it repeats
            yield from _flush(b.slice(0, done), width)
            held = b.slice(done)
            if held.num_rows > 2:
                yield from _flush(held, width)
                held = pa.RecordBatch.from_arrays([*held.slice(0, 2).columns[:4], *[pa.array([-1, -1], pa.int32())] * 2], held.schema.names)
        if held is not None:
            yield from _flush(held, width)

    rows = docs.select("text", *_KEY).mapInArrow(windows, "h1 long, h2 long, key_a long, key_b long, start int, stop int")
    return rows.repartition("h1", "h2").sortWithinPartitions("h1", "h2").mapInArrow(repeated, _SPAN)


def _batch(h1, h2, doc, key, start, stop) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(h1.view(np.int64)), pa.array(h2.view(np.int64)), doc, key, pa.array(start, pa.int32()), pa.array(stop, pa.int32())], ["h1", "h2", *_KEY, "start", "stop"])


def _flush(b: pa.RecordBatch, width: int) -> Iterator[pa.RecordBatch]:
    """Spans of the rows, which are whole groups: ready spans as they are, single places if their window has another row."""
    h1, h2 = b.column("h1").to_numpy(), b.column("h2").to_numpy()
    start, stop = b.column("start").to_numpy(), b.column("stop").to_numpy()
    same = (h1[1:] == h1[:-1]) & (h2[1:] == h2[:-1])
    other = np.zeros(len(h1), bool)
    other[1:] |= same
    other[:-1] |= same
    take = (stop >= 0) | (other & (start >= 0) & (stop < 0))
    at = pa.array(np.flatnonzero(take))
    stop = np.where(stop < 0, start + width, stop)[take]
    yield pa.RecordBatch.from_arrays([*(b.column(k).take(at) for k in _KEY), pa.array(start[take]), pa.array(stop.astype(np.int32))], [*_KEY, "start", "stop"])


def _merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Spans sorted by row and start, merged where they overlap or touch (within a batch)."""
    for b in batches:
        if not b.num_rows:
            continue
        doc, key, start, stop = (b.column(k).to_numpy() for k in (*_KEY, "start", "stop"))
        row = np.cumsum(np.append(False, (doc[1:] != doc[:-1]) | (key[1:] != key[:-1])))
        # the furthest end so far in the document; rows are told apart by an offset beyond any text
        reach = np.maximum.accumulate(stop + (row.astype(np.int64) << 32))
        new = np.append(True, start[1:] + (row[1:].astype(np.int64) << 32) > reach[:-1])
        first = np.flatnonzero(new)
        last = np.append(first[1:], len(new)) - 1
        yield pa.RecordBatch.from_arrays([*(b.column(k).take(pa.array(first)) for k in _KEY), pa.array(start[first]), pa.array((reach[last] & 0xFFFFFFFF).astype(np.int32))], [*_KEY, "start", "stop"])


def _with_spans(docs: DataFrame, width: int, anchor: int, doc_id: str, text: str) -> tuple[DataFrame, str]:
    """The frame with an array of the spans of each row behind its columns, and that array's name."""
    a, b, spans = fresh(docs, "span_key_a"), fresh(docs, "span_key_b"), fresh(docs, "word_spans")
    # the literals tell a null id from none, and give the second half a seed of its own
    own = docs.withColumns({k: F.xxhash64(F.lit(seed), F.col(doc_id).isNull(), F.col(doc_id), F.col(text)) for k, seed in ((a, 1), (b, 2))})
    found = repeated_spans(own.select(F.col(text).alias("text"), F.col(a).alias("key_a"), F.col(b).alias("key_b")), width, anchor)
    found = found.repartition(*_KEY).sortWithinPartitions(*_KEY, "start").mapInArrow(_merge, _SPAN)
    found = found.groupBy(*_KEY).agg(F.collect_set(F.struct("start", "stop")).alias(spans))
    at_a, at_b = fresh(own, "span_at_a"), fresh(own, "span_at_b")
    found = found.withColumnsRenamed({"key_a": at_a, "key_b": at_b})
    joined = own.join(found, (F.col(a) == F.col(at_a)) & (F.col(b) == F.col(at_b)), "left")
    return joined.select(*docs.columns, spans), spans


def covered(n: int, spans: list[dict] | None) -> np.ndarray:
    """Which of n words the spans cover."""
    edge = np.zeros(n + 1, np.int64)
    for s in spans or ():
        edge[s["start"]] += 1
        edge[s["stop"]] -= 1
    return np.cumsum(edge[:-1]) > 0


def report(docs: DataFrame, width: int = WIDTH, anchor: int = ANCHOR) -> DataFrame:
    """One row for each document: ``doc_id, n_words, n_removed, kept_sha256`` (of the kept words joined by one blank)."""
    own, spans = _with_spans(docs.select("doc_id", "text"), width, anchor, "doc_id", "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in chunks(batches, "text"):
            w = Words(b.column("text"))
            gone = np.zeros(len(w), bool)
            for i, s in enumerate(b.column(spans).to_pylist()):
                if s:
                    gone[w.first[i] : w.first[i + 1]] = covered(w.first[i + 1] - w.first[i], s)
            n, removed = np.diff(w.first), per_row(gone, w.first)
            sha = [hashlib.sha256(x).hexdigest() for x in w.joined(~gone)]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(n), pa.array(removed), pa.array(sha, pa.string())], ["doc_id", "n_words", "n_removed", "kept_sha256"])

    return own.mapInArrow(run, "doc_id long, n_words long, n_removed long, kept_sha256 string")


def remove(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", width: int = WIDTH, anchor: int = ANCHOR) -> DataFrame:
    """The frame with the repeated spans cut out of its texts; white space between kept words stays, that between removed words goes with them."""
    own, spans = _with_spans(docs, width, anchor, doc_id, text)
    names = docs.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in chunks(batches, text):
            old = b.column(text)
            w = Words(old)
            new = old.to_pylist()
            for i, s in enumerate(b.column(spans).to_pylist()):
                if s:
                    a, e = w.first[i], w.first[i + 1]
                    gone = covered(e - a, s)
                    edge = np.flatnonzero(np.diff(np.concatenate([[False], gone, [False]]).astype(np.int8)))
                    pieces, at = [], w.offsets[i]
                    for start, stop in zip(edge[::2], edge[1::2], strict=True):
                        pieces.append(w.data[at : w.starts[a + start]])
                        at = w.starts[a + stop] if a + stop < e else w.offsets[i + 1]
                    pieces.append(w.data[at : w.offsets[i + 1]])
                    new[i] = np.concatenate(pieces).tobytes().decode()
            yield pa.RecordBatch.from_arrays([pa.array(new, pa.string()) if n == text else b.column(n) for n in names], names)

    return own.mapInArrow(run, docs.schema)
