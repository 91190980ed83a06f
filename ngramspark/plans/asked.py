"""Models that are asked and not kept: sums and perplexities of many models in two readings of their distinct n-grams.

An n-gram of two words or more, its context and its shorter n-gram all hold the last word
but one. So windows are dealt once, by that word; all that the estimator does from order 2
on stays inside a part, and windows of held-out text lie in the part of the n-grams that
they ask for. What parts share are the words' own counts. Words with more than ``ROWS``
windows are dealt by the word before too; the n-grams of two words that such words begin
(``hot``) lie in many parts, and their sums, like those of words, are made before the
second reading and broadcast.

Sentences are kept as codes, parts as sorted columns, both packed by bytes of equal weight
and compressed, so that a window takes some five bytes. Words go by their 64-bit hashes (or,
by ``encoding``, by their texts or by numbers that training words get by frequency) and get
dense numbers by frequency. All counts are exact, and probabilities are by the same
formulas as those of ``estimate``, whose tables they equal (tested).
"""

from __future__ import annotations

import contextlib
import ctypes
import hashlib
import struct
from collections.abc import Callable, Iterator, Mapping
from dataclasses import dataclass, field
from functools import cached_property, reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import Broadcast
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import discounts
from .staging import keep, release, written

#: Windows of a part, about, and of a word that is dealt to many parts.
ROWS = 1 << 19
#: Tokens of a blob, windows that a task combines before they move, and rows of a part that are merged at once.
BLOB, HELD, MERGED = 1 << 19, 1 << 20, 1 << 20
#: Words and n-grams of two hot words that are broadcast at most; beyond, models are made as tables.
MOST_WORDS, MOST_HOT = 1 << 23, 1 << 24

_SHIPPED = "g int, dictionary binary, codes binary, n long, items binary"


class TooLarge(ValueError):
    """More words than every task may hold."""


def _trimmed(run):
    """A function of batches that gives freed memory back when a task ends: workers live on, and share their executor's memory."""

    def trimmed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from run(batches)
        _trim()

    return trimmed


def _trim() -> None:
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):
        ctypes.CDLL(None).malloc_trim(0)


# packing ------------------------------------------------------------------------------


def pack(columns: list[np.ndarray]) -> bytes:
    """Columns of whole numbers: bytes of equal weight lie together and are compressed; those that are zero in all rows are left out."""
    n, kinds, planes = len(columns[0]) if columns else 0, [], []
    for c in columns:
        wide = np.ascontiguousarray(c).astype("<u8" if c.dtype.itemsize == 8 else "<u4", copy=False)
        used = max(1, (int(wide.max()).bit_length() + 7) // 8) if n else 1
        kinds.append((wide.dtype.itemsize, used))
        view = wide.view(np.uint8).reshape(n, wide.dtype.itemsize)
        planes += [np.ascontiguousarray(view[:, i]) for i in range(used)]
    data = np.concatenate(planes) if planes else np.zeros(0, np.uint8)
    head = struct.pack("<QI", n, len(columns)) + b"".join(struct.pack("<BB", *k) for k in kinds)
    return head + (pa.Codec("zstd", 1).compress(data, asbytes=True) if len(data) else b"")


def unpack(data: bytes) -> list[np.ndarray]:
    n, number = struct.unpack_from("<QI", data)
    kinds = [struct.unpack_from("<BB", data, 12 + 2 * i) for i in range(number)]
    size = n * sum(used for _, used in kinds)
    raw = np.frombuffer(pa.Codec("zstd").decompress(memoryview(data)[12 + 2 * number :], size), np.uint8) if size else np.zeros(0, np.uint8)
    out, at = [], 0
    for width, used in kinds:
        c = np.zeros((n, width), np.uint8)
        for i in range(used):
            c[:, i] = raw[at : at + n]
            at += n
        out.append(c.view("<u8" if width == 8 else "<u4").reshape(n))
    return out


def _places(ids: np.ndarray, width: int) -> np.ndarray:
    """The places of ids (of so many bits) in order; where a place fits behind its id, both are sorted as one number."""
    bits = max(1, len(ids).bit_length())
    if width + bits > 64:
        return np.argsort(ids)
    return (np.sort((ids << np.uint64(bits)) | np.arange(len(ids), dtype=np.uint64)) & np.uint64((1 << bits) - 1)).view(np.int64)


def _rank(ids: np.ndarray, width: int) -> tuple[np.ndarray, int]:
    at = _places(ids, width)
    s = ids[at]
    out = np.empty(len(ids), np.uint64)
    out[at] = np.cumsum(np.append(False, s[1:] != s[:-1])).astype(np.uint64)
    return out, max(1, int(out[at[-1]]).bit_length())


def ordered(columns: list[np.ndarray]) -> np.ndarray:
    """The places of the rows in the order of some columns, of which as many as fit are compared at once."""
    n = len(columns[0])
    if not n:
        return np.zeros(0, np.int64)
    ids, width, most = np.zeros(n, np.uint64), 0, 64 - n.bit_length()
    for c in columns:
        c, w = c.astype(np.uint64), int(c.max()).bit_length()
        if w > 32:
            c, w = _rank(c, w)
        if width and width + w > most:
            ids, width = _rank(ids, width)
        ids = (ids << np.uint64(w)) | c
        width += w
    return _places(ids, width)


def _changes(columns: list[np.ndarray]) -> Iterator[np.ndarray]:
    """For each number of leading columns: whether a row differs in them from the one above."""
    new = np.zeros(len(columns[0]), bool)
    new[:1] = True
    for c in columns:
        new = new.copy()
        new[1:] |= c[1:] != c[:-1]
        yield new


def combined(columns: list[np.ndarray], times: np.ndarray) -> tuple[list[np.ndarray], np.ndarray]:
    """Distinct rows in order, and the sums of their times."""
    if not len(times):
        return columns, times
    at = ordered(columns)
    columns = [c[at] for c in columns]
    *_, new = _changes(columns)
    first = np.flatnonzero(new)
    return [c[first] for c in columns], np.add.reduceat(times[at], first)


# sentences as codes -------------------------------------------------------------------------------


def hashed(words: pa.Array) -> np.ndarray:
    """64-bit hashes of texts."""
    return np.frombuffer(b"".join(hashlib.blake2b(w.encode(), digest_size=8).digest() for w in words.to_pylist()), "<u8")


def coded(sents: Mapping[int, DataFrame], texts: bool = False, hashes: bool = True) -> DataFrame:
    """Blobs of sentences (columns ``tokens`` and, if given, ``item``) as codes in a dictionary of the blob's own; code 0 ends a sentence. The number that a frame goes by is ``g``. ``texts``: with the dictionary's words as they are written; then without their hashes, if not asked for."""
    tokens = F.col("tokens") if texts else F.transform("tokens", lambda t: F.xxhash64(t)).alias("tokens")
    rows = reduce(lambda a, b: a.unionByName(b), (df.select(F.lit(g).alias("g"), tokens, (F.col("item") if "item" in df.columns else F.lit(0)).cast("long").alias("item")) for g, df in sents.items()))

    def blob(g: int, values: list, sizes: list, items: list) -> pa.RecordBatch:
        told = pa.concat_arrays(values).dictionary_encode()
        codes, size = told.indices.to_numpy(zero_copy_only=False).astype(np.uint32) + np.uint32(1), np.concatenate(sizes)
        out = np.zeros(len(codes) + len(size), np.uint32)
        out[np.arange(len(codes)) + np.repeat(np.arange(len(size)), size)] = codes
        own = np.zeros(0, np.uint64) if not hashes else hashed(told.dictionary) if texts else told.dictionary.to_numpy().view(np.uint64)
        whole = pack([own]), pack([out]), len(out), pack([np.concatenate(items).view(np.uint64)])
        columns = {"g": pa.array([g], pa.int32()), "dictionary": pa.array([whole[0]], pa.binary()), "codes": pa.array([whole[1]], pa.binary()), "n": pa.array([whole[2]], pa.int64()), "items": pa.array([whole[3]], pa.binary())}
        if texts:
            columns["words"] = pa.array([told.dictionary.to_pylist()], pa.list_(pa.string()))
        return pa.RecordBatch.from_arrays(list(columns.values()), names=list(columns))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, tuple[list, list, list]] = {}
        for batch in batches:
            if not batch.num_rows:
                continue
            kinds = batch.column("g").to_numpy()
            for g in np.unique(kinds):
                part = batch if (kinds == g).all() else batch.filter(pa.array(kinds == g))
                tokens = part.column("tokens")
                own = held.setdefault(int(g), ([], [], []))
                own[0].append(tokens.flatten())
                own[1].append(np.diff(tokens.offsets.to_numpy()))
                own[2].append(part.column("item").to_numpy())
                if sum(len(x) for x in own[0]) + sum(len(x) for x in own[1]) >= BLOB:
                    yield blob(int(g), *held.pop(int(g)))
        for g, own in held.items():
            yield blob(g, *own)

    return rows.mapInArrow(_trimmed(run), f"{_SHIPPED}, words array<string>" if texts else _SHIPPED)


def written_words(blobs: DataFrame) -> tuple[np.ndarray, pa.Array]:
    """The hashes of all words, and the words, in the order of their texts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen = np.zeros(0, np.uint64)
        for batch in batches:
            for d, w in zip(batch.column("dictionary"), batch.column("words"), strict=True):
                own = unpack(d.as_py())[0]
                new = np.flatnonzero(~np.isin(own, seen))
                seen = np.append(seen, own[new])
                yield pa.RecordBatch.from_arrays([pa.array(own[new].view(np.int64)), w.values.take(pa.array(new))], names=["h", "word"])

    got = blobs.select("dictionary", "words").mapInArrow(_trimmed(run), "h long, word string").distinct().toArrow()
    word = got.column("word").cast(pa.string()).combine_chunks()
    word = word.combine_chunks() if isinstance(word, pa.ChunkedArray) else word
    at = pc.sort_indices(word)
    hashes, word = got.column("h").to_numpy().view(np.uint64)[at.to_numpy()], word.take(at)
    one = np.sort(np.unique(hashes, return_index=True)[1])
    return hashes[one], word.take(pa.array(one))


class TextBlobs:
    """Blobs of frames with their words as text, kept, of which models over several encodings are made."""

    def __init__(self, training: Mapping[int, DataFrame], held_out: Mapping[int, DataFrame]):
        self.frames, self.kept = list(training), keep(coded({**training, **held_out}, True, False))

    @cached_property
    def words(self) -> tuple[pa.Array, np.ndarray, np.ndarray]:
        """The texts of all words in order, how often each occurs in the training frames, and in all."""
        frames = self.frames

        def summed(held: list[pa.Table]) -> pa.Table:
            return pa.concat_tables(held).group_by("word").aggregate([("freq", "sum"), ("n", "sum")]).rename_columns(["word", "freq", "n"])

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            held, rows = [], 0
            for batch in batches:
                for g, c, w in zip(batch.column("g").to_pylist(), batch.column("codes"), batch.column("words"), strict=True):
                    n = np.bincount(unpack(c.as_py())[0], minlength=len(w) + 1)[1:].astype(np.int64)
                    held.append(pa.table([w.values, pa.array(n * (g in frames)), pa.array(n)], names=["word", "freq", "n"]))
                    rows += len(n)
                    if rows > MERGED and len(held) > 1:
                        held = [summed(held)]
                        rows = held[0].num_rows // 2
            if held:
                yield from summed(held).to_batches(max_chunksize=1 << 16)

        table = keep(self.kept.select("g", "codes", "words").mapInArrow(_trimmed(run), "word string, freq long, n long").groupBy("word").agg(F.sum("freq").alias("freq"), F.sum("n").alias("n")))
        if table.count() > MOST_WORDS:
            raise TooLarge(f"more than {MOST_WORDS} words")
        got = table.toArrow()
        release(self.kept.sparkSession, table)
        word = pa.concat_arrays([pa.array([], pa.string()), *got.column("word").cast(pa.string()).chunks])
        at = pc.sort_indices(word)
        return word.take(at), *(got.column(c).to_numpy()[at.to_numpy()] for c in ("freq", "n"))

    def dense(self) -> tuple[np.ndarray, np.ndarray]:
        """Of each text its number, as ``vocab.dense_ids`` gives it: 0, 1, .. by falling frequency in the training frames, then text; one more for all words that these lack. And how often each number occurs."""
        _, freq, n = self.words
        known = np.flatnonzero(freq)
        number = np.full(len(n), len(known), np.uint32)
        number[known[np.argsort(-freq[known], kind="stable")]] = np.arange(len(known), dtype=np.uint32)
        return number, np.bincount(number, weights=n, minlength=len(known) + 1).astype(np.int64)

    def renamed(self, encoding: str) -> DataFrame:
        """Blobs in whose dictionaries words go by 64-bit hashes, or by dense numbers."""
        rest, spark = ["g", "codes", "n", "items"], self.kept.sparkSession
        if encoding == "hash64":
            rows, told = self.kept.select(*rest, F.transform("words", lambda w: F.xxhash64(w)).alias("words")), None
        elif encoding == "dense32":
            rows, told = self.kept.select(*rest, "words"), spark.sparkContext.broadcast((self.words[0], self.dense()[0]))
        else:
            raise ValueError(f"unknown encoding: {encoding}")

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                words = batch.column("words")
                own = told.value[1][places(words, told.value[0])].astype(np.uint64) if told else words.flatten().to_numpy().view(np.uint64)
                ends = np.cumsum(pc.list_value_length(words).to_numpy())
                names = pa.array([pack([x]) for x in np.split(own, ends[:-1])] if len(ends) else [], pa.binary())
                yield pa.RecordBatch.from_arrays([batch.column("g"), names, *(batch.column(c) for c in rest[1:])], names=["g", "dictionary", *rest[1:]])

        return rows.mapInArrow(_trimmed(run), _SHIPPED)


def places(words: pa.Array, texts: pa.Array) -> np.ndarray:
    """The places among all texts of the words of many blobs, which are looked up at once, as each look-up reads all texts."""
    return pc.index_in(words.flatten(), value_set=texts).to_numpy()


def frequencies(blobs: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """The hashes of all words, in order, and how often each occurs in any of the frames."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words, times = np.zeros(0, np.uint64), np.zeros(0, np.int64)
        for batch in batches:
            for d, c in zip(batch.column("dictionary"), batch.column("codes"), strict=True):
                own = unpack(d.as_py())[0]
                n = np.bincount(unpack(c.as_py())[0], minlength=len(own) + 1)[1:]
                (words,), times = combined([np.concatenate([words, own])], np.concatenate([times, n]))
        if len(words):
            yield pa.RecordBatch.from_arrays([pa.array(words.view(np.int64)), pa.array(times)], names=["h", "n"])

    table = keep(blobs.select("dictionary", "codes").mapInArrow(_trimmed(run), "h long, n long").groupBy("h").agg(F.sum("n").alias("n")))
    if table.count() > MOST_WORDS:
        raise TooLarge(f"more than {MOST_WORDS} words")
    got = table.toArrow()
    release(blobs.sparkSession, table)
    h, n = got.column("h").to_numpy().view(np.uint64), got.column("n").to_numpy()
    at = np.argsort(h)
    return h[at], n[at]


# dealing ---------------------------------------------------------------------------------------------


@dataclass
class Words:
    """Numbers of words by falling frequency, then of the markers, and which of them are hot. Words go by ``texts``, if given, or by ``hashes``."""

    hashes: np.ndarray
    ids: np.ndarray
    hot: np.ndarray
    parts: int
    texts: pa.Array | None = None

    @property
    def end(self) -> int:
        return len(self.ids)

    @property
    def begin(self) -> int:
        return len(self.ids) + 1

    def part(self, r2: np.ndarray, r3: np.ndarray | None) -> np.ndarray:
        x = r2.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
        if r3 is not None:
            x += np.where(self.hot[r2], (r3.astype(np.uint64) + np.uint64(1)) * np.uint64(0xD1342543DE82EF95), np.uint64(0))
        x = (x ^ (x >> np.uint64(32))) * np.uint64(0xBF58476D1CE4E5B9)
        x ^= x >> np.uint64(29)
        return (((x >> np.uint64(32)) * np.uint64(self.parts)) >> np.uint64(32)).astype(np.uint32)

    def windows(self, row: Mapping, order: int) -> tuple[list[np.ndarray], np.ndarray]:
        """r1 .. rN of all windows of a blob, and the place of each window's sentence in it."""
        at = np.searchsorted(self.hashes, unpack(row["dictionary"])[0]) if self.texts is None else row["places"]
        to = np.append(np.uint32(self.end), self.ids[at]).astype(np.uint32)
        codes = unpack(row["codes"])[0]
        return shifted(to[codes], codes, order, self.begin)


def shifted(word: np.ndarray, codes: np.ndarray, order: int, begin: int) -> tuple[list[np.ndarray], np.ndarray]:
    """r1 .. rN of all windows of a blob, whose words are ``word``, and the place of each window's sentence in it."""
    ends = np.flatnonzero(codes == 0)
    sentence = np.zeros(len(codes), np.int64)
    sentence[ends[:-1] + 1] = 1
    sentence = np.cumsum(sentence)
    first = np.append(0, ends[:-1] + 1)
    place = np.arange(len(codes)) - first[sentence]
    out = [word]
    for k in range(1, order):
        before = np.full(len(word), begin, np.uint32)
        before[k:] = word[: len(word) - k]
        before[place < k] = begin
        out.append(before)
    return out, sentence


def _keyed(r: list[np.ndarray]) -> list[np.ndarray]:
    """r2, r1, r3 .. rN."""
    return [r[1], r[0], *r[2:]]


def deal(blobs: DataFrame, words, order: int, itemised: tuple[int, ...] = ()) -> DataFrame:
    """``part, rows``: of each part the distinct windows, as sorted columns r2, r1, r3 .. rN, g, item (0 but for the frames ``itemised``), and how often each occurs."""

    def send(held: list) -> Iterator[pa.RecordBatch]:
        told = words.value
        columns = [np.concatenate(x) for x in zip(*held, strict=True)]
        held.clear()
        part = told.part(columns[0], columns[2] if order > 2 else None)
        columns, times = combined([part, *columns], np.ones(len(part), np.int64))
        part, columns = columns[0], columns[1:]
        first = np.flatnonzero(np.append(True, part[1:] != part[:-1]))
        for a, b in zip(first, np.append(first[1:], len(part)), strict=True):
            data = pack([*_stepped([c[a:b] for c in columns]), times[a:b]])
            yield pa.RecordBatch.from_arrays([pa.array([int(part[a])], pa.int32()), pa.array([data], pa.binary())], names=["part", "rows"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n = [], 0
        for batch in batches:
            if words.value.texts is not None:
                ends = np.cumsum(pc.list_value_length(batch.column("words")).to_numpy())
                at = np.split(places(batch.column("words"), words.value.texts), ends[:-1])
            for i in range(batch.num_rows):
                row = {k: batch.column(k)[i].as_py() for k in ("g", "dictionary", "codes", "items")}
                if words.value.texts is not None:
                    row["places"] = at[i]
                r, sentence = words.value.windows(row, order)
                item = unpack(row["items"])[0][sentence] if row["g"] in itemised else np.zeros(len(sentence), np.uint64)
                held.append([*_keyed(r), np.full(len(sentence), row["g"], np.uint32), item])
                n += len(sentence)
                if n >= HELD:
                    yield from send(held)
                    held, n = [], 0
        if n:
            yield from send(held)

    def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, held, n = None, [], 0

        def merged() -> list[np.ndarray]:
            if len(held) == 1:
                return held[0]
            columns, times = combined([np.concatenate(x) for x in list(zip(*held, strict=True))[:-1]], np.concatenate([x[-1] for x in held]))
            return [*columns, times]

        def out() -> pa.RecordBatch:
            columns = merged()
            return pa.RecordBatch.from_arrays([pa.array([at], pa.int32()), pa.array([pack([*_stepped(columns[:-1]), columns[-1]])], pa.binary())], names=["part", "rows"])

        for batch in batches:
            for part, data in zip(batch.column("part").to_pylist(), batch.column("rows"), strict=True):
                if part != at and held:
                    yield out()
                    held, n = [], 0
                at = part
                got = unpack(data.as_py())
                held.append([*_whole(got[:-1]), got[-1].astype(np.int64)])
                n += len(got[-1])
                if n > MERGED and len(held) > 1:
                    held = [merged()]
                    n = max(0, len(held[0][-1]) // 2)
        if held:
            yield out()

    number = max(1, words.value.parts)
    sent = blobs.mapInArrow(_trimmed(run), "part int, rows binary").repartition(number, "part").sortWithinPartitions("part")
    return sent.mapInArrow(_trimmed(merge), "part int, rows binary")


def _stepped(columns: list[np.ndarray]) -> list[np.ndarray]:
    """The first column as steps, which are never negative."""
    return [np.diff(columns[0], prepend=columns[0].dtype.type(0)), *columns[1:]]


def _whole(columns: list[np.ndarray]) -> list[np.ndarray]:
    return [np.cumsum(columns[0], dtype=np.uint32), *columns[1:]]


# a part -----------------------------------------------------------------------------------------------


class Part:
    """All windows of a part: ``suffix[n]`` numbers the n-grams (r1 .. rn), ``context[n]`` the contexts (r2 .. rn), n from 2 on; training and held-out windows share the numbers."""

    def __init__(self, data: bytes, order: int, words: Words):
        got = unpack(data)
        keyed = _whole(got[:-1])
        self.order, self.times, self.g, self.item = order, got[-1].astype(np.int64), keyed[order], keyed[order + 1]
        self.r = [keyed[1], keyed[0], *keyed[2:order]]
        self.suffix, self.first = {}, {}
        for n, new in enumerate(_changes(keyed[:order]), 1):
            if n > 1:
                self.suffix[n], self.first[n] = np.cumsum(new) - 1, np.flatnonzero(new)
        at = ordered(self.r[1:])
        self.context, self.contexts = {}, {}
        for n, new in enumerate(_changes([c[at] for c in self.r[1:]]), 2):
            self.context[n] = np.empty(len(at), np.int64)
            self.context[n][at] = np.cumsum(new) - 1
            self.contexts[n] = int(new.sum())
        self.begin = words.begin
        self.hot = words.hot[self.r[1][self.first[2]]]

    def counts(self, g: int) -> dict[int, tuple[np.ndarray, np.ndarray]]:
        """Of each n-gram the number of words before it (from order N: none) and its raw count, in the frame g."""
        mine = self.g == g
        out, seen = {}, None
        for n in range(self.order, 1, -1):
            c = np.bincount(self.suffix[n][mine], weights=self.times[mine], minlength=len(self.first[n])).astype(np.int64)
            k = c if seen is None else np.bincount(self.suffix[n][self.first[n + 1][seen]], minlength=len(c))
            if seen is not None:
                k = np.where(self.r[n - 1][self.first[n]] == self.begin, c, k)
            seen = c > 0
            out[n] = k, c
        return out

    def dropped(self, n: int) -> np.ndarray:
        """N-grams that begin with two markers."""
        at = self.first[n]
        return (self.r[n - 1][at] == self.begin) & (self.r[n - 2][at] == self.begin)


@dataclass
class Asked:
    """A model of the frame g. ``raw``: counts of all orders as they are; ``single``: n-grams that begin with two markers are left out."""

    g: int
    order: int
    interpolated: bool = True
    raw: bool = False
    single: bool = False
    d: dict[int, tuple[float, float, float]] = field(default_factory=dict)
    s1: int = 1
    b1: float = 1.0
    types: int = 0


@dataclass
class Shared:
    """What every part needs: of each frame the words' counts (distinct words before, raw), and the n-grams of hot words: key, words before, raw."""

    words: Words
    one: dict[int, tuple[np.ndarray, np.ndarray]]
    hot: dict[int, tuple[np.ndarray, np.ndarray, np.ndarray]]


def discount(a: np.ndarray, d: tuple[float, float, float]) -> np.ndarray:
    return np.array([0.0, *d])[np.minimum(a, 3)]


def sums(a: np.ndarray, group: np.ndarray, number: int, d: tuple[float, float, float]) -> tuple[np.ndarray, np.ndarray]:
    """Of each context the sum of its words' counts, and its backoff."""
    s = np.bincount(group, weights=a, minlength=number)
    m = [np.bincount(group[w], minlength=number) for w in (a == 1, a == 2, a >= 3)]
    with np.errstate(invalid="ignore", divide="ignore"):
        return s, (d[0] * m[0] + d[1] * m[1] + d[2] * m[2]) / s


def of_words(m: Asked, shared: Shared, r1: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Probabilities of single words, and whether the model lacks them."""
    a = shared.one[m.g][1 if m.order == 1 or m.raw else 0][r1]
    share = m.b1 / (m.types + 1)
    p = (a - discount(a, m.d[1])) / m.s1 + (share if m.interpolated else 0.0)
    return np.where(a > 0, p, share if m.interpolated else m.b1), a == 0


def _rescaled(b: np.ndarray, covered: np.ndarray) -> np.ndarray:
    with np.errstate(invalid="ignore", divide="ignore"):
        return np.where(covered == 1, 0.0, b / (1 - covered))


class Hot:
    """N-grams of two words whose first is hot, under a model: all words behind it are known here."""

    def __init__(self, m: Asked, shared: Shared):
        key, k, c = shared.hot[m.g]
        self.key, self.a = key, c if m.order == 2 or m.raw else k
        first, r1 = (key >> np.uint64(32)).astype(np.int64), (key & np.uint64(0xFFFFFFFF)).astype(np.int64)
        self.words, group = np.unique(first, return_inverse=True)
        self.s, b = sums(self.a, group, len(self.words), m.d[2])
        low, _ = of_words(m, shared, r1)
        share = (self.a - discount(self.a, m.d[2])) / self.s[group]
        self.p = share + b[group] * low if m.interpolated else share
        self.b = b if m.interpolated else _rescaled(b, np.bincount(group, weights=low, minlength=len(b)))


def probabilities(part: Part, m: Asked, shared: Shared, counts: dict, hot: Hot | None) -> dict[int, tuple]:
    """For each order from 2 on: whether each n-gram is in the model, its p, and whether each context is and its b."""
    low, _ = of_words(m, shared, part.r[0][part.first[2]])
    out = {}
    for n in range(2, m.order + 1):
        at = part.first[n]
        known = counts[n][1] > 0
        if m.single:
            known = known & ~part.dropped(n)
        a = counts[n][1 if n == m.order or m.raw else 0]
        group = part.context[n][at]
        s, b = sums(a[known], group[known], part.contexts[n], m.d[n])
        if n > 2:
            low = p[part.suffix[n - 1][at]]
        with np.errstate(invalid="ignore", divide="ignore"):
            p = (a - discount(a, m.d[n])) / s[group]
            covered = np.bincount(group[known], weights=low[known], minlength=len(b)) if not m.interpolated else None
            if m.interpolated:
                p = p + b[group] * low
            else:
                b = _rescaled(b, covered)
        there = s > 0
        if n == 2 and hot is not None and len(hot.key) and part.hot.any():
            mine = np.flatnonzero(part.hot)
            word = part.r[1][at[mine]].astype(np.uint64)
            key = (word << np.uint64(32)) | part.r[0][at[mine]].astype(np.uint64)
            where = np.minimum(np.searchsorted(hot.key, key), len(hot.key) - 1)
            known = known.copy()
            known[mine] = hot.key[where] == key
            p[mine] = hot.p[where]
            place = np.minimum(np.searchsorted(hot.words, word.astype(np.int64)), len(hot.words) - 1)
            there[group[mine]] = hot.words[place] == word.astype(np.int64)
            b[group[mine]] = hot.b[place]
        out[n] = known, p, there, b
    return out


def scores(part: Part, m: Asked, shared: Shared, tables: dict, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The probability of some windows' last words, and whether those are unknown."""
    p, oov = of_words(m, shared, part.r[0][rows])
    for n in range(2, m.order + 1):
        known, own, there, b = tables[n]
        i, j = part.suffix[n][rows], part.context[n][rows]
        p = np.where(known[i], own[i], np.where(there[j], b[j], 1.0) * p)
    return p, oov


# two readings -----------------------------------------------------------------------------------------


class Models:
    """Models of frames of sentences, to be asked for sums and for scores of held-out frames. ``training``, ``held_out``: frames by number; ``itemised``: held-out frames whose column ``item`` scores are summed by. ``texts``: ``told_words`` has the training frames' words as they are written. ``encoding``: what words go by, in ``blobs`` of the frames, if given, which are left."""

    def __init__(self, spark: SparkSession, training: Mapping[int, DataFrame], held_out: Mapping[int, DataFrame] | None = None, order: int = 5, itemised: tuple[int, ...] = (), rows: int = ROWS, texts: bool = False, encoding: str | None = None, blobs: TextBlobs | None = None):
        self.spark, self.order, self.frames, named = spark, max(2, order), list(training), None
        if encoding:
            given = blobs or TextBlobs(training, held_out or {})
            files, blobs = None if blobs else given.kept, given.kept if encoding == "text" else given.renamed(encoding)
            total = given.kept.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
        else:
            path = written(coded({**training, **(held_out or {})}, texts))
            files = blobs = spark.read.schema(_SHIPPED).parquet(path)
            blobs.kept_at = path
        release(spark)
        if encoding == "text":
            named, _, n = given.words
            hashes = np.arange(len(n), dtype=np.uint64)
        elif encoding == "dense32":
            n = given.dense()[1]
            hashes = np.arange(len(n), dtype=np.uint64)
        else:
            hashes, n = frequencies(blobs)
        ids = np.empty(len(hashes), np.uint32)
        ids[np.lexsort((hashes, -n))] = np.arange(len(hashes), dtype=np.uint32)
        if encoding == "dense32":  # they are numbers already
            ids = hashes.astype(np.uint32)
        hot = np.zeros(len(hashes) + 2, bool)
        hot[ids[n > rows]] = self.order > 2
        if not encoding:
            total = blobs.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
        self.words = Words(hashes, ids, hot, max(1, -(-total // rows)), named)
        if texts:
            self.told_words = written_words(spark.read.schema(f"{_SHIPPED}, words array<string>").parquet(path).where(F.col("g").isin(self.frames)))
        told = spark.sparkContext.broadcast(self.words)
        path = written(deal(blobs, told, self.order, itemised))
        release(spark, files)
        self.parts = spark.read.schema("part int, rows binary").parquet(path)
        self.parts.kept_at = path
        self._count(told)
        told.destroy()

    def _count(self, told) -> None:
        """The first reading: counts of counts of orders from 2 on, words' counts, n-grams of hot words."""
        order, frames = self.order, self.frames

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            words = told.value
            size = len(words.hot)
            one = {g: np.zeros((2, size), np.int64) for g in frames}
            hot = {g: [np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, np.int64)] for g in frames}
            coc = {g: np.zeros((2, 2, order + 1, 4), np.int64) for g in frames}
            for data in (x for batch in batches for x in batch.column("rows")):
                part = Part(data.as_py(), order, words)
                for g in frames:
                    counts = part.counts(g)
                    for n, kinds in counts.items():
                        for single in (0, 1):
                            mine = kinds[1] > 0
                            if single:
                                mine = mine & ~part.dropped(n)
                            if n == 2:
                                mine = mine & ~part.hot
                            for i, a in enumerate(kinds):
                                coc[g][single, i, n] += np.bincount(np.minimum(a[mine], 5), minlength=6)[1:5]
                    k, c = counts[2]
                    r1, r2 = part.r[0][part.first[2]], part.r[1][part.first[2]]
                    light, heavy = (c > 0) & ~part.hot, (c > 0) & part.hot
                    one[g][0] += np.bincount(r1[light], minlength=size)
                    one[g][1] += np.bincount(r1, weights=c, minlength=size).astype(np.int64)
                    if heavy.any():
                        key = (r2[heavy].astype(np.uint64) << np.uint64(32)) | r1[heavy].astype(np.uint64)
                        key, k, c = np.append(hot[g][0], key), np.append(hot[g][1], k[heavy]), np.append(hot[g][2], c[heavy])
                        (kept,), k = combined([key], k)
                        hot[g] = [kept, k, combined([key], c)[1]]
            for g in frames:
                whole = pack([one[g].reshape(-1)]), pack(hot[g]), pack([coc[g].reshape(-1)])
                yield pa.RecordBatch.from_arrays([pa.array([g], pa.int32()), *(pa.array([x], pa.binary()) for x in whole)], names=["g", "one", "hot", "coc"])

        size = len(self.words.hot)
        one = {g: np.zeros((2, size), np.int64) for g in frames}
        hot = {g: [np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, np.int64)] for g in frames}
        self.coc = {g: np.zeros((2, 2, order + 1, 4), np.int64) for g in frames}
        sums = keep(self.parts.select("rows").coalesce(TASKS).mapInArrow(_trimmed(run), "g int, one binary, hot binary, coc binary"))
        for r in sums.toLocalIterator():
            g = r["g"]
            one[g] += unpack(r["one"])[0].view(np.int64).reshape(2, size)
            self.coc[g] += unpack(r["coc"])[0].view(np.int64).reshape(self.coc[g].shape)
            key, k, c = unpack(r["hot"])
            key, k, c = np.append(hot[g][0], key), np.append(hot[g][1], k.astype(np.int64)), np.append(hot[g][2], c.astype(np.int64))
            (kept,), k = combined([key], k)
            hot[g] = [kept, k, combined([key], c)[1]]
            if len(kept) > MOST_HOT:
                raise TooLarge(f"more than {MOST_HOT} n-grams of hot words")
        release(self.spark, sums)
        for g in frames:
            one[g][0] += np.bincount((hot[g][0] & np.uint64(0xFFFFFFFF)).astype(np.int64), minlength=size)
            for i in (0, 1):
                self.coc[g][:, i, 2] += np.bincount(np.minimum(hot[g][1 + i], 5), minlength=6)[1:5]
                self.coc[g][:, i, 1] += np.bincount(np.minimum(one[g][i], 5), minlength=6)[1:5]
        self.shared = Shared(self.words, {g: (x[0], x[1]) for g, x in one.items()}, {g: tuple(x) for g, x in hot.items()})

    def ask(self, g: int, order: int | None = None, interpolated: bool = True, raw: bool = False, single: bool = False) -> Asked:
        """A model, with its discounts and the sums of the empty context."""
        m = Asked(g, order or self.order, interpolated, raw, single)
        kind = lambda n: 1 if raw or n == m.order else 0
        rows = [(n, *(int(x) for x in self.coc[g][int(single), kind(n), n])) for n in range(1, m.order + 1)]
        table = discounts.closed_form(self.spark.createDataFrame(rows, "n int, t1 long, t2 long, t3 long, t4 long"))
        m.d = {r["n"]: (r["d1"], r["d2"], r["d3"]) for r in table.collect()}
        a = self.shared.one[g][kind(1)]
        m.types = int((a > 0).sum())
        if m.types:
            d, m.s1 = m.d[1], int(a.sum())
            m.b1 = (d[0] * int((a == 1).sum()) + d[1] * int((a == 2).sum()) + d[2] * int((a >= 3).sum())) / m.s1
        return m

    def _read(self, asked: list[Asked], tell, schema: str) -> DataFrame:
        """``tell(part, tables, shared)`` of each part, where ``tables`` makes those of the model at a place."""
        return self.read(asked, lambda parts, told: (x for part, tables in parts for x in tell(part, tables, told)), schema)

    @cached_property
    def sent(self) -> Broadcast:
        """What every part needs, sent once for all readings."""
        return self.spark.sparkContext.broadcast(self.shared)

    def read(self, asked: list[Asked], tell: Callable[[Iterator, Shared], Iterator[pa.RecordBatch]], schema: str) -> DataFrame:
        """``tell(parts, shared)`` of all parts of a task, each with ``tables``."""
        shared, order = self.sent, self.order

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            told = shared.value
            hot = [Hot(m, told) if m.order > 1 and len(told.hot[m.g][0]) else None for m in asked]

            def parts() -> Iterator[tuple[Part, Callable]]:
                for data in (x for batch in batches for x in batch.column("rows")):
                    part = Part(data.as_py(), order, told.words)
                    counts = {g: part.counts(g) for g in {m.g for m in asked}}
                    yield part, lambda i: probabilities(part, asked[i], told, counts[asked[i].g], hot[i])  # noqa: B023

            yield from tell(parts(), told)

        return self.parts.select("rows").coalesce(TASKS).mapInArrow(_trimmed(run), schema)

    def summary(self, m: Asked) -> list[tuple[int, int, int, float]]:
        """``n, entries, contexts, sum of log10 p`` (none: null)."""

        def tell(part: Part, tables, told: Shared) -> Iterator[pa.RecordBatch]:
            for n, (known, p, there, _) in tables(0).items():
                if n == 2:  # those of hot words are counted where they are whole
                    known = known & ~part.hot
                    own = np.zeros(len(there), bool)
                    own[part.context[2][part.first[2][part.hot]]] = True
                    there = there & ~own
                yield pa.RecordBatch.from_pydict({"n": pa.array([n], pa.int32()), "entries": [int(known.sum())], "contexts": [int(there.sum())], "lp": [float(np.log10(p[known]).sum())]})

        read = self._read([m], tell, "n int, entries long, contexts long, lp double").groupBy("n").agg(F.sum("entries").alias("entries"), F.sum("contexts").alias("contexts"), F.sum("lp").alias("lp"))
        got = {r["n"]: [r["entries"], r["contexts"], r["lp"]] for r in read.collect()}
        got = {n: got.get(n, [0, 0, 0.0]) for n in range(2, m.order + 1)}
        if m.order > 1 and len(self.shared.hot[m.g][0]):
            hot = Hot(m, self.shared)
            got[2] = [got[2][0] + len(hot.key), got[2][1] + len(hot.words), got[2][2] + float(np.log10(hot.p).sum())]
        size = len(self.words.hot)
        p, _ = of_words(m, self.shared, np.append(np.flatnonzero(self.shared.one[m.g][1]), size - 1))  # no word is the begin marker, so that it stands for the unknown one
        got[1] = [m.types + 1, 0, float(np.log10(p).sum())]
        return [(n, got[n][0], got[n + 1][1] if n < m.order else 0, got[n][2] if got[n][0] else None) for n in range(1, m.order + 1)]

    def perplexities(self, asked: list[Asked], g: int, mixed: list[list[tuple[float, int]]] | None = None) -> DataFrame:
        """``i, n_tokens, n_oov, ppl, ppl_known`` of the held-out frame g under each model; or under each mixture, by shares and places of models."""
        mixed = mixed or [[(1.0, i)] for i in range(len(asked))]

        def tell(part: Part, tables, told: Shared) -> Iterator[pa.RecordBatch]:
            rows = np.flatnonzero(part.g == g)
            if not len(rows):
                return
            times, got = part.times[rows], [scores(part, m, told, tables(i), rows) for i, m in enumerate(asked)]
            out = []
            for i, mix in enumerate(mixed):
                lp = np.log10(sum(share * got[k][0] for share, k in mix)) * times
                oov = np.all([got[k][1] for _, k in mix], axis=0)
                out.append((i, int(times.sum()), int(times[oov].sum()), float(lp.sum()), float(lp[~oov].sum())))
            yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*out, strict=True), (pa.int32(), pa.int64(), pa.int64(), pa.float64(), pa.float64()), strict=True)], names=["i", "n_tokens", "n_oov", "all_log", "known_log"])

        sums = self._read(asked, tell, "i int, n_tokens long, n_oov long, all_log double, known_log double").groupBy("i").agg(*(F.sum(c).alias(c) for c in ("n_tokens", "n_oov", "all_log", "known_log")))
        rows = {r["i"]: tuple(r) for r in sums.collect()}
        table = self.spark.createDataFrame([rows.get(i, (i, None, 0, None, None)) for i in range(len(mixed))], "i int, n_tokens long, n_oov long, all_log double, known_log double")
        known = F.col("n_tokens") - F.col("n_oov")
        return table.select("i", "n_tokens", "n_oov", F.pow(F.lit(10.0), -F.col("all_log") / F.col("n_tokens")).alias("ppl"), F.when(known > 0, F.pow(F.lit(10.0), -F.col("known_log") / known)).alias("ppl_known"))

    def items(self, asked: list[Asked], g: int) -> DataFrame:
        """``item, x0, x1, ..``: log10 probabilities of the held-out frame's items under each model."""
        names = [f"x{i}" for i in range(len(asked))]

        def tell(part: Part, tables, told: Shared) -> Iterator[pa.RecordBatch]:
            rows = np.flatnonzero(part.g == g)
            if len(rows):
                item, at = np.unique(part.item[rows], return_inverse=True)
                lps = [np.bincount(at, weights=np.log10(scores(part, m, told, tables(i), rows)[0]) * part.times[rows]) for i, m in enumerate(asked)]
                yield pa.RecordBatch.from_arrays([pa.array(item.view(np.int64)), *map(pa.array, lps)], names=["item", *names])

        return self._read(asked, tell, ", ".join(["item long", *(f"{x} double" for x in names)])).groupBy("item").agg(*(F.sum(x).alias(x) for x in names))

    def released(self) -> None:
        if "sent" in vars(self):
            self.sent.destroy()
        release(self.spark, self.parts)
        _trim()


#: Tasks that read all parts; each holds the words' counts once.
TASKS = 24
