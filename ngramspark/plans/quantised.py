"""Sizes of the files and perplexities of a model in several storages, without a table of it.

A first reading of the parts (``asked``) gives the range of each order's logarithms, and
bounds that cut the suffix order into stretches of equal size. A second deals every entry
and every backoff to its stretch, where they are united, and where each storage's Parquet
files are encoded whole, as ``files.save_model`` lays them out, to be measured: words as
text in suffix order, numbers or codes. Nothing is left out, and no file stays.

The logarithm of a window's probability is a sum of values of the codebook. So perplexity
follows from how often each code is asked for, and from the mean of what lies in its bin.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import pyarrow.parquet as pq
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.quantize import Bins
from ..schemas import BEGIN, END, UNKNOWN, keys
from .asked import HELD, Asked, Models, Part, Shared, _changes, _stepped, _trimmed, _whole, of_words, ordered, pack, unpack
from .staging import keep, release

#: N-grams of the top order in a stretch, about, and of how many one is looked at to place the bounds (and for nothing else).
STRETCH, LOOKED = 1 << 20, 1 << 8
#: Kinds of numbers, and of rows that tell how often codes are asked for.
P, B, ASKED = 0, 1, 2


@dataclass
class Written:
    """Words in the order of their texts: the place of each number, the number at each place, the texts."""

    place: np.ndarray
    number: np.ndarray
    texts: pa.Array

    @classmethod
    def of(cls, models: Models) -> Written:
        words, (hashes, texts) = models.words, models.told_words
        texts = pa.concat_arrays([texts, pa.array([END, BEGIN, UNKNOWN], pa.string())])
        number = np.append(words.ids[np.searchsorted(words.hashes, hashes)], [words.end, words.begin, words.begin + 1]).astype(np.uint32)
        at = pc.sort_indices(texts)
        place = np.zeros(len(words.hot) + 1, np.uint32)
        number = number[at.to_numpy()]
        place[number] = np.arange(len(number))
        return cls(place, number, texts.take(at))

    def column(self, places: np.ndarray) -> pa.Array:
        there = np.zeros(len(self.texts), bool)
        there[places] = True
        to = (np.cumsum(there) - 1).astype(np.int32)
        return pa.DictionaryArray.from_arrays(pa.array(to[places]), self.texts.take(pa.array(np.flatnonzero(there))))


def _key(columns: list[np.ndarray]) -> np.ndarray:
    key = columns[0].astype(np.uint64) << np.uint64(32)
    return key | columns[1].astype(np.uint64) if len(columns) > 1 else key


def _log(x: np.ndarray) -> np.ndarray:
    with np.errstate(divide="ignore", invalid="ignore"):
        return np.log10(x)


def codes(bins: Bins, value: np.ndarray) -> np.ndarray:
    """As ``Bins.code``; where there is no value, what comes is of no use."""
    if not bins.width:
        return np.zeros(len(value), np.int32)
    with np.errstate(invalid="ignore"):
        at = np.floor((value - bins.low) / bins.width)
    return np.nan_to_num(np.clip(at, 0, bins.number - 1)).astype(np.int32)


@dataclass
class Book:
    """Bins of all storages, and the places of their codes in one array."""

    bits: tuple[int, ...]
    bins: dict[tuple[int, int, int], Bins]
    start: dict[tuple[int, int, int], int]
    size: int

    @classmethod
    def of(cls, bits: tuple[int, ...], low: np.ndarray, high: np.ndarray) -> Book:
        bins, start, size = {}, {}, 0
        for b in dict.fromkeys(bits):
            for n in range(1, len(low)):
                for kind in (P, B):
                    lo, hi = float(low[n, kind]), float(high[n, kind])
                    bins[b, n, kind] = Bins(lo, (hi - lo) / 2**b, 2**b) if lo <= hi else Bins()
                    start[b, n, kind], size = size, size + 2**b
        return cls(bits, bins, start, size)

    def add(self, to: np.ndarray, b: int, n: int, kind: int, code: np.ndarray, weights: np.ndarray | None = None) -> None:
        got = np.bincount(code, weights=weights, minlength=2**b)
        to[self.start[b, n, kind] : self.start[b, n, kind] + len(got)] += got.astype(to.dtype)


def _entries(part: Part, tables: dict, w: Written) -> Iterator[tuple[int, int, list[np.ndarray], np.ndarray]]:
    """``n, kind, places of r1 .. rn, values``: p of a part's n-grams of two words or more, and b of its contexts. What a hot word begins comes from several parts."""
    for n, (known, p, there, b) in tables.items():
        at = part.first[n][known]
        yield n, P, [w.place[c[at]] for c in part.r[:n]], p[known]
        some = np.zeros(part.contexts[n], np.int64)
        some[part.context[n]] = np.arange(len(part.context[n]))
        yield n - 1, B, [w.place[c[some[there]]] for c in part.r[1:n]], b[there]


def _stretch(bounds: np.ndarray, columns: list[np.ndarray]) -> np.ndarray:
    """The stretches that n-grams lie in; ``bounds`` are the first keys of all but the first."""
    return np.searchsorted(bounds, _key(columns), side="right")


def _ranges(models: Models, m: Asked, told_words: Broadcast) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The least and the greatest finite logarithm of each order and kind, and the bounds of the stretches."""
    order = m.order

    def widen(low: np.ndarray, high: np.ndarray, n: int, kind: int, values: np.ndarray) -> None:
        x = _log(values)
        x = x[np.isfinite(x)]
        if len(x):
            low[n, kind], high[n, kind] = min(low[n, kind], x.min()), max(high[n, kind], x.max())

    def tell(parts: Iterator, told: Shared) -> Iterator[pa.RecordBatch]:
        low, high, looked = np.full((order + 1, 2), np.inf), np.full((order + 1, 2), -np.inf), []
        for part, tables in parts:
            for n, kind, columns, values in _entries(part, tables(0), told_words.value):
                widen(low, high, n, kind, values)
                if (n, kind) == (order, P):
                    looked.append(_key([c[::LOOKED] for c in columns]))
        if looked:
            yield pa.RecordBatch.from_pydict({"low": [low.tobytes()], "high": [high.tobytes()], "looked": [pack([np.sort(np.concatenate(looked))])]})

    low, high, looked = np.full((order + 1, 2), np.inf), np.full((order + 1, 2), -np.inf), [np.zeros(0, np.uint64)]
    for r in models.read([m], tell, "low binary, high binary, looked binary").collect():
        low = np.minimum(low, np.frombuffer(r["low"]).reshape(low.shape))
        high = np.maximum(high, np.frombuffer(r["high"]).reshape(high.shape))
        looked.append(unpack(r["looked"])[0])
    p, _ = of_words(m, models.shared, _own_words(m, models.shared))
    widen(low, high, 1, P, p)
    every = max(1, STRETCH // LOOKED)
    return low, high, np.unique(np.sort(np.concatenate(looked))[every::every])


def _own_words(m: Asked, shared: Shared) -> np.ndarray:
    """Words of the model, and the begin marker, which as a word stands for the unknown one."""
    return np.append(np.flatnonzero(shared.one[m.g][0 if m.order > 1 else 1] > 0), shared.words.begin)


def _dealt(models: Models, m: Asked, held_out: int, told_words: Broadcast, bounds: np.ndarray, book: Book) -> DataFrame:
    """``stretch, n, kind, rows``: all entries and backoffs; at stretch -1 how often codes are asked for."""

    def send(held: dict) -> Iterator[pa.RecordBatch]:
        for n, kind in list(held):
            rows = held.pop((n, kind))
            columns, values = [np.concatenate([r[0][k] for r in rows]) for k in range(n)], np.concatenate([r[1] for r in rows])
            del rows
            at = ordered(columns)
            columns, values = [c[at] for c in columns], values[at]
            stretch = _stretch(bounds, columns)
            first = np.flatnonzero(np.append(True, stretch[1:] != stretch[:-1])) if len(stretch) else []
            for a, b in zip(first, np.append(first[1:], len(stretch)), strict=True):
                yield _row(int(stretch[a]), n, kind, pack([*_stepped([c[a:b] for c in columns]), values[a:b].view(np.uint64)]))

    def tell(parts: Iterator, told: Shared) -> Iterator[pa.RecordBatch]:
        held, size, asked = {}, 0, np.zeros(book.size, np.int64)
        for part, tables in parts:
            own = tables(0)
            lp, n_known = _ask(part, m, told, own, held_out, book, asked)
            if n_known:
                yield _row(-1, 0, ASKED, np.array([lp, n_known], np.float64).tobytes())
            for n, kind, columns, values in _entries(part, own, told_words.value):
                held.setdefault((n, kind), []).append((columns, values))
                size += len(values)
            if size >= HELD:
                yield from send(held)
                size = 0
        yield from send(held)
        if asked.any():
            yield _row(-1, 1, ASKED, pack([asked.view(np.uint64)]))

    return models.read([m], tell, "stretch int, n int, kind int, rows binary")


def _row(stretch: int, n: int, kind: int, rows: bytes) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([x], pa.int32()) for x in (stretch, n, kind)] + [pa.array([rows], pa.binary())], names=["stretch", "n", "kind", "rows"])


def _ask(part: Part, m: Asked, told: Shared, tables: dict, held_out: int, book: Book, asked: np.ndarray) -> tuple[float, int]:
    """Adds how often the held-out windows of known words ask for each code; their sum of log10 p as it is, and their number."""
    rows = np.flatnonzero(part.g == held_out)
    p, oov = of_words(m, told, part.r[0][rows])
    rows, p = rows[~oov], p[~oov]
    if not len(rows):
        return 0.0, 0
    # from the top order down: backoffs until an n-gram is known
    times, open_, lp = part.times[rows], np.ones(len(rows), bool), np.zeros(len(rows))

    def take(n: int, kind: int, who: np.ndarray, values: np.ndarray) -> None:
        x = _log(values)
        lp[who] += x
        for b in dict.fromkeys(book.bits):
            book.add(asked, b, n, kind, codes(book.bins[b, n, kind], x), times[who])

    for n in range(m.order, 1, -1):
        known, own, there, b = tables[n]
        i, j = part.suffix[n][rows], part.context[n][rows]
        found, behind = open_ & known[i], open_ & ~known[i] & there[j]
        take(n, P, found, own[i[found]])
        take(n - 1, B, behind, b[j[behind]])
        open_ &= ~found
    take(1, P, open_, p[open_])
    return float((lp * times).sum()), int(times.sum())


def saved(columns: dict[str, pa.Array]) -> pa.Buffer:
    """A Parquet file, as the session's writer compresses it."""
    sink = pa.BufferOutputStream()
    pq.write_table(pa.table(columns), sink, compression="zstd", compression_level=3, store_schema=False)
    return sink.getvalue()


def stored(n: int, columns: list[np.ndarray], lp: np.ndarray, p: np.ndarray, lb: np.ndarray, b: np.ndarray, w: Written, book: Book, unknown: int) -> Iterator[tuple[int, dict[str, pa.Array], dict[int, np.ndarray]]]:
    """For each storage (64: as it is) the columns of a stretch's entries of one order, and their codes."""
    words = {k: w.column(c) for k, c in zip(keys(n), columns, strict=True)}
    no_p, no_b = np.isnan(p), np.isnan(b)
    yield 64, words | {"p": pa.array(p, mask=no_p), "b": pa.array(b, mask=no_b)}, {}
    for bits in book.bits:
        own = {P: codes(book.bins[bits, n, P], lp), B: codes(book.bins[bits, n, B], lb)}
        if n == 1:
            own[P][columns[0] == unknown] = -1
        yield bits, words | {"p_code": pa.array(own[P], mask=no_p), "b_code": pa.array(own[B], mask=no_b)}, own


def _measured(dealt: DataFrame, told_words: Broadcast, shared: Broadcast, m: Asked, bounds: np.ndarray, book: Book, save=lambda data, *_: data.size) -> DataFrame:
    """One row of each task: ``sizes`` of the storages' files and the number of entries; ``sums, numbers`` of the logarithms in each bin; what else came, as it is."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        w, told = told_words.value, shared.value
        unknown = int(w.place[told.words.begin + 1])
        sizes, sums, numbers, asked, lp = np.zeros(len(book.bits) + 2, np.int64), np.zeros(book.size), np.zeros(book.size, np.int64), np.zeros(book.size, np.int64), np.zeros(2)
        of_place = _stretch(bounds, [np.arange(len(w.texts))])
        known = np.zeros(len(w.place), bool)
        known[_own_words(m, told)[:-1]] = True
        known[told.words.begin + 1] = True

        def close(stretch: int, held: dict) -> None:
            places = np.arange(np.searchsorted(of_place, stretch), np.searchsorted(of_place, stretch, side="right"))
            places = places[known[w.number[places]]]
            number = np.minimum(w.number[places], told.words.begin)
            held.setdefault((1, P), []).append(([places.astype(np.uint32)], of_words(m, told, number)[0]))
            for n in range(1, m.order + 1):
                p, b = held.pop((n, P), []), held.pop((n, B), [])
                columns = [np.concatenate([x[0][k] for x in (*p, *b)] or [np.zeros(0, np.uint32)]) for k in range(n)]
                if not len(columns[0]):
                    continue
                n_p = sum(len(x[1]) for x in p)
                values = np.full((2, len(columns[0])), np.nan)
                values[P, :n_p] = np.concatenate([x[1] for x in p] or [np.zeros(0)])
                values[B, n_p:] = np.concatenate([x[1] for x in b] or [np.zeros(0)])
                del p, b
                at = ordered(columns)
                columns = [c[at] for c in columns]
                *_, new = _changes(columns)
                first = np.flatnonzero(new)
                columns, values = [c[first] for c in columns], [np.fmax.reduceat(v[at], first) for v in values]
                logs = [_log(v) for v in values]
                sizes[-1] += len(first)
                for i, (bits, table, own) in enumerate(stored(n, columns, logs[P], values[P], logs[B], values[B], w, book, unknown)):
                    sizes[i] += save(saved(table), bits, n, stretch)
                    for kind, code in own.items():
                        fine = np.isfinite(logs[kind]) & (code >= 0)
                        book.add(sums, bits, n, kind, code[fine], logs[kind][fine])
                        book.add(numbers, bits, n, kind, code[fine])

        at, held = None, {}
        for batch in batches:
            for stretch, n, kind, rows in zip(*(batch.column(k).to_pylist() for k in ("stretch", "n", "kind")), batch.column("rows"), strict=True):
                if kind == ASKED:
                    if n:
                        asked += unpack(rows.as_py())[0].view(np.int64)
                    else:
                        lp += np.frombuffer(rows.as_py())
                    continue
                if stretch != at and at is not None:
                    close(at, held)
                    held = {}
                at = stretch
                if n:
                    got = unpack(rows.as_py())
                    held.setdefault((n, kind), []).append((_whole(got[:-1]), got[-1].view(np.float64)))
        if at is not None:
            close(at, held)
        data = {"sizes": sizes.tobytes(), "lp": lp.tobytes(), "sums": pack([sums.view(np.uint64)]), "numbers": pack([numbers.view(np.uint64)]), "asked": pack([asked.view(np.uint64)])}
        yield pa.RecordBatch.from_arrays([pa.array([x], pa.binary()) for x in data.values()], names=list(data))

    return dealt.mapInArrow(_trimmed(run), "sizes binary, lp binary, sums binary, numbers binary, asked binary")


def sizes_and_perplexities(models: Models, g: int, held_out: int, bits: tuple[int, ...], save=lambda data, *_: data.size) -> list[tuple[int, float, float | None]]:
    """``bits, bytes_per_gram, ppl_known`` of the model of the frame g, as it is (64 bits) and quantised. ``models``: made with ``texts``. ``save(data, bits, n, stretch)`` gets each file and gives its size."""
    spark, m = models.spark, models.ask(g)
    told_words = spark.sparkContext.broadcast(Written.of(models))
    low, high, bounds = _ranges(models, m, told_words)
    book, number = Book.of(bits, low, high), len(bounds) + 1
    every = spark.createDataFrame([(i, 0, P, b"") for i in range(number)], "stretch int, n int, kind int, rows binary")  # a stretch may hold words alone
    rows = _dealt(models, m, held_out, told_words, bounds, book).unionByName(every).repartitionById(number, F.greatest("stretch", F.lit(0))).sortWithinPartitions("stretch")
    told = keep(_measured(rows, told_words, models.sent, m, bounds, book, save))
    told_words.unpersist()
    models.released()
    sizes, lp = np.zeros(len(bits) + 2, np.int64), np.zeros(2)
    sums, numbers, asked = np.zeros(book.size), np.zeros(book.size, np.int64), np.zeros(book.size, np.int64)
    for r in told.toLocalIterator():
        sizes += np.frombuffer(r["sizes"], np.int64)
        lp += np.frombuffer(r["lp"])
        sums += unpack(r["sums"])[0].view(np.float64)
        numbers += unpack(r["numbers"])[0].view(np.int64)
        asked += unpack(r["asked"])[0].view(np.int64)
    release(spark, told)
    # a bin without a finite value has no mean, and is no factor
    logs = asked * np.divide(sums, numbers, out=np.zeros(book.size), where=numbers > 0)
    total = {b: sum(logs[at : at + 2**b].sum() for (x, _, _), at in book.start.items() if x == b) for b in bits} | {64: lp[0]}
    ppl = {b: math.pow(10.0, -x / lp[1]) if lp[1] else None for b, x in total.items()}
    return [(b, float(sizes[i] / sizes[-1]), ppl[b]) for i, b in enumerate((64, *bits))]
