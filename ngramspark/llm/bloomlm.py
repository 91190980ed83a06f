"""Language-model scoring with a log-frequency Bloom filter.

Word pairs of the training documents are counted exactly, and their counts quantised
to levels that grow by a quarter. A pair of level q is put into a Bloom filter q + 1
times, once with each level up to q; probing level after level until a miss gives
the quantised count back. Counts are never undervalued by more than a level, and
overvalued only where probes collide: ``BITS`` bits for each entry and ``HASHES``
probes let one unseen pair in 600 pass for seen.

The score of a word after another is

    seen pair      count / (c(u) + m(u))
    unseen pair    m(u) / (c(u) + m(u)) * base probability of the word

with m(u) = SPREAD * c(u) ** GROWTH, which is at most one in sum over all words (for
exact counts). It is a sum of terms of one pair and of terms of one word. Terms of a
pair need the filter alone. Terms of a word need its exact count: those of up to
``HOT`` frequent words are broadcast, those of the others come by a join.

The filter is built in segments, one task for each from its own pairs, and each as
large as its pairs need; segments grow in number with the training tokens. A filter
of up to ``MOST_BYTES`` is broadcast, and texts are scored where they are read. A
larger one stays where it is: texts are put into blocks, the distinct pairs of a block
go to their segments once, in order and as the steps between them, and a byte for each
comes back to the block. The same pairs build a segment and are probed in it. Both ways
give the same scores; the second broadcasts no more than the frequent words.

Defined results: a null or empty text is the end token alone; a document without id
counts as training; rows of one id are scored each, equal rows alike; without
training tokens every word has the base probability of the unknown word; other
columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .frames import spool
from .words import Words, chunks, hashes, mix, release

#: No word holds a line break, so the end of a text can't be taken for one.
END = "\n"
HOT = 1 << 18
#: Bits of the filter for each entry, and probes: one in 600 entries that aren't there is found.
BITS, HASHES = 14, 7
#: The largest filter that is broadcast.
MOST_BYTES = 256 << 20
#: Training tokens of a segment, and segments at least.
SEGMENT_TOKENS, SEGMENTS = 1 << 21, 64
#: Bytes of text handled at once, and what a task holds to combine equal tokens before the exchange.
CHUNK, HELD = 1 << 20, 1 << 21
#: Bytes of text of a block, whose distinct pairs travel together.
BLOCK = 1 << 22
SPREAD, GROWTH = 4.0, 0.8

_END_HASH, _PAIR = np.uint64(0xA24BAED4963EE407), np.uint64(0x9FB21C651E98DF25)


def levels(most: int = 1 << 40) -> np.ndarray:
    """The counts that are told apart: whole numbers, each about a quarter above the one before."""
    out = [1]
    while out[-1] < most:
        out.append(max(out[-1] + 1, out[-1] * 5 // 4))
    return np.array(out, np.int64)


LEVELS = levels()


class Tokens:
    """Lower-cased words of a chunk with an end token behind each row's."""

    def __init__(self, texts: pa.Array):
        w = Words(texts, lower=True)
        n = len(w.first) - 1
        self.vocabulary, self.end = w.vocabulary, len(w.vocabulary)
        self.row = np.repeat(np.arange(n), np.diff(w.first) + 1)
        self.code = np.full(len(w) + n, self.end, np.int64)
        self.code[np.arange(len(w)) + w.rows()] = w.codes
        # the word before: at a row's head the end token, as it stands before any text
        self.before = np.append(self.end, self.code[:-1])[: len(self.code)]
        self.hashes = hashes(pa.concat_arrays([self.vocabulary, pa.array([END], pa.large_string())]))
        own = np.append(self.hashes[:-1], _END_HASH)
        self.pair = mix(own[self.before] * _PAIR + own[self.code]) >> np.uint64(16)  # 48 bits, some four bytes when they travel in order


def _start(pairs: np.ndarray, level: int) -> tuple[np.ndarray, np.ndarray]:
    """Where each pair's probes at a level begin, and the step from one to the next."""
    x = mix(pairs + np.uint64((level + 1) * 0x9E3779B97F4A7C15 % 2**64))
    return x, (x >> np.uint64(32)) | np.uint64(1)


def _bit(x: np.ndarray, bits: np.ndarray | np.uint64) -> np.ndarray:
    """The bit of a probe within a segment of so many bits (under 2 ** 32)."""
    return (((x & np.uint64(0xFFFFFFFF)) * bits) >> np.uint64(32)).view(np.int64)


def _segment(pairs: np.ndarray, segments: int) -> np.ndarray:
    """Ranges of pairs of 48 bits: pairs in order are in order of their segments."""
    return ((((pairs >> np.uint64(16)) & np.uint64(0xFFFFFFFF)) * np.uint64(segments)) >> np.uint64(32)).astype(np.int64)


def build_segment(pairs: np.ndarray, counts: np.ndarray, bits: int = BITS) -> bytes:
    """The filter of some pairs with their counts, of ``bits`` bits for each level of each."""
    top = np.searchsorted(LEVELS, counts, side="right")
    size = max(64, -(-int(top.sum()) * bits // 8) * 8)
    data = np.zeros(size, bool)
    level = 0
    while len(pairs):
        x, step = _start(pairs, level)
        for _ in range(HASHES):
            data[_bit(x, np.uint64(size))] = True
            x += step
        level += 1
        pairs, top = pairs[top > level], top[top > level]
    return np.packbits(data, bitorder="little").tobytes()


class FrequencyFilter:
    """All segments, one behind the other: ``starts`` has where each begins, and the end."""

    def __init__(self, data: np.ndarray, starts: np.ndarray):
        self.data, self.starts, self.bits = data, starts, (np.diff(starts) * 8).astype(np.uint64)

    def counts(self, pairs: np.ndarray) -> np.ndarray:
        """The quantised counts of the pairs (0: unseen)."""
        found = np.zeros(len(pairs), np.int64)
        segment = _segment(pairs, len(self.bits))
        order = np.argsort(segment, kind="stable")  # one segment after the other, which the processor's cache may hold
        order = order[self.bits[segment[order]] > 0]  # no training pair is in an empty segment
        left, bits, start = pairs[order], self.bits[segment[order]], self.starts[segment[order]]
        for q, value in enumerate(LEVELS):
            x, step = _start(left, q)
            alive = np.ones(len(left), bool)
            for _ in range(HASHES):
                at = _bit(x, bits)
                alive &= (self.data[start + (at >> 3)] >> (at & 7).astype(np.uint8)) & 1 == 1
                x += step
                if np.count_nonzero(alive) < 0.75 * len(alive):  # most misses end at the first probes
                    order, left, bits, start, x, step = (v[alive] for v in (order, left, bits, start, x, step))
                    alive = np.ones(len(left), bool)
            order, left, bits, start = (v[alive] for v in (order, left, bits, start))
            if not len(left):
                break
            found[order] = value
        return found


class _Hot:
    """Places of the frequent words: found by hash, and taken where the word is the same. A word that isn't found counts as not frequent."""

    def __init__(self, words: pa.Array):
        self.words, own = words, hashes(words)
        self.order = np.argsort(own)
        self.hashes = own[self.order]

    def places(self, words: pa.Array, own: np.ndarray) -> np.ndarray:
        """Of each word with its hash its place, or -1."""
        out = np.full(len(words), -1, np.int64)
        if not len(self.hashes):
            return out
        at = np.minimum(np.searchsorted(self.hashes, own), len(self.hashes) - 1)
        hit = np.flatnonzero(self.hashes[at] == own)
        place = self.order[at[hit]]
        same = pc.equal(words.take(pa.array(hit)), self.words.take(pa.array(place))).to_numpy(zero_copy_only=False)
        out[hit[same]] = place[same]
        return out


def _add_up(words: list[pa.Table]) -> pa.Table:
    return pa.concat_tables(words).group_by("word").aggregate([("n", "sum")]).rename_columns(["word", "n"])


def _words(docs: DataFrame) -> DataFrame:
    """``word, c``: exact counts of the tokens."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0
        for b in chunks(batches, "text", CHUNK):
            t = Tokens(b.column("text"))
            n = pa.array(np.bincount(t.code, minlength=t.end + 1))
            held.append(pa.table([pa.concat_arrays([t.vocabulary.cast(pa.string()), pa.array([END])]), n], ["word", "n"]).filter(pc.field("n") > 0))
            size += held[-1].num_rows
            if size > HELD // 8:
                held = [_add_up(held)]
                size = held[0].num_rows
                if size > HELD // 16:  # most are different words: nothing is won by holding more
                    yield from held[0].to_batches(1 << 16)
                    held, size = [], 0
        if held:
            yield from _add_up(held).to_batches(1 << 16)

    return docs.select("text").mapInArrow(run, "word string, n long").groupBy("word").agg(F.sum("n").alias("c"))


def _combine(pairs: np.ndarray, counts: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Distinct pairs, in order, with their counts added up."""
    if counts is None:
        return np.unique(pairs, return_counts=True)
    order = np.argsort(pairs)
    pairs, counts = pairs[order], counts[order]
    first = np.flatnonzero(np.append(True, pairs[1:] != pairs[:-1])[: len(pairs)])
    return pairs[first], np.add.reduceat(counts, first) if len(first) else counts


_PACKED = ["steps", "far", "counts", "large"]
_BLOB = "segment int, " + ", ".join(f"{k} binary" for k in _PACKED)


def _pack(pairs: np.ndarray, counts: np.ndarray) -> list[bytes]:
    """Distinct pairs in order, as the steps from one to the next: four bytes for each, two more that are mostly zero; one for its count, four more for a count of over 254."""
    step, large = np.diff(pairs, prepend=np.uint64(0)), counts > 254
    return [x.tobytes() for x in (step.astype("<u4"), (step >> np.uint64(32)).astype("<u2"), np.where(large, 255, counts).astype(np.uint8), counts[large].astype("<u4"))]


def _unpack(steps: bytes, far: bytes, counts: bytes, large: bytes) -> tuple[np.ndarray, np.ndarray]:
    step = np.frombuffer(far, "<u2").astype(np.uint64) << np.uint64(32) | np.frombuffer(steps, "<u4").astype(np.uint64)
    n = np.frombuffer(counts, np.uint8).astype(np.int64)
    n[n == 255] = np.frombuffer(large, "<u4")
    return np.cumsum(step, dtype=np.uint64), n


def _blobs(pairs: np.ndarray, counts: np.ndarray, segments: int, block: int | None = None) -> Iterator[pa.RecordBatch]:
    """Distinct pairs in order as rows of ``_BLOB``, one for each segment; with a block, its number stands in front."""
    segment = _segment(pairs, segments)
    first = np.flatnonzero(np.append(True, segment[1:] != segment[:-1])[: len(pairs)])
    ends = np.append(first[1:], len(pairs))
    for at in range(0, len(first), 64):
        rows = [_pack(pairs[i:j], counts[i:j]) for i, j in zip(first[at : at + 64], ends[at : at + 64], strict=True)]
        columns = [pa.array(segment[first[at : at + 64]], pa.int32()), *(pa.array(x, pa.binary()) for x in zip(*rows, strict=True))]
        if block is not None:
            columns.insert(0, pa.array([block] * len(rows), pa.int64()))
        yield pa.RecordBatch.from_arrays(columns, ["block"] * (block is not None) + ["segment", *_PACKED])


def _filter(docs: DataFrame, segments: int, bits: int) -> DataFrame:
    """``segment, data``: the filter's segments, each from its own pairs. Pairs travel packed, a row for each segment and each stretch of text that a task has combined."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def flush() -> Iterator[pa.RecordBatch]:
            yield from _blobs(*_combine(np.concatenate(held)), segments)

        held, size = [], 0
        for b in chunks(batches, "text", CHUNK):
            held.append(Tokens(b.column("text")).pair)
            size += len(held[-1])
            if size > HELD:
                yield from flush()
                held, size = [], 0
        if size:
            yield from flush()

    def build(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pairs, counts, fresh = [], [], 0
        for b in batches:
            for row in zip(*(b.column(k).to_pylist() for k in _PACKED), strict=True):
                p, c = _unpack(*row)
                pairs.append(p)
                counts.append(c)
                fresh += len(p)
                if fresh > HELD // 2:  # what is held are distinct pairs and a bounded rest
                    p, c = _combine(np.concatenate(pairs), np.concatenate(counts))
                    pairs, counts, fresh = [p], [c], 0
        if pairs:
            pair, n = _combine(np.concatenate(pairs), np.concatenate(counts))
            segment = _segment(pair, segments)
            for s in np.unique(segment):
                own = segment == s
                yield pa.RecordBatch.from_arrays([pa.array([s], pa.int64()), pa.array([build_segment(pair[own], n[own], bits)], pa.binary())], ["segment", "data"])

    packed = docs.select("text").mapInArrow(count, _BLOB)
    return packed.repartition(segments, "segment").mapInArrow(build, "segment long, data binary")


def load(built: DataFrame, segments: int) -> FrequencyFilter:
    """The whole filter, which its caller has found to be small enough; it comes partition by partition."""
    sizes = dict(built.select("segment", F.length("data")).collect())
    starts = np.zeros(segments + 1, np.int64)
    np.cumsum([sizes.get(s, 0) for s in range(segments)], out=starts[1:])
    data = np.zeros(starts[-1], np.uint8)
    for r in built.toLocalIterator():
        data[starts[r["segment"]] : starts[r["segment"] + 1]] = np.frombuffer(r["data"], np.uint8)
    return FrequencyFilter(data, starts)


def _blocks(texts: DataFrame) -> DataFrame:
    """``block, rows``: the texts in blocks, each a compressed Arrow stream. They are kept, as pairs are asked for and answered by block."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        task = TaskContext.get().partitionId()
        for i, b in enumerate(chunks(batches, "text", BLOCK)):
            sink = pa.BufferOutputStream()
            with pa.ipc.new_stream(sink, b.schema, options=pa.ipc.IpcWriteOptions(compression="zstd")) as out:
                out.write_batch(b)
            yield pa.RecordBatch.from_arrays([pa.array([task << 32 | i]), pa.array([sink.getvalue().to_pybytes()], pa.binary())], ["block", "rows"])

    return spool(texts.mapInArrow(run, "block long, rows binary"))


def _opened(rows: bytes) -> pa.RecordBatch:
    return pa.ipc.open_stream(rows).read_next_batch()


def _answers(blocks: DataFrame, segments: int, bits: int) -> DataFrame:
    """``block, found``: for each block its segments with a byte for each of its distinct pairs in order, 0 for an unseen one and else its level, from 1. Each segment is built from the pairs of training rows that come to it, and then probed."""

    def ask(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for block, rows in zip(batch.column("block").to_pylist(), batch.column("rows"), strict=True):
                b = _opened(rows.as_py())
                t = Tokens(b.column("text"))
                own = ~b.column("held_out").to_numpy(zero_copy_only=False)[t.row]
                pair, at = np.unique(t.pair, return_inverse=True)
                yield from _blobs(pair, np.bincount(at[own], minlength=len(pair)), segments, block)

    def answer(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, list] = {}
        for batch in batches:
            for segment, *row in zip(*(batch.column(k).to_pylist() for k in ("segment", "block", *_PACKED)), strict=True):
                held.setdefault(segment, []).append(row)
        while held:
            segment, rows = held.popitem()
            pairs, counts = zip(*(_unpack(*row[1:]) for row in rows), strict=True)
            ends = np.cumsum([0, *map(len, pairs)])
            distinct, at = np.unique(np.concatenate(pairs), return_inverse=True)
            n = np.bincount(at, np.concatenate(counts), len(distinct)).astype(np.int64)
            trained = n > 0
            level = np.zeros(len(distinct), np.uint8)
            if trained.any():
                data = np.frombuffer(build_segment(distinct[trained], n[trained], bits), np.uint8)
                own = FrequencyFilter(data, np.array([0, len(data)]))
                for i in range(0, len(distinct), 1 << 18):
                    level[i : i + (1 << 18)] = np.searchsorted(LEVELS, own.counts(distinct[i : i + (1 << 18)]), side="right")
            level = level[at]
            for i in range(0, len(rows), 256):
                some = range(i, min(i + 256, len(rows)))
                yield pa.RecordBatch.from_arrays([pa.array([rows[k][0] for k in some], pa.int64()), pa.array([segment] * len(some), pa.int32()), pa.array([level[ends[k] : ends[k + 1]].tobytes() for k in some], pa.binary())], ["block", "segment", "levels"])
        release()

    asked = blocks.mapInArrow(ask, "block long, " + _BLOB).repartition(segments, "segment")
    return asked.mapInArrow(answer, "block long, segment int, levels binary").groupBy("block").agg(F.collect_list(F.struct("segment", "levels")).alias("found"))


def _told(found: list[dict], pairs: int) -> np.ndarray:
    """The counts of a block's distinct pairs in order."""
    level = np.frombuffer(b"".join(x["levels"] for x in sorted(found or [], key=lambda x: x["segment"])), np.uint8)
    if len(level) != pairs:
        raise ValueError("a block has lost answers")
    return np.append(0, LEVELS)[level]


def _word_terms(c, n: float, v: float):
    """Of a word with count c: log10 of its base probability, of c + m, of m."""
    base = np.log10((c + 0.5) / (n + 0.5 * (v + 1)))
    m = SPREAD * np.maximum(c, 1) ** GROWTH
    return base, np.log10(c + m), np.log10(m)


def _sql_terms(c: Column, n: int, v: int) -> tuple[Column, Column, Column]:
    m = F.lit(SPREAD) * F.pow(F.greatest(c, F.lit(1)), F.lit(GROWTH))
    return F.log10((c + 0.5) / F.lit(n + 0.5 * (v + 1))), F.log10(c + m), F.log10(m)


_PART = "key_a long, key_b long, doc_id long, held_out boolean, word string, heads long, copies long, tokens long, tf int, unseen int, unseen_next int, base double, score double, known long"
_NAMES = [x.split()[0] for x in _PART.split(", ")]


def _scored(docs: DataFrame, filter_, hot, n: int, v: int) -> DataFrame:
    """Rows to be summed: one for each document with what the worker knows, one for each of its words that isn't hot. ``filter_``: broadcast, or None if ``docs`` are blocks with their answers."""

    def opened(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[pa.RecordBatch, list | None]]:
        if filter_:
            for b in chunks(batches, "text", CHUNK):
                yield b, None
        else:
            for b in batches:
                for k in range(b.num_rows):
                    yield _opened(b.column("rows")[k].as_py()), b.column("found")[k].as_py()
            release()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        frequent = pa.ipc.open_stream(hot.value).read_all().combine_chunks()
        column = frequent.column("word").cast(pa.large_string())
        words = _Hot(column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column)
        base, both, spread = (np.append(x, 0.0) for x in _word_terms(frequent.column("c").to_numpy().astype(np.float64), n, v))
        for b, found in opened(batches):
            t = Tokens(b.column("text"))
            rows = b.num_rows
            distinct, inverse = np.unique(t.pair, return_inverse=True)  # frequent pairs have many levels to probe
            found = (filter_.value.counts(distinct) if filter_ else _told(found, len(distinct)))[inverse]
            seen, unseen = np.flatnonzero(found > 0), np.flatnonzero(found == 0)
            score = np.bincount(t.row[seen], np.log10(found[seen]), rows).astype(np.float64)
            place = words.places(pa.concat_arrays([t.vocabulary, pa.array([END], pa.large_string())]), t.hashes)
            hot_here = place[t.code]
            score += np.bincount(t.row[unseen], base[hot_here[unseen]], rows)
            score += np.bincount(t.row[unseen], spread[place[t.before[unseen]]], rows)
            score -= np.bincount(t.row, both[hot_here], rows)  # the words before are the row's tokens, each once
            base_sum = np.bincount(t.row, base[hot_here], rows).astype(np.float64)
            known = np.bincount(t.row, hot_here >= 0, rows).astype(np.int64)
            tokens = np.bincount(t.row, minlength=rows)
            # no word looks like these, so that they spread over the join's tasks
            alone = pa.array([f"{END}{i}" for i in b.column("key_a").to_pylist()])
            none, one = np.zeros(rows, np.int32), np.ones(rows, np.int64)
            yield _rows(b.column("key_a"), b.column("key_b"), b.column("doc_id"), b.column("held_out"), alone, one, b.column("copies"), tokens, none, none, none, base_sum, score, known)
            # words that aren't hot: how often each row has them, unseen after their word before, unseen before their next
            wide = t.end + 1
            cold = place < 0
            parts = [(t.row * wide + t.code)[cold[t.code]]]
            parts.append((t.row * wide + t.code)[unseen[cold[t.code[unseen]]]])
            last = unseen[cold[t.before[unseen]]]
            parts.append(t.row[last] * wide + t.before[last])
            key, what = np.concatenate(parts), np.repeat(np.arange(3), [len(x) for x in parts])
            who, inverse = np.unique(key, return_inverse=True)
            three = [np.bincount(inverse[what == k], minlength=len(who)).astype(np.int32) for k in range(3)]
            zero = np.zeros(len(who))
            whole = zero.astype(np.int64)
            row = pa.array(who // wide)
            told = pa.concat_arrays([t.vocabulary, pa.array([END], pa.large_string())]).take(pa.array(who % wide)).cast(pa.string())
            yield _rows(b.column("key_a").take(row), b.column("key_b").take(row), pa.nulls(len(who), pa.int64()), pa.nulls(len(who), pa.bool_()), told, whole, whole, whole, *three, zero, zero, whole)

    return docs.mapInArrow(run, _PART)


def _rows(*columns) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([x if isinstance(x, pa.Array) else pa.array(x) for x in columns], _NAMES)


def held_out(doc_id: Column) -> Column:
    """Whether a document is kept from training: its id's checksum modulo 5 is 1."""
    return F.coalesce(F.crc32(doc_id.cast("string")) % 5 == 1, F.lit(False))


def _frequent(counts: DataFrame, most: int) -> bytes:
    """The most frequent words, ``most`` or fewer: all above a count, which a histogram of counts by their logarithm tells. As an Arrow stream."""
    step = F.floor(F.log2("c") * 16).cast("int")
    least, total = 0, 0
    for r in sorted(counts.groupBy(step.alias("step")).count().collect(), reverse=True):  # 16 for each doubling
        total += r["count"]
        if total > most:
            least = r["step"] + 1
            break
    got = counts.filter(step >= least).select("word", "c").toArrow()
    sink = pa.BufferOutputStream()
    with pa.ipc.new_stream(sink, got.schema) as out:
        out.write_table(got)
    return sink.getvalue().to_pybytes()


def score(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", bits: int = BITS, most_bytes: int = MOST_BYTES, hot_words: int = HOT, segment_tokens: int = SEGMENT_TOKENS) -> DataFrame:
    """``doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score`` for every document."""
    context = docs.sparkSession.sparkContext
    own = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text")).withColumn("held_out", held_out(F.col("doc_id")))
    train = own.filter(~F.col("held_out"))
    counts = spool(_words(train))
    n, v = counts.agg(F.coalesce(F.sum("c"), F.lit(0)), F.count("*")).first()
    hot = context.broadcast(_frequent(counts, hot_words))
    segments = max(SEGMENTS, -(-n // segment_tokens))
    # rows are told apart by 128 bits over id and text, which every pass and retry makes alike
    keyed = own.withColumns({k: F.xxhash64(F.lit(seed), F.col("doc_id").isNull(), "doc_id", F.col("text").isNull(), "text") for k, seed in (("key_a", 1), ("key_b", 2))}).withColumn("copies", F.lit(1).cast("long"))
    if n * bits // 8 + 8 * segments <= most_bytes:  # no pair has more levels than occurrences
        built = spool(_filter(train, segments, bits))
        parts = _scored(keyed, context.broadcast(load(built, segments)), hot, n, v)
    else:
        blocks = _blocks(keyed)
        parts = _scored(blocks.join(_answers(blocks, segments, bits), "block", "left").select("rows", "found"), None, hot, n, v)
    tail = counts.select(F.col("word").alias("known_word"), "c")
    joined = parts.join(tail, F.col("word") == F.col("known_word"), "left")
    base, both, spread = _sql_terms(F.coalesce("c", F.lit(0)), n, v)
    summed = joined.groupBy("key_a", "key_b").agg(
        F.max("doc_id").alias("doc_id"),
        F.max("held_out").alias("held_out"),
        F.sum("heads").alias("heads"),
        F.sum("copies").alias("copies"),
        F.sum("tokens").alias("tokens"),
        F.sum(F.col("known") + F.when(F.col("c") > 0, F.col("tf")).otherwise(F.lit(0))).alias("known"),
        F.sum(F.col("base") + F.when(F.col("tf") > 0, F.col("tf") * base).otherwise(F.lit(0.0))).alias("base_score"),
        F.sum(F.col("score") + F.col("unseen") * base - F.col("tf") * both + F.col("unseen_next") * spread).alias("score"),
    )
    # equal rows were added up: each gets its share
    block = 1 << 16
    each = summed.withColumn("block", F.explode(F.sequence(F.lit(0).cast("long"), F.floor((F.col("copies") - 1) / block))))
    each = each.withColumn("copy", F.explode(F.sequence(F.lit(1).cast("long"), F.least(F.lit(block), F.col("copies") - F.col("block") * block))))
    whole = lambda c: F.floor(F.col(c) / F.col("heads") + 0.5).cast("long")
    return each.select("doc_id", "held_out", whole("tokens").alias("n_tokens"), whole("known").alias("n_known"), F.lit(n).cast("long").alias("train_tokens"), (F.col("base_score") / F.col("heads")).alias("base_score"), (F.col("score") / F.col("heads")).alias("score"))
