"""Jaccard join of documents on word n-grams: exact, without comparing all with all.

1. Documents with equal sets form a class; one of each goes on.
2. Prefix filter: in one order of all n-grams (rarest first, by a fixed-size table of
   hashed counts; any order is exact), two sets that are similar enough share one of
   their first few n-grams. Those are dealt by n-gram; n-grams alone in their group go.
3. In each group, sorted by set size, every set is paired with the first of its size
   band, and bands with their neighbours; hashed bitmaps bound the overlap, and exact
   intersection of sorted arrays confirms pairs; components join up. A large group of
   near copies is linked here, in pairs that grow with the group and not with its
   square. Groups of n-grams that are common are sorted in parts, whose heads are
   paired in turn.
4. What is left are pairs of one group in different components. Tiles of neighbouring
   size bands compare hashed bitmaps of such sets: counting the bits that one has and
   the other lacks bounds the overlap from above. A crowded group is cut into blocks,
   and each pair of blocks is a tile. Pairs within the bound are confirmed exactly.

Every pair that reaches the threshold is linked or joined through others, so the
components are those of all links. N-grams are compared by 64-bit hashes.

Defined results: null and empty texts have no n-grams and link with nothing; a text
with fewer words than ``width`` is one n-gram as a whole; rows with a null id link
with nothing and have no component; rows of one id are one document (linked if any of
its texts is); an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import math
from bisect import bisect_left
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import bits
from .components import components
from .frames import cut, fresh, spool
from .words import Words, chunks, mix, powers, rolling

WIDTH = 5
#: The threshold is NUM / DEN.
NUM, DEN = 4, 5
#: Counters of the order of n-grams: a table of 2 MB, whatever the corpus.
COUNTERS = 1 << 18
_SLICES = 64
_TOLD = ["kind", "a", "b", "c", "d", "counts"]
_BASE, _SHORT = 0x9E3779B97F4A7C15, 0xA0761D6478BD642F
#: Rows of one leader that one task compares; more are dealt over several tasks.
STAR = 4096
#: Rows of one n-gram in a block of a tile, and occurrences of n-grams of one counter in a part of a group.
BLOCK, PART = 4096, 1 << 16
#: Times that components are computed before the tiles; more of them leave the tiles less to do.
ROUNDS = 2


def sets(texts: pa.Array, width: int = WIDTH) -> list[np.ndarray]:
    """The sorted distinct n-gram hashes of each row."""
    w = Words(texts, lower=True)
    h = w.hashes()
    grams = mix(rolling(h, width, _BASE))
    out = []
    for a, e in zip(w.first[:-1].tolist(), w.first[1:].tolist(), strict=True):
        n = e - a
        if n >= width:
            g = np.sort(grams[a : e - width + 1])
            out.append(g[np.append(True, g[1:] != g[:-1])])
        elif n:
            out.append(mix(np.array([(h[a:e] * powers(_SHORT, n)).sum(dtype=np.uint64) + np.uint64(n)], np.uint64)))
        else:
            out.append(h[:0])
    return out


def least_overlap(n: np.ndarray | int, m: np.ndarray | int):
    """The least intersection of sets of n and m that reaches the threshold: 100 I >= 80 (n + m - I)."""
    return (NUM * (n + m) + NUM + DEN - 1) // (NUM + DEN)


def _tell(docs: DataFrame, width: int) -> DataFrame:
    """Rows of two kinds: 0 (id, size, two fingerprints of the set), 1 (counter, count)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(COUNTERS, np.int64)
        for b in chunks(batches, "text"):
            s = sets(b.column("text"), width)
            n = np.array([len(x) for x in s], np.int64)
            ends = np.cumsum(n)
            flat = np.concatenate(s) if len(s) else np.zeros(0, np.uint64)
            total += np.bincount((flat >> np.uint64(46)).astype(np.int64), minlength=COUNTERS)
            prints = []
            for salt in (0x1234567, 0x89ABCDEF01):
                sums = np.zeros(len(flat) + 1, np.uint64)
                np.cumsum(mix(flat ^ np.uint64(salt)), dtype=np.uint64, out=sums[1:])
                prints.append((sums[ends] - sums[ends - n]).view(np.int64))
            yield pa.RecordBatch.from_arrays([pa.array(np.zeros(len(s), np.int32)), b.column("doc_id"), pa.array(n), *map(pa.array, prints), pa.nulls(len(s), pa.binary())], _TOLD)
        parts = total.astype("<u4").reshape(_SLICES, -1)
        n = pa.array(np.arange(_SLICES, dtype=np.int64))
        yield pa.RecordBatch.from_arrays([pa.array(np.ones(_SLICES, np.int32)), n, n, n, n, pa.array([x.tobytes() for x in parts], pa.binary())], _TOLD)

    return docs.mapInArrow(run, "kind int, a long, b long, c long, d long, counts binary")


def _add_up(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    total: dict[int, np.ndarray] = {}
    for b in batches:
        for at, raw in zip(b.column("a").to_pylist(), b.column("counts").to_pylist(), strict=True):
            total[at] = total.get(at, 0) + np.frombuffer(raw, "<u4").astype(np.int64)
    yield pa.RecordBatch.from_arrays([pa.array(list(total), pa.int64()), pa.array([x.tobytes() for x in total.values()], pa.binary())], ["a", "counts"])


def _counters(told: DataFrame) -> np.ndarray:
    """The table of counts: each slice is added up by one task."""
    out = np.zeros((_SLICES, COUNTERS // _SLICES), np.int64)
    for r in told.filter("kind = 1").select("a", "counts").repartition(16, "a").mapInArrow(_add_up, "a long, counts binary").collect():  # 2 MB in all
        out[r["a"]] = np.frombuffer(r["counts"], np.int64)
    return out.ravel()


def _entries(docs: DataFrame, width: int, counters, reps) -> DataFrame:
    """``token, part, place, doc``: the prefixes of class representatives; ``place`` has the set's size above the position. Where an n-gram's counter stands far above the others, its rows are dealt over parts, from 1 on; part 0 is a whole."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count, known = counters.value, bits.BitFilter(reps.value)
        parts = np.minimum(1 << 15, 1 + count // max(PART, 16 * int(count.mean())))
        for b in chunks(batches, "text"):
            keep = pa.array(known.has(b.column("key").to_numpy().view(np.uint64)))
            b = b.filter(keep).filter(b.filter(keep).column("doc_id").is_valid())
            token, n, pos, doc = [], [], [], []
            for x, d in zip(sets(b.column("text"), width), b.column("doc_id").to_pylist(), strict=True):
                size = len(x)
                if size:
                    p = size - (NUM * size + DEN - 1) // DEN + 1
                    # stable: equal counts stay in the order of hashes, the same in every document
                    token.append(x[np.argsort(count[(x >> np.uint64(46)).astype(np.int64)], kind="stable")[:p]])
                    n.append(np.full(p, size, np.int32))
                    pos.append(np.arange(p, dtype=np.int32))
                    doc.append(np.full(p, d, np.int64))
            if token:
                token, n, pos, doc = (np.concatenate(x) for x in (token, n, pos, doc))
                of = parts[(token >> np.uint64(46)).astype(np.int64)]
                part = np.where(of > 1, 1 + mix(doc.view(np.uint64)) % of.astype(np.uint64), 0).astype(np.int32)
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in (token.view(np.int64), part, n.astype(np.int64) << 32 | pos, doc)], ["token", "part", "place", "doc"])

    return docs.mapInArrow(run, "token long, part int, place long, doc long")


def _band(n: Column) -> Column:
    """Sizes of one band reach the threshold's ratio with each other."""
    return F.floor(F.log(n) / math.log(DEN / NUM) - 1e-9)


def _fits(n: Column, pos: Column, m: Column, at: Column) -> Column:
    """Whether sets of n and m may reach the threshold, if an n-gram at these places of their orders is the first that they share."""
    need = F.floor((NUM * (n + m) + NUM + DEN - 1) / (NUM + DEN))
    return (NUM * F.greatest(n, m) <= DEN * F.least(n, m)) & (F.least(n - pos, m - at) >= need)


def _paired(entries: DataFrame) -> DataFrame:
    """The entries whose token has two rows or more (or parts, which may have). ``lead``: the row of the token that each is compared with first, i.e. the least of its size band, and for that one the row before it. ``crowd``: three rows or more have the token. ``head``: the least of its band, in a part."""
    entries = entries.repartition("token", "part").select("token", "part", F.shiftright("place", 32).cast("int").alias("n"), F.col("place").bitwiseAND(F.lit((1 << 32) - 1)).cast("int").alias("pos"), "doc").withColumn("band", _band(F.col("n")))
    by_token = Window.partitionBy("token", "part").orderBy("band", "n", "doc")
    by_band = Window.partitionBy("token", "part", "band").orderBy("n", "doc")
    own = F.struct("doc", "n", "pos")
    rows = entries.select("*", F.lag(own).over(by_token).alias("prior"), F.lead("doc").over(by_token).alias("more"), F.lag("doc", 2).over(by_token).alias("prior2"), F.lead("doc", 2).over(by_token).alias("more2"), F.first(own).over(by_band).alias("least"))
    rows = rows.filter("prior IS NOT NULL OR more IS NOT NULL OR part > 0").withColumn("lead", F.when(F.col("least.doc") == F.col("doc"), F.col("prior")).otherwise(F.col("least")))
    fits = (F.col("lead.doc") != F.col("doc")) & _fits(F.col("n"), F.col("pos"), F.col("lead.n"), F.col("lead.pos"))
    crowd = F.expr("part > 0 OR prior2 IS NOT NULL OR more2 IS NOT NULL OR (prior IS NOT NULL AND more IS NOT NULL)")
    beside = _fits(F.col("n"), F.col("pos"), F.col("prior.n"), F.col("prior.pos")) & (F.col("prior.doc") != F.col("doc"))
    head = (F.col("part") > 0) & (F.col("least.doc") == F.col("doc"))
    return rows.select("token", "part", "n", "pos", "doc", F.when(fits, F.col("lead.doc")).alias("lead"), F.when(beside, F.col("prior.doc")).alias("prior"), crowd.alias("crowd"), head.alias("head"))


def _heads(index: DataFrame) -> DataFrame:
    """``doc, other``: the heads of a token's parts, each with the one before it."""
    w = Window.partitionBy("token").orderBy("n", "doc")
    rows = index.filter("head").withColumn("prior", F.lag(F.struct("doc", "n", "pos")).over(w))
    fits = _fits(F.col("n"), F.col("pos"), F.col("prior.n"), F.col("prior.pos")) & (F.col("prior.doc") != F.col("doc"))
    return rows.filter(fits).select("doc", F.col("prior.doc").alias("other"))


def _across(labelled: DataFrame, turn: int) -> DataFrame:
    """Pairs of a token's rows that stand side by side in a random order of their size band and belong to different components: no more than there are rows."""
    w = Window.partitionBy("token", "part", _band(F.col("n"))).orderBy(F.xxhash64("doc", "token", F.lit(turn)))
    rows = labelled.withColumn("prior", F.lag(F.struct("doc", "n", "pos", "component")).over(w))
    fits = _fits(F.col("n"), F.col("pos"), F.col("prior.n"), F.col("prior.pos"))
    return rows.filter(fits & (F.col("prior.component") != F.col("component"))).select(F.least("doc", "prior.doc").alias("a"), F.greatest("doc", "prior.doc").alias("b")).distinct()


def _mixed(labelled: DataFrame, block: int) -> DataFrame:
    """The rows whose token may have a partner of another component in their size band or one beside it, with the number of blocks that its rows are cut into. ``reach``: the largest partner that a row's place leaves possible."""
    own = labelled.withColumn("band", _band(F.col("n"))).withColumn("reach", F.floor((NUM + DEN) * (F.col("n") - F.col("pos")) / NUM) - F.col("n"))
    by_band = own.groupBy("token", "band").agg(F.min("component").alias("low"), F.max("component").alias("high"), F.min("n").alias("least"), F.max("reach").alias("most"), F.count("*").alias("rows"))
    near = by_band.select("token", F.explode(F.array(F.col("band") - 1, "band", F.col("band") + 1)).alias("band"), F.struct("low", "high", "least", "most").alias("x"), "rows")
    mixed = near.groupBy("token", "band").agg(F.min("x.low").alias("low"), F.max("x.high").alias("high"), F.sum("rows").alias("rows"), F.collect_list("x").alias("beside")).filter("low < high")
    blocks = mixed.withColumn("blocks", F.max(F.ceil(F.col("rows") / block).cast("int")).over(Window.partitionBy("token"))).select("token", "band", "blocks", "beside")
    fits = F.exists("beside", lambda x: ((x["low"] != F.col("component")) | (x["high"] != F.col("component"))) & (x["least"] <= F.col("reach")) & (F.col("n") <= x["most"]))
    return own.join(blocks, ["token", "band"]).filter(fits).drop("beside", "reach")


def bitmap_bits(n: int) -> int:
    """Bits of the bitmap of a set of n: a power of two from 64 on, four times the set at least. Most pairs under a similarity of 0.75 are told apart by it; others are left to the exact test."""
    return max(64, 1 << (4 * n - 1).bit_length())


def bitmap(values: np.ndarray) -> bytes:
    out = np.zeros(bitmap_bits(len(values)), np.uint8)
    out[(values & np.uint64(len(out) - 1)).astype(np.int64)] = 1
    return np.packbits(out, bitorder="little").tobytes()


def overlap_bound(x: int, x_bits: int, n: int, y: int, y_bits: int, m: int) -> int:
    """The most that two sets can share, by their bitmaps: a bit that only one has stands for a member that the other lacks. Larger bitmaps are folded to the smaller one's size."""
    while x_bits > y_bits:
        x_bits //= 2
        x = (x >> x_bits) | (x & ((1 << x_bits) - 1))
    while y_bits > x_bits:
        y_bits //= 2
        y = (y >> y_bits) | (y & ((1 << y_bits) - 1))
    return min(n - (x & ~y).bit_count(), m - (y & ~x).bit_count())


def _members(docs: DataFrame, ids: DataFrame, width: int, whole: bool) -> DataFrame:
    """``doc, size`` and ``bitmap``, or ``members`` if whole, of the documents of the given ids (and of a few more, as a filter of bounded size picks them: ``docs`` isn't shuffled). Rows repeated within a chunk are given once."""
    known = docs.sparkSession.sparkContext.broadcast(bits.build(ids.select(F.xxhash64(ids.columns[0]).alias("key")), "key", ids.count()).data)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        filter_ = bits.BitFilter(known.value)
        picked = (b.filter(pc.and_(pa.array(filter_.has(b.column("key").to_numpy().view(np.uint64))), b.column("doc_id").is_valid())) for b in batches)
        for b in chunks(picked, "text"):
            once = {(d, x.tobytes() if whole else bitmap(x)): len(x) for x, d in zip(sets(b.column("text"), width), b.column("doc_id").to_pylist(), strict=True)}
            yield pa.RecordBatch.from_arrays([pa.array([d for d, _ in once], pa.int64()), pa.array(list(once.values()), pa.int32()), pa.array([x for _, x in once], pa.binary())], ["doc", "size", "members" if whole else "bitmap"])

    return docs.mapInArrow(run, f"doc long, size int, {'members' if whole else 'bitmap'} binary")


def _starred(pairs: DataFrame, payload: DataFrame, column: str, agree) -> DataFrame:
    """The pairs (a, b), distinct, that ``agree`` (size and bytes of one, of the other). Partners of one ``a`` stream past what it has itself; a hot ``a`` is dealt over several tasks."""
    stars = pairs.groupBy("a").agg(F.count("*").alias("n")).select("a", F.ceil(F.col("n") / STAR).cast("int").alias("parts"))
    own = payload.select("doc", "size", F.col(column).alias("data"))
    left = stars.select("a", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part")).join(own, F.col("a") == F.col("doc")).select("a", "part", F.lit(None).cast("long").alias("b"), "size", "data")
    right = pairs.join(stars, "a").select("a", F.pmod(F.xxhash64("b"), F.col("parts")).cast("int").alias("part"), "b")
    right = right.join(own, F.col("b") == F.col("doc")).select("a", "part", "b", "size", "data")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, its = None, []
        for batch in chunks(batches, "data"):
            out_a, out_b = [], []
            for a, part, b, n, raw in zip(*(batch.column(i).to_pylist() for i in range(5)), strict=True):
                if b is None:  # several texts under one id: any of them
                    its = [*(its if key == (a, part) else ()), (n, raw)]
                    key = (a, part)
                elif key == (a, part) and any(agree(m, x, n, raw) for m, x in its):
                    out_a.append(a)
                    out_b.append(b)
            yield pa.RecordBatch.from_arrays([pa.array(out_a, pa.int64()), pa.array(out_b, pa.int64())], ["a", "b"])

    rows = left.unionByName(right).repartition("a", "part").sortWithinPartitions("a", "part", F.col("b").asc_nulls_first())
    return rows.mapInArrow(run, "a long, b long")


def _within_bound(pairs: DataFrame, bitmaps: DataFrame) -> DataFrame:
    """The pairs whose bitmaps allow the threshold."""

    def agree(n: int, x: bytes, m: int, y: bytes) -> bool:
        return overlap_bound(int.from_bytes(x, "little"), len(x) * 8, n, int.from_bytes(y, "little"), len(y) * 8, m) >= least_overlap(n, m)

    return _starred(pairs, bitmaps, "bitmap", agree)


def _confirm(pairs: DataFrame, payload: DataFrame) -> DataFrame:
    """The pairs whose sets reach the threshold."""

    def agree(n: int, x: bytes, m: int, y: bytes) -> bool:
        return shared(np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)) >= least_overlap(n, m)

    return _starred(pairs, spool(payload), "members", agree)


def shared(x: np.ndarray, y: np.ndarray) -> int:
    """The size of the intersection of two sorted arrays."""
    if len(x) > len(y):
        x, y = y, x
    if not len(y):
        return 0
    at = np.searchsorted(y, x)
    at[at == len(y)] = 0
    return int(np.count_nonzero(y[at] == x))


def _tiles(rows: DataFrame) -> DataFrame:
    """Pairs of one token, near in size, in different components, that the bitmaps and the places in the prefixes allow. A token's rows lie in ``blocks`` blocks; a tile has one or two of them. Rows stream in order of size; those too small for the current one are forgotten."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tile, groups, kept = None, {}, 0
        for batch in chunks(batches, "bitmap"):
            out_a, out_b = [], []
            for t, low, high, side, n, pos, doc, component, raw in zip(*(batch.column(i).to_pylist() for i in range(9)), strict=True):
                if (t, low, high) != tile:
                    tile, groups, kept = (t, low, high), {}, 0
                least = (NUM * n + DEN - 1) // DEN
                x, x_bits = int.from_bytes(raw, "little"), len(raw) * 8
                # rows of one component are joined already, and those of one block meet in its own tile
                for (its, block_), rows_ in groups.items():
                    if its == component or (low != high and block_ == side):
                        continue
                    for m, at, other, y, y_bits in rows_[bisect_left(rows_, (least,)) :]:
                        need = least_overlap(n, m)
                        # at the first n-gram that two sets share, in order, both have this many to come
                        if min(n - pos, m - at) >= need and overlap_bound(x, x_bits, n, y, y_bits, m) >= need and other != doc:
                            out_a.append(min(doc, other))
                            out_b.append(max(doc, other))
                groups.setdefault((component, side), []).append((n, pos, doc, x, x_bits))
                kept += 1
                if kept % 4096 == 0:  # what is too small by now is forgotten
                    groups = {c: rest for c, r in groups.items() if (rest := r[bisect_left(r, (least,)) :])}
            yield pa.RecordBatch.from_arrays([pa.array(out_a, pa.int64()), pa.array(out_b, pa.int64())], ["a", "b"])

    own = rows.withColumn("side", F.pmod(F.xxhash64("doc"), F.col("blocks")).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    placed = own.select("token", F.least("side", "other").alias("low"), F.greatest("side", "other").alias("high"), "side", "n", "pos", "doc", "component", "bitmap")
    return placed.repartition("token", "low", "high").sortWithinPartitions("token", "low", "high", "n", "doc").mapInArrow(run, "a long, b long")


def _ends(pairs: DataFrame) -> DataFrame:
    return pairs.select(F.explode(F.array("a", "b")).alias("doc"))


def groups(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", width: int = WIDTH, block: int = BLOCK) -> DataFrame:
    """One row for each document: ``doc_id, n_shingles, component_id`` (the least id that links reach)."""
    context = docs.sparkSession.sparkContext
    own = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text"))
    keyed = own.withColumn("key", F.xxhash64("doc_id"))
    told = cut(_tell(own, width))
    base = told.filter("kind = 0").select(F.col("a").alias("doc_id"), F.col("b").alias("n"), "c", "d")
    counters = context.broadcast(_counters(told))
    classes = cut(base.filter("n > 0 AND doc_id IS NOT NULL").groupBy("c", "d", "n").agg(F.min("doc_id").alias("rep")))
    reps = context.broadcast(bits.build(classes.select(F.xxhash64("rep").alias("key")), "key", classes.count()).data)
    index = spool(_paired(_entries(keyed, width, counters, reps)))
    ahead = index.select("doc", F.explode(F.array("lead", "prior")).alias("other")).filter("other IS NOT NULL").unionByName(_heads(index))
    first = cut(ahead.select(F.least("doc", "other").alias("a"), F.greatest("doc", "other").alias("b")).distinct())
    crowd = index.filter("crowd")
    bitmaps = spool(_members(keyed, _ends(first).union(crowd.select("doc")).distinct(), width, False))
    close = cut(_within_bound(first, bitmaps))
    links = cut(_confirm(close, _members(keyed, _ends(close).distinct(), width, True)))
    tried = close
    for turn in range(ROUNDS):
        label = components(links)
        labelled = cut(crowd.join(label, F.col("doc") == F.col("node"), "left").select("token", "part", "n", "pos", "doc", F.coalesce("component_id", "doc").alias("component")))
        if turn == ROUNDS - 1:
            break
        beside = cut(_within_bound(_across(labelled, turn).join(tried, ["a", "b"], "left_anti"), bitmaps))
        if beside.isEmpty():
            break
        found = cut(_confirm(beside, _members(keyed, _ends(beside).distinct(), width, True)))
        tried, links = tried.unionByName(beside), links.unionByName(found)
        if found.isEmpty():
            break
    open_ = _mixed(labelled, block).join(bitmaps.select("doc", "bitmap"), "doc")
    rest = cut(_tiles(open_).distinct().join(tried, ["a", "b"], "left_anti"))
    if not rest.isEmpty():
        links = links.unionByName(cut(_confirm(rest, _members(keyed, _ends(rest).distinct(), width, True))))
    copies = base.join(classes, ["c", "d", "n"]).filter("doc_id <> rep").select(F.col("doc_id").alias("a"), F.col("rep").alias("b"))
    label = components(links.unionByName(copies))
    return base.join(label, F.col("doc_id") == F.col("node"), "left").select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("component_id", "doc_id").alias("component_id"))


def keep_one(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """The frame with one row of each group of rows whose texts are equal or linked: that of the least id, nulls last. Rows whose texts have no words stay."""
    row = fresh(docs, "jaccard_row")
    # written once: numbers given to rows would differ from one reading of a shuffled frame to the next
    own = spool(docs.withColumn(row, F.monotonically_increasing_id()))
    label = groups(own, row, text).select(F.col("doc_id").alias("_row"), "component_id").filter("_row <> component_id")
    # only components of several rows are ordered; their least row is the one that no label names
    ends = label.select("_row", "component_id").unionByName(label.select(F.col("component_id").alias("_row"), "component_id").distinct())
    ranked = ends.join(own.select(F.col(row).alias("_row"), F.col(doc_id).alias("_id")), "_row").select("component_id", "_row", "_id")
    first = ranked.groupBy("component_id").agg(F.min(F.struct(F.col("_id").isNull().alias("_none"), "_id", "_row")).alias("_first"))
    gone = cut(ranked.join(first, "component_id").filter("_row <> _first._row").select(F.col("_row").alias("_gone")))
    return own.join(gone, F.col(row) == F.col("_gone"), "left_anti").select(*docs.columns)
