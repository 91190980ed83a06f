"""Near-duplicate vectors by lattice hashing.

A table projects the unit vectors onto eight random directions and decodes them to
the nearest point of the E8 lattice, shifted at random; points are cells. A vector is
filed in its own cell and in the neighbouring cells nearest to it, in several tables.
Vectors that share a cell are compared by cosine in double precision, so that no link
is false; a pair is missed only if it shares a cell in no table.

Cells are dealt in tiles of bounded size: a crowded cell is cut into blocks, and
each pair of blocks is one tile, compared by one matrix product. A tile gives back
counts and spanning links, never all its pairs; a pair counts in the first table and
cell that it shares, which both vectors' lists of cells tell. Equal vectors are one
row from the start. Cells and vectors that a large share of all rows have aren't dealt
by key: their sizes are broadcast.

Defined results: vectors that are null, zero, or hold null or non-finite components,
and vectors of a different length than the other, link with nothing; rows with a null
id link with nothing and have no component; rows of one id are vectors of their own,
each counted as a link of the other where they are near; vectors of any length are
taken whole; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .components import components
from .frames import cut, join_keys
from .words import mix

THRESHOLD = 0.9
TABLES, PROBES = 6, 4
#: Length of a projected unit vector's random coordinates in lattice units: sets how large cells are.
SCALE = 0.9
#: Vectors of a block; a tile compares two blocks at most.
BLOCK = 512
_SEED = 20_011


def decode_d8(x: np.ndarray) -> np.ndarray:
    """Nearest integer points with an even sum: round, and where the sum is odd, round the worst coordinate the other way."""
    near = np.rint(x)
    off = x - near
    odd = near.sum(axis=1) % 2 != 0
    worst = np.abs(off).argmax(axis=1)
    rows = np.flatnonzero(odd)
    at = worst[rows]
    near[rows, at] += np.where(off[rows, at] >= 0, 1.0, -1.0)
    return near


def decode_e8(x: np.ndarray) -> np.ndarray:
    """Nearest E8 points: the nearer of the nearest even-sum integer point and the nearest one shifted by one half."""
    a = decode_d8(x)
    b = decode_d8(x - 0.5) + 0.5
    nearer = ((x - b) ** 2).sum(axis=1) < ((x - a) ** 2).sum(axis=1)
    return np.where(nearer[:, None], b, a)


def _roots() -> np.ndarray:
    """The 240 shortest vectors: neighbours of a point."""
    out = []
    for i in range(8):
        for j in range(i):
            for a in (-1.0, 1.0):
                for b in (-1.0, 1.0):
                    v = np.zeros(8)
                    v[i], v[j] = a, b
                    out.append(v)
    for bits in range(256):
        v = np.array([0.5 if bits >> k & 1 else -0.5 for k in range(8)])
        if (v < 0).sum() % 2 == 0:
            out.append(v)
    return np.array(out)


ROOTS = _roots()


def cells(unit: np.ndarray, tables: int = TABLES, probes: int = PROBES, scale: float = SCALE) -> np.ndarray:
    """``[row, table, k]``: keys of the own cell (k = 0) and of the nearest neighbours, as 64-bit hashes."""
    n, d = unit.shape
    out = np.zeros((n, tables, probes + 1), np.uint64)
    weights = np.random.default_rng(_SEED).integers(1, 1 << 62, (tables, 8), np.uint64) | np.uint64(1)
    for t in range(tables):
        rng = np.random.default_rng([_SEED, d, t])
        x = unit @ (rng.standard_normal((d, 8)) * scale) + rng.random(8)
        own = decode_e8(x)
        off = x - own
        gain = off @ ROOTS.T  # a neighbour c + r is at |off|^2 - 2 off.r + 2
        best = np.argsort(-gain, axis=1, kind="stable")[:, :probes]
        points = np.concatenate([own[:, None, :], own[:, None, :] + ROOTS[best]], axis=1)
        twice = np.rint(points * 2).astype(np.int64).view(np.uint64)
        out[:, t, :] = mix((twice * weights[t]).sum(axis=2, dtype=np.uint64) + np.uint64((t + 1) * 0x9E3779B97F4A7C15 % 2**64))
    return out


def _usable(vector: str) -> Column:
    c = F.col(vector)
    fine = F.forall(c, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != F.lit(float("inf"))))
    return c.isNotNull() & fine & F.exists(c, lambda x: x != 0)


def _key(vector: str) -> list[Column]:
    return [F.xxhash64(F.lit(seed), vector).alias(k) for k, seed in (("key_a", 1), ("key_b", 2))]


def _unit(rows: list | np.ndarray) -> np.ndarray:
    m = np.asarray(rows, np.float64)
    m = m / np.abs(m).max(axis=1, keepdims=True)  # so that squares neither vanish nor overflow
    return m / np.linalg.norm(m, axis=1, keepdims=True)


def _file(vectors: DataFrame, tables: int, probes: int, scale: float) -> DataFrame:
    """``cell, block, rep``: each vector's cells; ``block`` spreads a cell's vectors."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rep, lists = b.column("rep").to_numpy(), b.column("vector").to_pylist()
            sizes = np.array([len(x) for x in lists])
            for d in np.unique(sizes):
                at = np.flatnonzero(sizes == d)
                key = cells(_unit([lists[i] for i in at]), tables, probes, scale).reshape(len(at), -1)
                key = mix(key ^ np.uint64(d))
                yield pa.RecordBatch.from_arrays([pa.array(rep[at]), pa.ListArray.from_arrays(pa.array(np.arange(len(at) + 1, dtype=np.int32) * key.shape[1]), pa.array(key.ravel().view(np.int64)))], ["rep", "cells"])

    return vectors.select("rep", "vector").mapInArrow(run, "rep long, cells array<long>")


#: Pairs of vectors multiplied at once.
_PAIRS = 1 << 15


def _pairs(start: np.ndarray, n: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """All pairs i < j of rows of one group, some at a time; ``start``: the first row of each group."""
    end = np.repeat(np.append(start[1:], n), np.diff(np.append(start, n)))
    count = end - np.arange(n) - 1
    ends = np.cumsum(count)
    at = 0
    while at < n:
        base = ends[at - 1] if at else 0
        to = max(at + 1, int(np.searchsorted(ends, base + _PAIRS, side="right")))
        own = count[at:to]
        i = np.repeat(np.arange(at, to), own)
        j = np.arange(len(i)) - np.repeat(np.cumsum(own) - own, own) + i + 1
        yield i, j
        at = to


class _Forest:
    """Spanning links of what a task has linked."""

    def __init__(self) -> None:
        self.parent: dict[int, int] = {}

    def root(self, i: int) -> int:
        while (up := self.parent.get(i, i)) != i:
            self.parent[i] = self.parent.get(up, up)
            i = up
        return i

    def link(self, i: int, j: int) -> None:
        i, j = self.root(i), self.root(j)
        if i != j:
            self.parent[max(i, j)] = min(i, j)


def _tile(b: pa.RecordBatch, threshold: float) -> pa.RecordBatch:
    """Whole tiles, one after the other: counts of links for each vector, and links that span what is linked."""
    rep, n, cell, low, high, block = (b.column(k).to_numpy() for k in ("rep", "n", "cell", "low", "high", "block"))
    lists, keys = b.column("vector"), b.column("cells")
    sizes = np.diff(lists.offsets.to_numpy())
    forest, out_rep, out_links = _Forest(), [], []
    for d in np.unique(sizes):
        at = np.flatnonzero(sizes == d)
        unit = _unit(lists.take(pa.array(at)).flatten().to_numpy(zero_copy_only=False).reshape(len(at), d))
        own = keys.take(pa.array(at)).flatten().to_numpy().reshape(len(at), -1)
        r, w, c, lo, hi, bl = rep[at], n[at], cell[at], low[at], high[at], block[at]
        new = np.append(True, (c[1:] != c[:-1]) | (lo[1:] != lo[:-1]) | (hi[1:] != hi[:-1]))
        for x, y in _pairs(np.flatnonzero(new), len(at)):
            far = (lo[x] == hi[x]) | (bl[x] != bl[y])
            x, y = x[far], y[far]
            sure = np.einsum("ij,ij->i", unit[x], unit[y]) >= threshold
            x, y = x[sure], y[sure]
            if len(x):  # counted where this is the least cell that both have
                same = (own[x, :, None] == own[y, None, :]).any(axis=2)
                least = np.where(same, own[x], np.iinfo(np.int64).max).min(axis=1) == c[x]
                x, y = x[least], y[least]
                out_rep += [r[x], r[y]]
                out_links += [w[y], w[x]]
                for i, j in zip(r[x].tolist(), r[y].tolist(), strict=True):
                    forest.link(i, j)
    if not out_rep:
        return pa.RecordBatch.from_arrays([pa.array([], pa.int64())] * 3, ["rep", "links", "other"])
    who, inverse = np.unique(np.concatenate(out_rep), return_inverse=True)
    links = np.bincount(inverse, np.concatenate(out_links)).astype(np.int64)
    return pa.RecordBatch.from_arrays([pa.array(who), pa.array(links), pa.array([forest.root(i) for i in who.tolist()], pa.int64())], ["rep", "links", "other"])


def _compare(threshold: float):
    """Streams sorted tiles; the last tile of a batch waits for the rest of it."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = None
        for b in batches:
            if held is not None and held.num_rows:
                b = pa.Table.from_batches([held, b]).combine_chunks().to_batches()[0]
            if b.num_rows:
                last = np.ones(b.num_rows, bool)
                for k in ("cell", "low", "high"):
                    v = b.column(k).to_numpy()
                    last &= v == v[-1]
                done = b.num_rows - int(last.sum())
                if done:
                    yield _tile(b.slice(0, done), threshold)
                held = b.slice(done)
        if held is not None and held.num_rows:
            yield _tile(held, threshold)

    return run


def neighbours(vectors: DataFrame, vec_id: str = "vec_id", vector: str = "embedding", threshold: float = THRESHOLD, tables: int = TABLES, probes: int = PROBES, scale: float = SCALE, block: int = BLOCK) -> DataFrame:
    """``vec_id, n_links, component_id, kept`` for every row."""
    own = vectors.select(F.col(vec_id).cast("long").alias("vec_id"), F.col(vector).alias("vector"))
    usable = own.filter(F.col("vec_id").isNotNull() & _usable("vector"))
    classes = cut(usable.groupBy("vector").agg(F.min("vec_id").alias("rep"), F.count("*").alias("n")))
    filed = cut(_file(classes, tables, probes, scale))
    entries = filed.select("rep", F.explode(F.array_distinct("cells")).alias("cell"))
    crowd = cut(entries.groupBy("cell").agg(F.count("*").alias("size")).filter("size > 1").withColumn("blocks", F.ceil(F.col("size") / block).cast("int")))
    placed = join_keys(entries, crowd, ["cell"], "size").withColumn("block", F.pmod(F.xxhash64("rep"), F.col("blocks")).cast("int"))
    full = placed.join(classes.select("rep", "vector", "n"), "rep").join(filed, "rep")
    # a vector of block i goes to the tiles (i, j) for all j
    others = F.sequence(F.lit(0), F.col("blocks") - 1)
    dealt = full.withColumn("other", F.explode(others)).withColumns({"low": F.least("block", "other"), "high": F.greatest("block", "other")})
    tiles = dealt.select("rep", "n", "cell", "low", "high", "block", "vector", "cells").repartition("cell", "low", "high").sortWithinPartitions("cell", "low", "high")
    found = cut(tiles.mapInArrow(_compare(threshold), "rep long, links long, other long"))
    counts = found.groupBy("rep").agg(F.sum("links").alias("links"))
    label = components(found.select(F.col("rep").alias("a"), F.col("other").alias("b")))
    class_rows = classes.join(counts, "rep", "left").join(label, F.col("rep") == F.col("node"), "left").select("n", *_key("vector"), (F.coalesce("links", F.lit(0)) + F.col("n") - 1).alias("links"), F.coalesce("component_id", "rep").alias("component"))
    marked = own.withColumn("usable", F.coalesce(F.col("vec_id").isNotNull() & _usable("vector"), F.lit(False)))
    # copies of one vector find their class by 128 bits over it
    keyed = marked.filter("usable").select("vec_id", *_key("vector"))
    joined = join_keys(keyed, cut(class_rows), ["key_a", "key_b"], "n").select("vec_id", F.col("links").alias("n_links"), F.col("component").alias("component_id"))
    alone = marked.filter("NOT usable").select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"))
    return joined.unionByName(alone).withColumn("kept", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(True)))
