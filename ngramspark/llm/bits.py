"""A bit filter of bounded size, built segment by segment on the executors.

Keys are 64-bit hashes. The upper bits of a key name its segment, so each segment is
built by one task from its own keys alone, and the driver receives each bit once. The
size follows the number of keys up to ``MOST_BYTES``. The filter only ever answers
"surely not there" or "perhaps": its users let more rows through as it fills up, and
stay exact.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Bound of what is broadcast, whatever the number of keys.
MOST_BYTES = 64 << 20
BITS_PER_KEY = 16
PROBES = 3


class BitFilter:
    def __init__(self, data: np.ndarray):
        self.data = data
        self.n = np.uint64(len(data) * 8)

    def has(self, keys: np.ndarray) -> np.ndarray:
        """Which of the keys are perhaps there."""
        out = np.ones(len(keys), bool)
        for at in places(keys, self.n):
            out &= (self.data[(at >> np.uint64(3)).astype(np.int64)] >> (at & np.uint64(7)).astype(np.uint8)) & 1 == 1
        return out


def places(keys: np.ndarray, n: np.uint64, segments: np.uint64 = np.uint64(1)) -> Iterator[np.ndarray]:
    """The bits of each key: all within 4096 bits that the upper half of the key names (n: a power of two, 4096 at least)."""
    block = (keys >> np.uint64(24)) % (n >> np.uint64(12)) << np.uint64(12)
    step = keys & np.uint64(0xFFF)
    odd = (keys >> np.uint64(12)) & np.uint64(0xFFF) | np.uint64(1)
    for k in range(PROBES):
        yield block + ((step + np.uint64(k) * odd) & np.uint64(0xFFF))


def build(keys: DataFrame, column: str, count: int, most_bytes: int = MOST_BYTES) -> BitFilter:
    """A filter of a long column. ``count``: how many keys there are; beyond the bound the filter lets more keys pass."""
    bits = 1 << 16
    while bits < count * BITS_PER_KEY and bits < most_bytes * 8:
        bits *= 2
    segments = max(1, min(256, bits >> 18))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own: dict[int, np.ndarray] = {}
        size = bits // segments
        for b in batches:
            key = b.column(1).to_numpy().view(np.uint64)
            for at in places(key, np.uint64(bits)):
                which = at // np.uint64(size)
                for s in np.unique(which):
                    part = own.setdefault(int(s), np.zeros(size // 8, np.uint8))
                    inside = at[which == s] % np.uint64(size)
                    np.bitwise_or.at(part, (inside >> np.uint64(3)).astype(np.int64), np.left_shift(np.uint8(1), (inside & np.uint64(7)).astype(np.uint8)))
        yield pa.RecordBatch.from_arrays([pa.array(list(own), pa.int64()), pa.array([x.tobytes() for x in own.values()], pa.binary())], ["segment", "bits"])

    # the segment of a key is that of its block, as places() has it
    block = F.expr(f"pmod(shiftrightunsigned({column}, 24), {bits >> 12}L) div {max(1, (bits >> 12) // segments)}L")
    data = np.zeros(bits // 8, np.uint8)
    size = bits // segments // 8
    rows = keys.select(block.alias("segment"), F.col(column).alias("key")).repartition(min(segments, 32), "segment").mapInArrow(run, "segment long, bits binary")
    for r in rows.collect():  # the filter itself, of a bounded size
        data[r["segment"] * size : (r["segment"] + 1) * size] = np.frombuffer(r["bits"], np.uint8)
    return BitFilter(data)
