"""Cost models: disk and memory of the method, merge sort, copies over a network."""

from __future__ import annotations

import math
from collections.abc import Mapping

#: Sizes of records and buffers, in bytes.
WORD_ID, PAYLOAD, SAVED_BACKOFF, HASH = 4, 8, 4, 8
READ_BUFFER = 64 << 20
#: Times that records lie on disk at the peak; copies over the network of a stage that goes through a file system, and of a direct one.
AT_PEAK, CHAINED_COPIES, DIRECT_COPIES = 2, 3, 1


def record_bytes(n: int) -> int:
    return WORD_ID * n + PAYLOAD


def disk_bytes(ngrams: Mapping[int, int], contexts: int = 0, vocabulary_bytes: int = 0) -> dict[str, int]:
    """Records of all orders once and at the peak, saved backoffs, the vocabulary as text."""
    records = sum(record_bytes(n) * k for n, k in ngrams.items())
    side = SAVED_BACKOFF * contexts + vocabulary_bytes
    return {"records": records, "side": side, "peak": AT_PEAK * records + side}


def vocabulary_ram(types: int, load: float = 1 / 1.5) -> float:
    """A table of 64-bit hashes at a load factor."""
    return HASH * types / load


def merge_sort(size: int, ram: int, buffer: int = READ_BUFFER) -> dict[str, int]:
    """Runs of sorted blocks, blocks merged at once, merge passes, and buffers read (each may seek)."""
    runs = max(1, math.ceil(size / ram))
    arity = max(2, ram // buffer)
    passes = 0 if runs == 1 else math.ceil(math.log(runs) / math.log(arity) - 1e-12)
    return {"runs": runs, "arity": arity, "passes": passes, "reads": passes * math.ceil(size / buffer)}


def disk_copies(merge_passes: int, pipelined: bool) -> int:
    """Times that data are written: blocks, and merges. Lazy merging feeds the consumer, and its output is cut into sorted blocks at once: two copies less where memory allows."""
    return max(1, merge_passes + 2 - (2 if pipelined else 0))


def network_copies(stages: int, chained: bool) -> int:
    return stages * (CHAINED_COPIES if chained else DIRECT_COPIES)


def throughput(tokens: float, seconds: float, machines: int = 1) -> dict[str, float]:
    return {"tokens_per_s": tokens / seconds, "tokens_per_machine_day": tokens / (seconds / 86400) / machines}
