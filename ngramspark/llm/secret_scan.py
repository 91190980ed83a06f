"""Secret scans: fixed patterns, and a token-efficiency test for random strings.

A byte-pair vocabulary learnt from text spends few tokens on words and many on random
strings, so a low ratio of characters to tokens exposes keys that no pattern names.
Strings that are known digests (hexadecimal, of a digest's length) or plain numbers are
taken out first; in strings of words and numbers the numbers don't count. A run that
isn't random as a whole is tested again without its words, and part by part, so that
a path or a name around a key doesn't hide it.

Defined results: null and empty texts have no spans; ids and repeated rows are kept;
extra columns are ignored.
"""

from __future__ import annotations

import base64
import hashlib
import re
from collections.abc import Callable, Iterator
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .words import chunks

ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.ASCII | re.IGNORECASE)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{24,}")
KEYWORDS = ("passw", "secret", "token", "api")

#: Strings that the efficiency test looks at, and the characters per token under which one is random.
CANDIDATE = re.compile(r"[A-Za-z0-9+/_=-]{16,}")
LEAST_LENGTH = 16
LEAST_RATIO = 2.2
#: Characters of a string that are tokenised in one piece; the ratio of longer strings adds up over pieces.
PIECE = 4096

_DIGEST = re.compile(r"(?:[0-9a-f]+|[0-9A-F]+)\Z")
_DIGEST_SIZES = {32, 40, 48, 56, 64, 96, 128}
_UUID = re.compile(r"[0-9a-fA-F]{8}(?:-[0-9a-fA-F]{4}){3}-[0-9a-fA-F]{12}\Z")
_PART = re.compile(r"[^/_=-]+")
_NUMBER = re.compile(r"(?<![A-Za-z0-9])[0-9]+(?![A-Za-z0-9])[-_/=+]*")
_WORDS = re.compile(r"(?:[A-Za-z]{2,}|[0-9]+)(?:[-_/=+]+(?:[A-Za-z]{2,}|[0-9]+))*[-_/=+]*\Z")

KINDS = ("assign", "access", "hex", "random")


def vocabulary_path() -> str:
    from ngramspark import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.tiktoken")


@lru_cache(maxsize=2)
def _encoding(path: str):
    from ngramspark import _tokenizer_assets
    import tiktoken

    with open(path, "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    return tiktoken.Encoding("secret-scan", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})


def _costly(value: str, path: str, least_ratio: float) -> bool:
    n = sum(len(_encoding(path).encode_ordinary(value[i : i + PIECE])) for i in range(0, len(value), PIECE))
    return len(value) < least_ratio * n


def _known(value: str) -> bool:
    """Digests and UUIDs."""
    return bool(_UUID.match(value) or len(value) in _DIGEST_SIZES and _DIGEST.match(value))


def is_random(value: str, path: str, least_ratio: float = LEAST_RATIO) -> bool:
    """Whether a candidate is neither digest nor number and costs many tokens."""
    if _known(value) or not any(c.isalpha() for c in value):
        return False
    if _WORDS.match(value):
        value = _NUMBER.sub("", value)
        if len(value) < LEAST_LENGTH:
            return False
    return _costly(value, path, least_ratio)


def _pieces(value: str, path: str, least_ratio: float) -> Iterator[tuple[int, int]]:
    """Places to test within a run: stretches between words and numbers, then the parts of each that isn't random."""
    stretch: list[tuple[int, int]] = []
    for a, b in [*(m.span() for m in _PART.finditer(value)), (len(value), len(value))]:
        part = value[a:b]
        if part and not part.isdigit() and not (part.isalpha() and not _costly(part, path, least_ratio)):
            stretch.append((a, b))
            continue
        if stretch:
            whole = stretch[0][0], stretch[-1][1]
            yield from [whole] if is_random(value[slice(*whole)], path, least_ratio) else stretch
        stretch = []


def _random(value: str, path: str, least_ratio: float, free: Callable[[int, int], bool]) -> Iterator[tuple[int, int]]:
    """Places of random strings in a run, out of those that no other kind has taken."""
    if _known(value):
        return
    if free(0, len(value)) and is_random(value, path, least_ratio):
        yield 0, len(value)
        return
    for a, b in _pieces(value, path, least_ratio):
        if b - a >= LEAST_LENGTH and free(a, b) and is_random(value[a:b], path, least_ratio):
            yield a, b


def scan(text: str, path: str, least_ratio: float = LEAST_RATIO) -> list[tuple[int, int, int]]:
    """(start, place of the kind in KINDS, stop) of all spans, in order."""
    out = []
    low = text.lower()
    if any(k in low for k in KEYWORDS):
        out += [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if len(m[2]) >= 6]
    if "AKIA" in text:
        out += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= 20]
    runs = [(m.start(), m.end()) for m in CANDIDATE.finditer(text)]
    if runs:
        # a run of 24 hexadecimal digits lies within a candidate run
        out += [(a + m.start(), 2, a + m.end()) for a, b in runs for m in HEX.finditer(text[a:b])]
        known = sorted(out)
        for a, b in runs:
            near = [(s - a, e - a) for s, _, e in known if s < b and a < e]
            out += [(a + x, 3, a + y) for x, y in _random(text[a:b], path, least_ratio, lambda x, y, near=near: not any(s < y and x < e for s, e in near))]
    return sorted(out)


def find(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", path: str | None = None, least_ratio: float = LEAST_RATIO) -> DataFrame:
    """``doc_id`` and ``secrets``: an array of (kind, start, stop, value) by start; places in code points."""
    path = path or vocabulary_path()
    own = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in chunks(batches, "text"):
            got = [[{"kind": KINDS[k], "start": s, "stop": e, "value": t[s:e]} for s, k, e in scan(t, path, least_ratio)] if t else [] for t in b.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(got, _SPANS)], ["doc_id", "secrets"])

    return own.mapInArrow(run, f"doc_id {own.schema['doc_id'].dataType.simpleString()}, secrets array<struct<kind:string,start:bigint,stop:bigint,value:string>>")


_SPANS = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("stop", pa.int64()), ("value", pa.string())]))


def report(docs: DataFrame, path: str | None = None) -> DataFrame:
    """``doc_id``, counts of the base kinds, ``base_sha256`` and ``spans``."""
    path = path or vocabulary_path()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in chunks(batches, "text"):
            found = [scan(t, path) if t else [] for t in b.column("text").to_pylist()]
            written = [[f"{KINDS[k]}:{s}:{e}" for s, k, e in x] for x in found]
            counts = [pa.array([sum(k == n for _, k, _ in x) for x in found], pa.int64()) for n in range(3)]
            base = [hashlib.sha256(",".join(y for y in x if not y.startswith("random")).encode()).hexdigest() for x in written]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), *counts, pa.array(base, pa.string()), pa.array([",".join(x) for x in written], pa.string())], ["doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string")
