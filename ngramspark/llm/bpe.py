"""BPE encoding and decoding with forced boundaries.

A merge only ever makes tokens of the vocabulary, so two neighbouring bytes that
stand next to each other inside no token can't end up in one token: between them
lies a certain cut, provided that the pre-tokeniser also cuts there for sure. A
text falls into fragments at these cuts; each fragment is encoded on its own and
the ids are concatenated. Fragments repeat (they are mostly words), so a worker
encodes a distinct fragment once and keeps the result in a bounded cache.

``tests/llm/test_documents.py`` holds ids and decoded texts against the library's own
``encode`` and ``decode`` on whole texts.

Defined results: null and empty texts have no ids and decode to an empty text; a
text without any cut is one fragment; repeated rows give repeated rows; other
columns are ignored.
"""

from __future__ import annotations

import hashlib
import os
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .words import SPACE, byte_view, chunks

#: Distinct fragments that a worker keeps at most, in each of two generations.
CACHE_SIZE = 200_000
#: Bytes of text encoded at once.
CHUNK = 4 << 20


def vocabulary_path() -> str:
    from ngramspark import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def _byte_of_letter() -> dict[str, int]:
    """Byte-level vocabularies write each byte as a printable letter: printable Latin-1 as itself, the others from U+0100 on."""
    plain = [b for b in range(256) if 0x21 <= b <= 0x7E or 0xA1 <= b <= 0xAC or 0xAE <= b <= 0xFF]
    out = {chr(b): b for b in plain}
    rest = [b for b in range(256) if b not in set(plain)]
    return out | {chr(256 + i): b for i, b in enumerate(rest)}


def inside_pairs(tokens: list[str], literal: list[str], suffix: str = "</w>") -> np.ndarray:
    """``[a, b]``: whether byte b follows byte a inside any token (``literal``: tokens written as plain text)."""
    letters = _byte_of_letter()
    out = np.zeros((256, 256), bool)
    for raw in [*(bytes(letters[c] for c in t.removesuffix(suffix) if c in letters) for t in tokens), *(t.encode() for t in literal)]:
        got = np.frombuffer(raw, np.uint8)
        out[got[:-1], got[1:]] = True
    return out


def certain_pairs() -> np.ndarray:
    """``[a, b]``: whether the pre-tokeniser cuts between bytes a and b in any surroundings.

    Its pieces are letter runs, single digits, runs of other visible characters, and
    contractions that begin with an apostrophe; none holds white space. So it cuts
    before white space, and between ASCII letters, digits and other signs, the
    apostrophe apart. Both sides are ASCII or the second is white space, so no
    normalisation reaches over the cut.
    """
    letter, digit, sign = np.zeros(256, bool), np.zeros(256, bool), np.zeros(256, bool)
    for x in range(0x21, 0x7F):
        c = chr(x)
        letter[x], digit[x] = c.isalpha(), c.isdigit()
        sign[x] = not (c.isalnum() or c == "'")
    out = np.outer(~SPACE, SPACE)
    for a, b in ((letter, sign), (sign, letter), (letter, digit), (digit, letter), (sign, digit), (digit, sign), (digit, digit)):
        out |= np.outer(a, b)
    return out


class Codec:
    """Encoder and decoder of one vocabulary file, in one process."""

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        t = self.tokenizer = Tokenizer.from_file(path)
        t.no_truncation()
        t.no_padding()
        special = {x.content for x in t.get_added_tokens_decoder().values()}
        self.cuts = (certain_pairs() & ~inside_pairs([x for x in t.get_vocab() if x not in special], list(special))).ravel()
        self.names = pa.array([t.id_to_token(i) or "" for i in range(t.get_vocab_size())], pa.string())
        self.plain = t.decoder is None
        self.young: dict[bytes, bytes] = {}
        self.old: dict[bytes, bytes] = {}

    def fragments(self, texts: pa.Array) -> tuple[pa.Array, np.ndarray]:
        """The fragments of a column, and at which fragment each row begins."""
        data, offsets = byte_view(texts)
        flag = np.zeros(len(data) + 1, bool)
        if len(data):
            flag[1:-1] = self.cuts[(data[:-1].astype(np.int32) << 8) | data[1:]]
        flag[offsets] = True
        bounds = np.flatnonzero(flag)
        found = pa.Array.from_buffers(pa.large_binary(), len(bounds) - 1, [None, pa.py_buffer(bounds.astype(np.int64)), pa.py_buffer(np.ascontiguousarray(data))])
        return found, np.searchsorted(bounds, offsets)

    def _ids(self, distinct: list[bytes]) -> list[bytes]:
        young, old = self.young, self.old
        out = [young.get(x) for x in distinct]
        missing = []
        for i, x in enumerate(out):
            if x is None:
                if (known := old.get(distinct[i])) is None:
                    missing.append(i)
                else:
                    out[i] = young[distinct[i]] = known
        for at in range(0, len(missing), 4096):
            part = missing[at : at + 4096]
            for i, e in zip(part, self.tokenizer.encode_batch_fast([distinct[i].decode() for i in part], add_special_tokens=False), strict=True):
                out[i] = young[distinct[i]] = np.array(e.ids, "<u4").tobytes()
        if len(young) > CACHE_SIZE:
            self.old, self.young = young, {}
        return out

    def encode(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """All rows' ids in one array, and the offsets of the rows in it."""
        found, first = self.fragments(texts)
        if not len(found):
            return np.zeros(0, "<u4"), np.zeros(len(first), np.int64)
        coded = found.dictionary_encode()
        got = self._ids(coded.dictionary.to_pylist())
        size = np.fromiter((len(x) // 4 for x in got), np.int64, len(got))
        flat = np.frombuffer(b"".join(got), "<u4")
        which = coded.indices.to_numpy(zero_copy_only=False)
        lens = size[which]
        ends = np.zeros(len(lens) + 1, np.int64)
        np.cumsum(lens, out=ends[1:])
        at = np.repeat((np.cumsum(size) - size)[which] - ends[:-1], lens)
        at += np.arange(len(at))
        return flat[at], ends[first]

    def decode(self, ids: np.ndarray, offsets: np.ndarray) -> list[bytes]:
        """The decoded text of each row, special tokens kept. Without a decoder in the file, tokens are joined by a blank."""
        if not self.plain:
            return [self.tokenizer.decode(ids[a:b].tolist(), skip_special_tokens=False).encode() for a, b in zip(offsets[:-1], offsets[1:], strict=True)]
        lists = pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), self.names.take(pa.array(ids)))
        return pc.binary_join(lists, " ").cast(pa.binary()).to_pylist()


@lru_cache(maxsize=4)
def codec(path: str) -> Codec:
    """One codec for each vocabulary and worker process; its cache serves all tasks of the worker."""
    return Codec(path)


def encode(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", path: str | None = None) -> DataFrame:
    """``doc_id`` and ``ids`` (array of int)."""
    path = path or vocabulary_path()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in chunks(batches, "text", CHUNK):
            ids, offsets = codec(path).encode(b.column("text"))
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), pa.array(ids.astype(np.int32)))], ["doc_id", "ids"])

    own = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text"))
    return own.mapInArrow(run, f"doc_id {own.schema['doc_id'].dataType.simpleString()}, ids array<int>")


def decode(coded: DataFrame, path: str | None = None) -> DataFrame:
    """``doc_id`` and ``text`` from the output of ``encode``; null ids decode to an empty text."""
    path = path or vocabulary_path()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            lists = b.column("ids").to_pylist()
            offsets = np.cumsum([0, *(len(x or ()) for x in lists)])
            ids = np.array([i for x in lists for i in x or ()], np.int64)
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array([x.decode() for x in codec(path).decode(ids, offsets)], pa.string())], ["doc_id", "text"])

    own = coded.select("doc_id", "ids")
    return own.mapInArrow(run, f"doc_id {own.schema['doc_id'].dataType.simpleString()}, text string")


def digests(docs: DataFrame, path: str | None = None) -> DataFrame:
    """One row for each document: ``doc_id, n_tokens, ids_sha256, decoded_sha256``; ids and decoded texts are made and digested chunk by chunk."""
    path = path or vocabulary_path()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in chunks(batches, "text", CHUNK):
            ids, offsets = codec(path).encode(b.column("text"))
            sha = [hashlib.sha256(memoryview(ids[s:e]).cast("B") if e > s else b"").hexdigest() for s, e in zip(offsets[:-1], offsets[1:], strict=True)]
            back = [hashlib.sha256(x).hexdigest() for x in codec(path).decode(ids, offsets)]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(np.diff(offsets)), pa.array(sha, pa.string()), pa.array(back, pa.string())], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")
