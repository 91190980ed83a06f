"""Quality rules as a bitmask ledger.

One pass measures every document and evaluates every rule; the ledger keeps the
measurements and one bit per failed rule. A policy is a named set of rules, i.e. a
mask: applying one, comparing versions and asking what each rule alone removes are
bitwise expressions over the ledger, and never read a text again.

Defined results: a null or empty text has no words, all measures 0, and fails
``too_short``; a null id stays null; repeated rows give repeated ledger rows; an
empty table gives an empty ledger. Columns other than id and text are not read by
``ledger``; ``keep`` passes them on unchanged, whatever their names.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .frames import fresh
from .words import Words, chunks, per_row

MEASURES = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines", "n_letters", "n_capitals", "n_bangs")

_SYMBOL, _LETTER, _CAPITAL = np.zeros(256, bool), np.zeros(256, bool), np.zeros(256, bool)
_SYMBOL[list(b"#*$%&|<>")] = True
_CAPITAL[ord("A") : ord("Z") + 1] = True
_LETTER[ord("a") : ord("z") + 1] = True
_LETTER |= _CAPITAL


@dataclass(frozen=True)
class Rule:
    """``failed``: a SQL condition over the measures, in whole numbers. The place in RULES is the bit."""

    name: str
    failed: str


RULES = (
    Rule("too_short", "n_words < 50"),
    Rule("repeated_words", "100 * n_repeat_words > 50 * n_words"),
    Rule("symbols", "10 * n_symbols > n_words"),
    Rule("repeated_lines", "n_dup_lines > 3 AND 100 * n_dup_lines > 30 * n_lines"),
    Rule("word_length", "word_chars < 2 * n_words OR word_chars > 15 * n_words"),
    Rule("capitals", "2 * n_capitals > n_letters AND n_letters > 0"),
    Rule("exclamations", "5 * n_bangs > n_words"),
)

#: Versioned policies: the rules that each applies.
POLICIES = {
    "base-1": ("too_short", "repeated_words"),
    "web-1": ("too_short", "repeated_words", "symbols", "repeated_lines", "word_length"),
    "web-2": tuple(r.name for r in RULES),
}
CURRENT = "web-2"


def mask(names: tuple[str, ...]) -> int:
    bits = {r.name: 1 << i for i, r in enumerate(RULES)}
    return sum(bits[x] for x in dict.fromkeys(names))


def _repeated_words(codes: np.ndarray, n_codes: int, first: np.ndarray, width: int = 3) -> np.ndarray:
    """For each row, how many words lie in a window of ``width`` words that the row has twice or more; exact, by codes."""
    out = np.zeros(len(first) - 1, np.int64)
    n = len(codes) - width + 1
    if n <= 0:
        return out
    key, size = codes[:n].astype(np.uint64), n_codes
    for k in range(1, width):
        if size * n_codes >= 1 << 64:
            values, key = np.unique(key, return_inverse=True)
            key, size = key.astype(np.uint64), len(values)
        key = key * np.uint64(n_codes) + codes[k : n + k].astype(np.uint64)
        size *= n_codes
    for i in np.flatnonzero(np.diff(first) > width):
        own = key[first[i] : first[i + 1] - width + 1]
        order = np.argsort(own)
        same = own[order[1:]] == own[order[:-1]]
        if same.any():
            twice = np.zeros(len(own) + width - 1, bool)
            at = np.concatenate([order[1:][same], order[:-1][same]])
            for k in range(width):
                twice[at + k] = True
            out[i] = np.count_nonzero(twice)
    return out


def _lines(text: str | None) -> tuple[int, int]:
    """Lines with a word, and how many of them equal an earlier line."""
    seen = [x for x in (text or "").split("\n") if x.strip(" \t\n\x0b\x0c\r")]
    return len(seen), len(seen) - len(set(seen))


def measures(texts: pa.Array) -> dict[str, np.ndarray]:
    w = Words(texts)
    lines = np.array([_lines(x) for x in texts.to_pylist()], np.int64).reshape(-1, 2)
    return {
        "n_words": np.diff(w.first),
        "word_chars": per_row(~w.space & ((w.data & 0xC0) != 0x80), w.offsets),
        "n_symbols": per_row(_SYMBOL[w.data], w.offsets),
        "n_dup_lines": lines[:, 1],
        "n_repeat_words": _repeated_words(w.codes, max(1, len(w.vocabulary)), w.first),
        "n_lines": lines[:, 0],
        "n_letters": per_row(_LETTER[w.data], w.offsets),
        "n_capitals": per_row(_CAPITAL[w.data], w.offsets),
        "n_bangs": per_row(w.data == ord("!"), w.offsets),
    }


def _measured(df: DataFrame, text: str, names: dict[str, str]) -> DataFrame:
    """The frame with the measures behind its columns, under the given names."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in chunks(batches, text):
            got = measures(b.column(text))
            yield pa.RecordBatch.from_arrays([*b.columns, *(pa.array(got[k]) for k in MEASURES)], [*b.schema.names, *(names[k] for k in MEASURES)])

    return df.mapInArrow(run, T.StructType([*df.schema.fields, *(T.StructField(names[k], T.LongType()) for k in MEASURES)]))


def fail_bits(names: dict[str, str] | None = None) -> Column:
    """All rules over the measure columns (``names``: what they are called, if not as in MEASURES), as one integer."""
    named = lambda failed: " ".join(f"`{(names or {}).get(x, x)}`" if x in MEASURES else x for x in failed.split(" "))
    bits = [F.when(F.expr(named(r.failed)), F.lit(1 << i)).otherwise(F.lit(0)) for i, r in enumerate(RULES)]
    total = bits[0]
    for b in bits[1:]:
        total = total.bitwiseOR(b)
    return total.cast("long")


def ledger(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """``doc_id``, the measures and ``fail_bits``: every rule evaluated once for every document."""
    own = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text"))
    return _measured(own, "text", {k: k for k in MEASURES}).drop("text").withColumn("fail_bits", fail_bits())


def verdict(bits: Column, policy: str = CURRENT) -> Column:
    """Whether a policy keeps a document with these bits."""
    return bits.bitwiseAND(F.lit(mask(POLICIES[policy])).cast("long")) == 0


def apply_policy(book: DataFrame, policy: str = CURRENT) -> DataFrame:
    return book.withColumn("kept", verdict(F.col("fail_bits"), policy)).withColumn("policy", F.lit(policy))


def ablation(book: DataFrame, policy: str = CURRENT) -> DataFrame:
    """For each rule of the policy: documents failing it, failing only it (what dropping the rule would bring back), and what the rest removes.

    One aggregation of the ledger without a shuffle of rows: bit counts are combined before the exchange.
    """
    own = F.col("fail_bits").bitwiseAND(F.lit(mask(POLICIES[policy])).cast("long"))
    sums, names = [], list(dict.fromkeys(POLICIES[policy]))
    for x in names:
        bit = F.lit(mask((x,))).cast("long")
        sums += [F.count_if(own.bitwiseAND(bit) != 0).alias(f"{x}_fails"), F.count_if(own == bit).alias(f"{x}_only"), F.count_if(own.bitwiseAND(F.lit(mask(POLICIES[policy]) & ~mask((x,))).cast("long")) != 0).alias(f"{x}_rest")]
    one = book.agg(*sums)
    return one.select(F.inline(F.array(*(F.struct(F.lit(policy).alias("policy"), F.lit(x).alias("rule"), F.col(f"{x}_fails").alias("n_fails"), F.col(f"{x}_only").alias("n_only"), F.col(f"{x}_rest").alias("n_without")) for x in names))))


def keep(docs: DataFrame, policy: str = CURRENT, text: str = "text") -> DataFrame:
    """The documents that a policy keeps, with all their columns."""
    names: dict[str, str] = {}
    for k in MEASURES:
        names[k] = fresh(docs, f"quality_{k}")
    out = _measured(docs, text, names)
    bits = fresh(out, "quality_bits")
    return out.withColumn(bits, fail_bits(names)).filter(verdict(F.col(bits), policy)).select(*docs.columns)
