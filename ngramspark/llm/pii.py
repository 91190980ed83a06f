"""Personal data: patterns propose spans, checksums confirm them, nearby words adjust their score.

All of it is DataFrame expressions. Matches come from ``regexp_extract_all``, what
lies between them from ``split`` by the same pattern; both are linear in the text,
and a match's place follows from the lengths before it. Context is the text itself
within ``REACH`` characters before and after a span, read from blocks of the text. Patterns are written so that
a search never begins in the middle of a run that it has refused, and without
backtracking, so very long runs cost linear time and no stack.

Defined results: null and empty texts have no spans; ids and repeated rows are kept
as they are; extra columns are ignored (``find``) or passed on (``redact``).
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

_OCTET = "0*(?:25[0-5]|2[0-4][0-9]|1?[0-9]?[0-9])"
#: Characters before and after a span in which context words count, and the score that optional kinds need.
REACH, LEAST = 48, 0.6


@dataclass(frozen=True)
class Kind:
    """``hint``: a pattern without which no match can occur. ``prior``: score without context; ``base``: reported whatever the score."""

    name: str
    pattern: str
    hint: str
    prior: float
    words: str
    base: bool = True

    def score(self, around: Column) -> Column:
        """From the prior, and from context words in the lower-cased text around a match."""
        return F.least(F.lit(1.0), F.lit(self.prior) + F.when(around.rlike(self.words), F.lit(0.3)).otherwise(F.lit(0.0)))

    def valid(self, match: Column) -> Column:
        digits = F.regexp_replace(match, "[^0-9]", "")
        n = F.length(digits)
        if self.name == "ip":
            return match.rlike(rf"^{_OCTET}(?:\.{_OCTET}){{3}}$")
        if self.name == "card":
            return n.between(13, 19) & F.call_function("luhn_check", digits)
        if self.name == "phone":
            return n.between(9, 15)
        if self.name == "iban":
            return _mod97(F.regexp_replace(match, " ", "")) == 1
        if self.name == "national_id":
            return ~match.rlike("^(?:000|666|9[0-9][0-9])|-00-|-0000$")
        return F.lit(True)


#: Characters of account numbers by country, so that a word behind a number isn't taken into it.
_ACCOUNTS = {
    15: "NO", 16: "BE", 18: "DK FI FK FO GL NL SD", 19: "MK SI", 20: "AT BA EE KZ LT LU MN XK", 21: "CH HR LI LV", 22: "BG BH CR DE GB GE IE ME RS VA",
    23: "AE GI IL IQ OM SO TL", 24: "AD CZ ES MD PK RO SA SE SK TN VG", 25: "LY PT ST", 26: "IS TR", 27: "BI DJ FR GR IT MC MR SM", 28: "AL AZ BY CY DO GT HN HU LB NI PL SV",
    29: "BR EG PS QA UA", 30: "JO KW MU YE", 31: "MT SC", 32: "LC", 33: "RU",
}


def _account_pattern() -> str:
    """Account numbers in groups of four, as long as their country has them; those of other countries as long as they go."""
    known = []
    for n, countries in _ACCOUNTS.items():
        rest = f"(?: ?[A-Z0-9]{{{n % 4}}})" if n % 4 else ""
        known.append(f"(?:{countries.replace(' ', '|')})[0-9]{{2}}(?: ?[A-Z0-9]{{4}}){{{n // 4 - 1}}}{rest}")
    other = f"(?!{'|'.join(_ACCOUNTS.values()).replace(' ', '|')})[A-Z]{{2}}[0-9]{{2}}(?: ?[A-Z0-9]{{4}}){{2,7}}(?: ?[A-Z0-9]{{1,3}})?"
    return f"(?<![A-Za-z0-9])(?:{'|'.join([*known, other])})(?![A-Za-z0-9])"


KINDS = (
    Kind("email", r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++", "@", 0.9, "mail|contact|write"),
    Kind("ip", r"(?:\G|(?<![0-9]))[0-9]++(?:\.[0-9]++){3}", r"[0-9]\.[0-9]", 0.6, r"\bip\b|host|server|address|login"),
    Kind("card", r"[0-9](?:[\x20-]?[0-9]){12,}+", "[0-9][ 0-9-][0-9]", 0.8, "card|visa|credit|debit|payment|karte|carte|tarjeta"),
    Kind("phone", r"\+[0-9][\x20().0-9-]+[0-9]", "[+][0-9]", 0.7, r"\btel|phone|call|mobil|fax"),
    Kind("iban", _account_pattern(), "[A-Z][A-Z][0-9][0-9]", 0.9, "iban|account|bank|konto|compte|cuenta", False),
    Kind("national_id", r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])", "[0-9]-[0-9][0-9]-[0-9]", 0.3, r"\bssn\b|social security|identity|national id", False),
)


def _mod97(account: Column) -> Column:
    """The remainder that is 1 for a valid account number: head moved to the end, letters as 10 to 35, taken piecewise."""
    turned = F.concat(F.substring(account, 5, 64), F.substring(account, 1, 4))
    return F.aggregate(
        F.split(turned, "(?!^|$)"),
        F.lit(0),
        lambda so_far, c: F.when(c.rlike("[0-9]"), so_far * 10 + c.cast("int")).otherwise(so_far * 100 + F.ascii(c) - 55) % 97,
    )


def _matches(text: Column, kind: Kind) -> Column:
    """All matches of the kind's pattern; the pattern itself only runs where its hint is found."""
    found = F.contains(text, F.lit(kind.hint)) if kind.name == "email" else text.rlike(kind.hint)
    return F.when(found, F.regexp_extract_all(text, F.lit(kind.pattern), F.lit(0))).otherwise(F.array().cast("array<string>"))


def _between(text: Column, matches: Column, kind: Kind) -> Column:
    """What lies before each match, and after the last."""
    return F.when(F.size(matches) > 0, F.split(text, kind.pattern, -1)).otherwise(F.array().cast("array<string>"))


_BLOCK = 64


def _total(a: Column) -> Column:
    return F.aggregate(a, F.lit(0), lambda x, y: x + y)


def _blocks(lengths: Column) -> Column:
    """Totals of each ``_BLOCK`` elements."""
    last = F.floor((F.size(lengths) - 1) / _BLOCK).cast("int")
    return F.when(F.size(lengths) > 0, F.transform(F.sequence(F.lit(0), last), lambda b: _total(F.slice(lengths, b * _BLOCK + 1, F.lit(_BLOCK)))))


def _before(blocks: Column) -> Column:
    """Totals of the blocks before each block."""
    return F.transform(blocks, lambda _, i: _total(F.slice(blocks, F.lit(1), i)))


def _starts(lengths: Column, before: Column) -> Column:
    """Running totals before each element, by blocks, so that many matches in one text don't cost their square."""
    block = lambda i: F.floor(i / _BLOCK).cast("int")
    return F.transform(lengths, lambda _, i: F.get(before, block(i)) + _total(F.slice(lengths, block(i) * _BLOCK + 1, i % _BLOCK)))


_PIECE = 256


def _pieces(text: Column) -> Column:
    """The text in pieces of ``_PIECE`` code points, from which parts of it are read without a walk from its beginning."""
    return F.regexp_extract_all(text, F.lit(f"(?s).{{1,{_PIECE}}}"), F.lit(0))


def _part(pieces: Column, start: Column, stop: Column) -> Column:
    """The text from start to stop."""
    first = F.floor(start / _PIECE).cast("int")
    held = F.slice(pieces, first + 1, F.floor(stop / _PIECE).cast("int") - first + 1)
    return F.substring(F.array_join(held, ""), start - first * _PIECE + 1, F.greatest(stop - start, F.lit(0)))


def find(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """``doc_id`` and, for each kind, an array of (kind, start, stop, value, score), by start; places in code points."""
    return _spans(docs.select(F.col(doc_id).alias("row"), F.coalesce(F.col(text), F.lit("")).alias("text"))).select(F.col("row").alias("doc_id"), *(k.name for k in KINDS))


def _spans(df: DataFrame) -> DataFrame:
    """``row, text, pieces`` and the spans of each kind. ``df``: row, text."""
    names = [k.name for k in KINDS]
    df = df.select("row", "text", *(_matches(F.col("text"), k).alias(f"m_{k.name}") for k in KINDS))
    some = F.lit(False)
    for x in names:
        some = some | (F.size(f"m_{x}") > 0)
    df = df.select("*", F.when(some, _pieces(F.col("text"))).otherwise(F.array().cast("array<string>")).alias("pieces"), *(F.transform(_between(F.col("text"), F.col(f"m_{k.name}"), k), F.length).alias(f"b_{k.name}") for k in KINDS))
    # one struct a match: the text length before it, its own length, its value
    df = df.select("row", "text", "pieces", *(_placed(x).alias(f"m_{x}") for x in names))
    df = df.select("*", *(F.transform(f"m_{x}", lambda s: s["gap"] + s["n"]).alias(f"l_{x}") for x in names))
    # each array that a lambda reads is a column of its own and passed on once more: the optimiser then keeps it, where it would else put its expression into the lambda and evaluate it for each element
    df = df.select("*", *(_blocks(F.col(f"l_{x}")).alias(f"t_{x}") for x in names))
    df = df.select("*", *(_before(F.col(f"t_{x}")).alias(f"p_{x}") for x in names))
    df = df.select("*", *(_starts(F.col(f"l_{x}"), F.col(f"p_{x}")).alias(f"s_{x}") for x in names))
    return df.select("row", "text", "pieces", *(_scored(k).alias(k.name) for k in KINDS))


def _placed(name: str) -> Column:
    m = F.col(f"m_{name}")
    return F.zip_with(m, F.slice(f"b_{name}", F.lit(1), F.size(m)), lambda m, gap: F.struct(gap.alias("gap"), F.length(m).alias("n"), m.alias("value")))


def _scored(kind: Kind) -> Column:
    start = lambda m, i: F.get(f"s_{kind.name}", i) + m["gap"]
    at = F.transform(F.col(f"m_{kind.name}"), lambda m, i: F.struct(start(m, i).alias("start"), (start(m, i) + m["n"]).alias("stop"), m["value"].alias("value")))
    scored = F.transform(
        F.filter(at, lambda s: kind.valid(s["value"])),
        lambda s: F.struct(F.lit(kind.name).alias("kind"), s["start"].alias("start"), s["stop"].alias("stop"), s["value"].alias("value"), kind.score(_around(s["start"], s["stop"])).alias("score")),
    )
    return F.filter(scored, lambda s: F.lit(kind.base) | (s["score"] >= LEAST))


def _around(start: Column, stop: Column) -> Column:
    """The lower-cased text before and after a span, a line break between."""
    before = _part(F.col("pieces"), F.greatest(start - REACH, F.lit(0)), start)
    return F.lower(F.concat_ws("\n", before, _part(F.col("pieces"), stop, stop + REACH)))


def report(docs: DataFrame) -> DataFrame:
    """``doc_id``, counts of the base kinds, ``base_sha256`` and ``spans``."""
    found = find(docs)
    written = lambda k: F.transform(k, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["stop"].cast("string")))
    base = [k.name for k in KINDS if k.base]
    return found.select(
        "doc_id",
        *(F.size(k).cast("long").alias(f"n_{k}") for k in base),
        F.sha2(F.concat_ws(",", *(written(k) for k in base)), 256).alias("base_sha256"),
        F.concat_ws(",", *(written(k.name) for k in KINDS)).alias("spans"),
    )


def redact(docs: DataFrame, text: str = "text") -> DataFrame:
    """The frame with each confirmed span of its texts replaced by its kind in brackets; spans that overlap are replaced as one, by the kind that begins first, the longest of these. A null text stays null."""
    names = docs.columns
    df = _spans(docs.select(F.struct(*names).alias("row"), F.coalesce(F.col(text), F.lit("")).alias("text")))
    # by start, the longest first
    df = df.select("row", "text", "pieces", F.array_sort(F.flatten(F.array(*(F.transform(k.name, lambda s: F.struct(s["start"].alias("start"), (-s["stop"]).alias("back"), s["kind"].alias("kind"))) for k in KINDS)))).alias("found"))
    df = df.select("*", F.transform("found", lambda s: -s["back"]).alias("stops"))
    # the furthest stop before each span, by blocks
    last = F.floor((F.size("stops") - 1) / _BLOCK).cast("int")
    df = df.select("*", F.when(F.size("stops") > 0, F.transform(F.sequence(F.lit(0), last), lambda b: F.array_max(F.slice("stops", b * _BLOCK + 1, F.lit(_BLOCK))))).alias("tops"))
    df = df.select("*", F.transform("tops", lambda _, i: F.array_max(F.slice("tops", F.lit(1), i))).alias("ahead"))
    block = lambda i: F.floor(i / _BLOCK).cast("int")
    reach = lambda i: F.coalesce(F.greatest(F.get("ahead", block(i)), F.array_max(F.slice("stops", block(i) * _BLOCK + 1, i % _BLOCK))), F.get("ahead", block(i)), F.lit(0))
    df = df.select("*", F.transform("found", lambda s, i: F.struct(s["start"].alias("start"), s["kind"].alias("kind"), reach(i).alias("reach"))).alias("reached"))
    # a span that begins before that stop goes with those before it; the text between the others stays
    df = df.select("*", F.filter("reached", lambda s: s["start"] >= s["reach"]).alias("heads"))
    parts = F.transform("heads", lambda s: F.concat(_part(F.col("pieces"), s["reach"], s["start"]), F.lit("["), F.upper(s["kind"]), F.lit("]")))
    rest = _part(F.col("pieces"), F.array_max("stops"), F.size("pieces") * _PIECE)
    clean = F.when(F.size("heads") > 0, F.concat(F.array_join(parts, ""), rest)).otherwise(F.col("text"))
    return df.select(*(F.when(F.col("row")[c].isNotNull(), clean).alias(c) if c == text else F.col("row")[c].alias(c) for c in names))
