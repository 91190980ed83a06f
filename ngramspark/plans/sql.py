"""DuckDB SQL that computes what the plans compute, built from common table expressions."""

from __future__ import annotations

from ..operators.corpus import TOKEN
from ..operators.discounts import FALLBACK
from ..schemas import BEGIN, END, UNKNOWN, context, keys, suffix

EN_TRAIN = "lang = 'en' AND doc_id % 10 <> 0"
EN_TEST = "lang = 'en' AND doc_id % 10 = 0"


def sentences(where: str = "true", name: str = "sent", table: str = "documents", doc_id: str = "doc_id", text: str = "text", lower: bool = True) -> str:
    told = "lower(parts[i])" if lower else "parts[i]"
    return rf"""{name}_parts AS (SELECT {doc_id} AS doc_id, string_split(regexp_replace({text}, '([.!?])[ \t]+', '\1' || chr(10), 'g'), chr(10)) AS parts FROM {table} WHERE {where}),
{name} AS (SELECT doc_id, (i - 1)::INT AS sent_no, regexp_extract_all({told}, '{TOKEN}') AS tokens FROM (SELECT doc_id, parts, unnest(range(1, len(parts) + 1)) AS i FROM {name}_parts) WHERE regexp_matches(parts[i], '[^ \t\r\n\f]'))"""


def windows(n: int, name: str = "win", source: str = "sent", carry: str = "") -> str:
    """``carry``: columns with a comma behind each."""
    padded = f"list_concat(list_concat({[BEGIN] * (n - 1)}::VARCHAR[], tokens), ['{END}'])"
    columns = ", ".join(f"p[j + {n - k}] AS r{k}" for k in range(1, n + 1))
    return f"{name} AS (SELECT {carry}{columns} FROM (SELECT {carry}{padded} AS p, unnest(range(1, len(tokens) + 2)) AS j FROM {source}))"


def csv(names: list[str], table: str = "") -> str:
    return ", ".join(f"{table}.{x}" if table else x for x in names)


def counts(n: int, name: str = "c", source: str = "win") -> str:
    return f"{name} AS (SELECT {csv(keys(n))}, count(*) AS c FROM {source} GROUP BY ALL)"


def adjusted(order: int, top: str = "c", prefix: str = "adj", bos: str = "repeat") -> str:
    """Tables <prefix>1 .. <prefix>N with a and c."""
    out = [f"{prefix}{order}_all AS (SELECT *, c AS a FROM {top})"]
    for n in range(order - 1, 0, -1):
        out.append(f"{prefix}{n}_all AS (SELECT {csv(keys(n))}, sum(c)::BIGINT AS c, CASE WHEN r{n} = '{BEGIN}' THEN sum(c)::BIGINT ELSE count(*) END AS a FROM {prefix}{n + 1}_all GROUP BY {csv(keys(n))})")
    for n in range(1, order + 1):
        where = f"WHERE NOT (r{n} = '{BEGIN}' AND r{n - 1} = '{BEGIN}')" if bos == "single" and n > 1 else ""
        out.append(f"{prefix}{n} AS (SELECT * FROM {prefix}{n}_all {where})")
    return ",\n".join(out)


def count_of_counts(order: int, prefix: str = "adj", name: str = "coc", column: str = "a") -> str:
    rows = " UNION ALL ".join(f"SELECT {n} AS n, " + ", ".join(f"count(*) FILTER ({column} = {k}) AS t{k}" for k in range(1, 5)) + f" FROM {prefix}{n}" for n in range(1, order + 1))
    return f"{name} AS ({rows})"


def discounts(coc: str = "coc", name: str = "disc", extra: str = "") -> str:
    """``extra``: columns of the counts-of-counts to keep, with a comma behind each."""
    y = "(t1::DOUBLE / nullif((t1 + 2 * t2)::DOUBLE, 0))"
    xs = ", ".join(f"{k}::DOUBLE - {k + 1} * {y} * (t{k + 1}::DOUBLE / nullif(t{k}::DOUBLE, 0)) AS x{k}" for k in (1, 2, 3))
    fine = " AND ".join(f"coalesce(x{k} BETWEEN 0 AND {k}, false)" for k in (1, 2, 3))
    ds = ", ".join(f"CASE WHEN {fine} THEN x{k} ELSE {v} END AS d{k}" for k, v in zip((1, 2, 3), FALLBACK, strict=True))
    return f"{name} AS (SELECT {extra}n, {ds}, NOT ({fine}) AS used_fallback FROM (SELECT {extra}n, {xs} FROM {coc}))"


_D = "CASE WHEN a = 0 THEN 0 WHEN a = 1 THEN d1 WHEN a = 2 THEN d2 ELSE d3 END"
_SUMS = "sum(a)::BIGINT AS s, count(*) FILTER (a = 1) AS m1, count(*) FILTER (a = 2) AS m2, count(*) FILTER (a >= 3) AS m3"


def stats(order: int, prefix: str = "adj", disc: str = "disc", name: str = "st") -> str:
    """<name>1 .. <name>N: sums and backoffs of contexts."""
    out = []
    for n in range(1, order + 1):
        group = csv(context(n))
        rows = f"SELECT {group + ', ' if group else ''}{_SUMS} FROM {prefix}{n} {'GROUP BY ' + group if group else ''}"
        out.append(f"{name}{n} AS (SELECT q.*, (d1 * m1 + d2 * m2 + d3 * m3) / s AS b FROM ({rows}) q, (SELECT * FROM {disc} WHERE n = {n}))")
    return ",\n".join(out)


def pseudo(order: int, prefix: str = "adj", disc: str = "disc", st: str = "st", name: str = "u", where: str = "true") -> str:
    out = []
    for n in range(1, order + 1):
        join = f"JOIN {st}{n} USING ({csv(context(n))})" if n > 1 else f", {st}1"
        out.append(f"{name}{n} AS (SELECT {csv(keys(n))}, (a - {_D}) / s AS u, b AS b_ctx FROM {prefix}{n} {join}, (SELECT d1, d2, d3 FROM {disc} WHERE n = {n}) WHERE {where})")
    return ",\n".join(out)


def probabilities(order: int, u: str = "u", st: str = "st", name: str = "p", unk: str = "interpolate", adj: str = "adj") -> str:
    share = f"(SELECT b FROM {st}1) / (SELECT count(*) + 1 FROM {adj}1)"
    gather = {"interpolate": "false", "always": "true", "concentrate": f"({share} < 3e-6)"}[unk]
    out = [f"{name}1 AS (SELECT r1, u + CASE WHEN {gather} THEN 0 ELSE {share} END AS p FROM {u}1 UNION ALL SELECT '{UNKNOWN}', CASE WHEN {gather} THEN (SELECT b FROM {st}1) ELSE {share} END)"]
    for n in range(2, order + 1):
        out.append(f"{name}{n} AS (SELECT {csv(keys(n), 'x')}, x.u + x.b_ctx * y.p AS p FROM {u}{n} x JOIN {name}{n - 1} y USING ({csv(suffix(n))}))")
    return ",\n".join(out)


def joined(order: int, p: str = "p", st: str = "st", name: str = "m") -> str:
    out = []
    for n in range(1, order + 1):
        if n == order:
            out.append(f"{name}{n} AS (SELECT *, NULL::DOUBLE AS b FROM {p}{n})")
        else:
            b = f"(SELECT {', '.join(f'r{k + 1} AS r{k}' for k in range(1, n + 1))}, b FROM {st}{n + 1})"
            out.append(f"{name}{n} AS (SELECT {csv(keys(n))}, p, b FROM {p}{n} FULL JOIN {b} USING ({csv(keys(n))}))")
    return ",\n".join(out)


def model(order: int, where: str = EN_TRAIN, tag: str = "", unk: str = "interpolate", bos: str = "repeat", source: str | None = None) -> str:
    """All tables of a model, their names behind ``tag``: <tag>m1 .. <tag>mN and what they come from. ``source``: a table of sentences that is there already."""
    t = tag
    parts = [] if source else [sentences(where, f"{t}sent")]
    parts += [windows(order, f"{t}win", source or f"{t}sent"), counts(order, f"{t}c", f"{t}win"), adjusted(order, f"{t}c", f"{t}adj", bos), count_of_counts(order, f"{t}adj", f"{t}coc"), discounts(f"{t}coc", f"{t}disc"), stats(order, f"{t}adj", f"{t}disc", f"{t}st"), pseudo(order, f"{t}adj", f"{t}disc", f"{t}st", f"{t}u"), probabilities(order, f"{t}u", f"{t}st", f"{t}p", unk, f"{t}adj"), joined(order, f"{t}p", f"{t}st", f"{t}m")]
    return ",\n".join(parts)


def scored(order: int, source: str, name: str = "scored", m: str = "m", carry: str = "times") -> str:
    """<name>: r1 .. rN, carry, p, matched, oov of the rows of ``source``."""
    out = [f"{name}1 AS (SELECT q.*, coalesce(e.p, (SELECT p FROM {m}1 WHERE r1 = '{UNKNOWN}')) AS p, CASE WHEN e.p IS NULL THEN 0 ELSE 1 END AS matched, e.p IS NULL AS oov FROM {source} q LEFT JOIN (SELECT r1, p FROM {m}1 WHERE p IS NOT NULL AND r1 <> '{UNKNOWN}') e ON q.r1 = e.r1)"]
    for n in range(2, order + 1):
        on = " AND ".join(f"q.{k} = e.{k}" for k in keys(n))
        ctx = " AND ".join(f"q.r{k + 1} = f.r{k}" for k in range(1, n))
        out.append(f"{name}{n} AS (SELECT {csv(keys(order), 'q')}, q.{carry.replace(', ', ', q.')}, coalesce(e.p, coalesce(f.b, 1.0) * q.p) AS p, CASE WHEN e.p IS NOT NULL THEN {n} ELSE q.matched END AS matched, q.oov FROM {name}{n - 1} q LEFT JOIN (SELECT * FROM {m}{n} WHERE p IS NOT NULL) e ON {on} LEFT JOIN (SELECT * FROM {m}{n - 1} WHERE b IS NOT NULL) f ON {ctx})")
    return ",\n".join(out) + f",\n{name} AS (SELECT * FROM {name}{order})"


def test_windows(order: int, where: str = EN_TEST, name: str = "tw", source: str | None = None) -> str:
    own = [] if source else [sentences(where, f"{name}_sent")]
    return ",\n".join([*own, windows(order, f"{name}_win", source or f"{name}_sent"), f"{name} AS (SELECT {csv(keys(order))}, count(*) AS times FROM {name}_win GROUP BY ALL)"])


PERPLEXITY = "sum(times)::BIGINT AS n_tokens, coalesce(sum(times) FILTER (oov), 0)::BIGINT AS n_oov, round(pow(10, -sum(log10(p) * times) / sum(times)), 6) AS ppl, round(pow(10, -(sum(log10(p) * times) FILTER (NOT oov)) / nullif(sum(times) FILTER (NOT oov), 0)), 6) AS ppl_known"


def gram(n: int, table: str = "") -> str:
    return f"concat_ws(' ', {csv(list(reversed(keys(n))), table)})"
