"""Names shared by all modules: markers, and the reversed key columns of n-gram tables.

An n-gram is a row of columns r1 .. rn, last word first: r1 is its last word. So the
context of a row is (r2 .. rn), and what is left without its first word is (r1 ..
r(n-1)). Key columns are never arrays: separate columns let the planner see that a
table dealt by (r1, r2) is already dealt for every grouping and join on more of them.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import types as T

BEGIN, END, UNKNOWN = "<s>", "</s>", "<unk>"
#: What stands for the markers where words are numbers; ids count from 0, and a 64-bit hash is none of these.
NUMBERED = {BEGIN: -1, END: -2, UNKNOWN: -3}


def marker(df: DataFrame, name: str, column: str = "r1"):
    """A marker as the frame's words are written: text or number."""
    kind = df.schema[column].dataType
    kind = kind.elementType if isinstance(kind, T.ArrayType) else kind
    return name if isinstance(kind, T.StringType) else NUMBERED[name]


def keys(n: int) -> list[str]:
    """r1 .. rn."""
    return [f"r{k}" for k in range(1, n + 1)]


def context(n: int) -> list[str]:
    """Key columns of an n-gram's context: r2 .. rn."""
    return keys(n)[1:]


def suffix(n: int) -> list[str]:
    """Key columns without the first word: r1 .. r(n-1)."""
    return keys(n)[:-1]
