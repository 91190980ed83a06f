"""Connected components of a table of links, distributed.

Each round every partition contracts its own links with a union-find to stars around
least ids, links are dealt by their larger end, and ends that have a smaller
neighbour themselves are replaced by it. A round ends in a reliable checkpoint. It
stops when all links are stars that don't touch. Links that fit one task, ``LINKS`` at
most, are contracted there at once; more never meet in one place.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .frames import cut


def _contract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    parent: dict[int, int] = {}

    def root(x: int) -> int:
        top = x
        while (up := parent.get(top, top)) != top:
            top = up
        while (up := parent.get(x, x)) != top:
            parent[x] = top
            x = up
        return top

    for b in batches:
        for x, y in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
            x, y = root(x), root(y)
            if x != y:
                parent[max(x, y)] = min(x, y)
    hi = list(parent)
    yield pa.RecordBatch.from_arrays([pa.array(hi, pa.int64()), pa.array([root(x) for x in hi], pa.int64())], ["hi", "lo"])


#: Links that one task contracts: some 50 MB.
LINKS = 1 << 18
#: Parts that the links of one node are spread over.
_SALT = 32


def components(links: DataFrame, a: str = "a", b: str = "b", most: int = LINKS) -> DataFrame:
    """``node, component_id`` for every node that isn't the least of its component. ``links``: two long columns, in any order, with repeats or without; nulls link nothing."""
    e = cut(links.filter(F.col(a) != F.col(b)).select(F.greatest(a, b).alias("hi"), F.least(a, b).alias("lo")))
    while e.count() > most:
        e = cut(e.repartition("hi").mapInArrow(_contract, "hi long, lo long"))
        up = e.groupBy(F.col("hi").alias("at")).agg(F.min("lo").alias("up"), F.count("*").alias("n"))
        # roots that have a smaller neighbour: a row each, however many links end there
        moved = cut(e.select(F.col("lo").alias("at")).distinct().join(up, "at").select("at", "up"))
        if moved.isEmpty() and up.filter("n > 1").isEmpty():
            return e.select(F.col("hi").alias("node"), F.col("lo").alias("component_id"))
        # links of one root are dealt over several tasks, which each have its row
        salted = e.withColumn("salt", F.pmod(F.xxhash64("hi"), F.lit(_SALT)).cast("int"))
        spread = moved.withColumn("part", F.explode(F.sequence(F.lit(0), F.lit(_SALT - 1))))
        e = cut(salted.join(spread, (F.col("lo") == F.col("at")) & (F.col("salt") == F.col("part")), "left").select("hi", F.coalesce("up", "lo").alias("lo")))
    return cut(e.coalesce(1).mapInArrow(_contract, "hi long, lo long")).select(F.col("hi").alias("node"), F.col("lo").alias("component_id"))
