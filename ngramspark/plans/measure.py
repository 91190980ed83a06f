"""Measures of cost and of accuracy."""

from __future__ import annotations

import os
import re
import time
from collections.abc import Iterator, Mapping
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators.score import perplexity
from .estimate import NGramModel
from .staging import keep

__all__ = ["perplexity", "oov_rate", "ngram_counts", "mass_error", "bleu", "bleu_stats", "exchanges", "run", "relative", "peak_memory", "read_event_log", "model_bytes"]


def oov_rate(scored: DataFrame) -> DataFrame:
    return scored.select((F.col("n_oov") / F.col("n_tokens")).alias("oov_rate"))


def ngram_counts(model: NGramModel) -> DataFrame:
    """``n, unique``: rows with a probability; the unknown word isn't counted."""
    out = None
    for n, df in model.orders.items():
        row = df.where("p IS NOT NULL").agg((F.count("*") - (1 if n == 1 else 0)).alias("unique")).select(F.lit(n).alias("n"), "unique")
        out = row if out is None else out.unionByName(row)
    return out


def mass_error(model: NGramModel) -> DataFrame:
    """``n, worst``: the largest distance of a context's sum from one."""
    out = None
    for n in model.orders:
        row = model.mass(n).agg(F.max(F.abs(F.col("total") - 1)).alias("worst")).select(F.lit(n).alias("n"), "worst")
        out = row if out is None else out.unionByName(row)
    return out


def auc(rows: DataFrame, value: str, positive, other: str) -> DataFrame:
    """``auc, corr, n_docs``: by ranks, how often a positive row's value is above a negative one's; correlation with a column. Ranks follow from running totals over distinct values."""
    own = rows.select(F.col(value).alias("v"), positive.alias("pos"), F.col(other).alias("o"))
    steps = own.groupBy("v").agg(F.count("*").alias("n"), F.count_if("pos").alias("n_pos"))
    parts = keep(steps.repartitionByRange("v").withColumn("part", F.spark_partition_id()))
    below = {}
    base = 0
    for r in sorted(parts.groupBy("part").agg(F.sum("n").alias("n")).collect()):
        below[r["part"]], base = base, base + r["n"]
    start = rows.sparkSession.createDataFrame(list(below.items()) or [(0, 0)], "part int, base long")
    w = Window.partitionBy("part").orderBy("v").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    ranked = parts.withColumn("upto", F.sum("n").over(w)).join(F.broadcast(start), "part")
    rank = F.col("base") + F.col("upto") - F.col("n") + (F.col("n") + 1) / 2
    sums = ranked.agg(F.sum(rank * F.col("n_pos")).alias("ranks"), F.sum("n_pos").alias("p"), F.sum(F.col("n") - F.col("n_pos")).alias("q"))
    area = (F.col("ranks") - F.col("p") * (F.col("p") + 1) / 2) / (F.col("p") * F.col("q"))
    return sums.select(F.round(area, 6).alias("auc")).crossJoin(F.broadcast(own.agg(F.round(F.corr("v", F.col("o").cast("double")), 6).alias("corr"), F.count("*").alias("n_docs"))))  # one row each


# translation ---------------------------------------------------------------------


def _grams(tokens, n: int):
    m = F.greatest(F.size(tokens) - n + 1, F.lit(0))
    return F.when(m > 0, F.transform(F.sequence(F.lit(1), m), lambda i: F.array_join(F.slice(tokens, i, F.lit(n)), " "))).otherwise(F.array().cast("array<string>"))


def bleu_stats(pairs: DataFrame, by: list[str] | None = None, cased: bool = False) -> DataFrame:
    """Sums for BLEU over ``id, hyp, ref`` (arrays of tokens): ``m1 .. m4`` clipped matches, ``c1 .. c4`` n-grams of hypotheses, both lengths."""
    by = by or []
    low = lambda c: F.col(c) if cased else F.transform(F.col(c), lambda t: F.lower(t))
    own = pairs.select(*by, "id", low("hyp").alias("hyp"), low("ref").alias("ref"))
    both = None
    for n in range(1, 5):
        for side in ("hyp", "ref"):
            rows = own.select(*by, "id", F.lit(n).alias("n"), F.explode(_grams(F.col(side), n)).alias("gram"), F.lit(int(side == "hyp")).alias("h"))
            both = rows if both is None else both.unionByName(rows)
    counted = both.groupBy(*by, "id", "n", "gram").agg(F.sum("h").alias("h"), F.sum(1 - F.col("h")).alias("r"))
    sums = counted.groupBy(*by).agg(*(F.sum(F.when(F.col("n") == n, F.least("h", "r")).otherwise(0)).alias(f"m{n}") for n in range(1, 5)), *(F.sum(F.when(F.col("n") == n, F.col("h")).otherwise(0)).alias(f"c{n}") for n in range(1, 5)))
    lengths = own.groupBy(*by).agg(F.sum(F.size("hyp")).alias("hyp_len"), F.sum(F.size("ref")).alias("ref_len"))
    return sums.join(lengths, by) if by else sums.crossJoin(F.broadcast(lengths))


def bleu_value():
    """BLEU in percent from sums as ``bleu_stats`` names them."""
    logs = sum((F.log(F.col(f"m{n}") / F.col(f"c{n}")) for n in range(2, 5)), F.log(F.col("m1") / F.col("c1")))
    penalty = F.least(F.lit(0.0), 1 - F.col("ref_len") / F.col("hyp_len"))
    return F.when((F.col("m1") > 0) & (F.col("m2") > 0) & (F.col("m3") > 0) & (F.col("m4") > 0), 100 * F.exp(logs / 4 + penalty)).otherwise(F.lit(0.0))


def bleu(pairs: DataFrame, by: list[str] | None = None, cased: bool = False) -> DataFrame:
    """``bleu`` in percent: geometric mean of clipped precisions, times the brevity penalty."""
    return bleu_stats(pairs, by, cased).select(*(by or []), bleu_value().alias("bleu"))


# cost ---------------------------------------------------------------------------------


def exchanges(df: DataFrame, run: bool = False) -> dict[str, int]:
    """Exchanges, sorts and joins of a plan; with ``run`` as it has run, where an exchange that several branches read counts once."""
    plan = df._jdf.queryExecution().executedPlan()
    if run:
        df._jdf.queryExecution().toRdd().count()
    plan = plan.toString()
    plan = plan.split("== Initial Plan ==")[0] if run else plan.split("== Initial Plan ==")[-1]
    plan = "\n".join(x for x in plan.splitlines() if "ReusedExchange" not in x)
    return {k: len(re.findall(p, plan)) for k, p in (("exchange", r"\bExchange (?!SinglePartition)"), ("broadcast", "BroadcastExchange"), ("sort", r"\bSort \["), ("join", r"(?:SortMerge|ShuffledHash|BroadcastHash)Join"), ("aggregate", "(?:Hash|Sort|ObjectHash)Aggregate"))}


def _tree(pid: int | None = None) -> list[int]:
    """A process and all below it: children of any of its threads."""
    out, todo = [], [pid or os.getpid()]
    while todo:
        p = todo.pop()
        out.append(p)
        try:
            for t in os.listdir(f"/proc/{p}/task"):
                with open(f"/proc/{p}/task/{t}/children") as f:
                    todo += map(int, f.read().split())
        except OSError:
            continue
    return out


def peak_memory() -> dict[str, float]:
    """MB of this process and those below it at their peaks: resident and virtual. Peaks are of a process's whole life, so that methods are compared in processes of their own (``runner``)."""
    out = {"rss_mb": 0.0, "vm_mb": 0.0}
    for pid in _tree():
        try:
            with open(f"/proc/{pid}/status") as f:
                said = f.read()
        except OSError:
            continue
        for key, name in (("rss_mb", "VmHWM"), ("vm_mb", "VmPeak")):
            if m := re.search(rf"{name}:\s+(\d+)", said):
                out[key] += int(m[1]) / 1024
    return out


def _cpu() -> float:
    """CPU seconds of all processes, and of the children that they have waited for."""
    total, tick = 0.0, os.sysconf("SC_CLK_TCK")
    for pid in _tree():
        try:
            with open(f"/proc/{pid}/stat") as f:
                total += sum(map(int, f.read().rpartition(")")[2].split()[11:15])) / tick
        except OSError:
            continue
    return total


@contextmanager
def run(name: str) -> Iterator[dict]:
    """Wall and CPU seconds (user and system, children included), mean CPUs, peak memory of what runs inside."""
    out: dict = {"name": name}
    wall, cpu = time.monotonic(), _cpu()
    yield out
    out["wall_s"], out["cpu_s"] = time.monotonic() - wall, _cpu() - cpu
    out["cpus"] = out["cpu_s"] / max(out["wall_s"], 1e-9)
    out |= peak_memory()


def relative(one: Mapping[str, float], other: Mapping[str, float]) -> dict[str, float]:
    """One run's cost as a percentage of another's."""
    return {f"{k}_percent": 100 * one[k] / other[k] for k in ("rss_mb", "wall_s", "cpu_s") if other.get(k)}


def read_event_log(spark: SparkSession, path: str) -> DataFrame:
    """Sums over a Spark event log's tasks: CPU and run seconds, bytes read, written, shuffled and spilled, peak memory."""
    lines = spark.read.text(path).where("value LIKE '%SparkListenerTaskEnd%'")
    m = "$['Task Metrics']"
    get = lambda p: F.get_json_object("value", f"{m}{p}").cast("double")
    return lines.agg(
        F.count("*").alias("tasks"),
        (F.sum(get("['Executor CPU Time']")) / 1e9).alias("cpu_s"),
        (F.sum(get("['Executor Run Time']")) / 1e3).alias("run_s"),
        F.sum(get("['Shuffle Write Metrics']['Shuffle Bytes Written']")).alias("shuffle_bytes"),
        F.sum(get("['Disk Bytes Spilled']")).alias("spill_bytes"),
        F.sum(get("['Input Metrics']['Bytes Read']")).alias("input_bytes"),
        F.sum(get("['Output Metrics']['Bytes Written']")).alias("output_bytes"),
        F.max(get("['Peak Execution Memory']")).alias("peak_bytes"),
    )


def model_bytes(spark: SparkSession, path: str) -> dict[str, float]:
    """Bytes of a saved model's files, through the file system that the path names."""
    jvm, conf = spark._jvm, spark._jsc.hadoopConfiguration()
    where = jvm.org.apache.hadoop.fs.Path(path)
    return {"bytes": float(where.getFileSystem(conf).getContentSummary(where).getLength())}
