"""Runs one method in a process of its own, with a Spark session of its own, so that its memory and CPU are its alone.

Called as a program, it reads a JSON text: the method's name and pickled function, the folder
of the sentences, permille (rising), order, cpus, memory, options of file systems. It prints a JSON text with a row for each size:
tokens, wall and CPU seconds, peak memory, and what the event log says of bytes moved.
"""

from __future__ import annotations

import json
import os
import subprocess
import sys
import tempfile
from collections.abc import Callable
from pathlib import Path

FIELDS = "method string, permille int, cpus int, memory string, n_tokens long, wall_s double, cpu_s double, mean_cpus double, rss_mb double, vm_mb double, shuffle_bytes double, spill_bytes double, input_bytes double, output_bytes double, reason string"
NAMES = [x.split()[0] for x in FIELDS.split(", ")]


def main(given: dict) -> list[dict]:
    from pyspark import cloudpickle
    from pyspark.sql import SparkSession
    from pyspark.sql import functions as F

    from ngramspark.operators import corpus
    from ngramspark.plans import measure
    from ngramspark.plans.staging import keep
    from ngramspark.shipping import ship

    folder = tempfile.mkdtemp(prefix="run-")
    spark = (
        SparkSession.builder.config(map=given["options"])
        .master(f"local[{given['cpus']}]")
        .config("spark.driver.memory", given["memory"])
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.sql.shuffle.partitions", str(max(4, 2 * given["cpus"])))
        .config("spark.checkpoint.dir", f"{folder}/kept")
        .config("spark.local.dir", f"{folder}/local")
        .config("spark.eventLog.enabled", "true")
        .config("spark.eventLog.dir", f"file://{folder}")
        .config("spark.eventLog.compress", "false")
        .config("spark.eventLog.rolling.enabled", "false")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    ship(spark)
    train = spark.read.parquet(given["sentences"])
    log = next(Path(folder).glob(spark.sparkContext.applicationId + "*"))
    train.count()
    out, before = [], {}
    for k in given["permille"]:
        part = keep(corpus.sample(train, k)) if k < 1000 else train
        row = {"method": given["method"], "permille": k, "cpus": given["cpus"], "memory": given["memory"], "n_tokens": part.agg(F.sum(F.size("tokens") + 1)).first()[0] or 0, "reason": None}
        sofar = measure.read_event_log(spark, f"file://{log}").first().asDict()
        with measure.run(given["method"]) as seen:
            try:
                cloudpickle.loads(bytes.fromhex(given["function"]))(part, given["order"])
            except MemoryError as e:
                row["reason"] = str(e) or "out of memory"
        after = measure.read_event_log(spark, f"file://{log}").first().asDict()
        if row["reason"] is None:
            row |= {"wall_s": seen["wall_s"], "cpu_s": seen["cpu_s"], "mean_cpus": seen["cpus"], "rss_mb": seen["rss_mb"], "vm_mb": seen["vm_mb"]}
            row |= {c: (after[c] or 0.0) - (sofar[c] or 0.0) for c in ("shuffle_bytes", "spill_bytes", "input_bytes", "output_bytes")}
        out.append(row)
    spark.stop()
    return out


def run(method: str, function: Callable, sentences: str, permille: tuple[int, ...] = (1000,), order: int = 3, cpus: int = 0, memory: str = "4g", options: dict[str, str] | None = None) -> list[dict]:
    """The rows that such a process prints for ``function`` (sentences, order), which the folder ``sentences`` holds as the caller's session wrote them; a process that fails gives rows with its last words as the reason."""
    from pyspark import cloudpickle

    given = {"method": method, "function": cloudpickle.dumps(function).hex(), "sentences": sentences, "options": options or {}, "permille": list(permille), "order": order, "cpus": cpus or min(8, os.cpu_count() or 1), "memory": memory}
    root = str(Path(__file__).resolve().parent.parent.parent)
    keep = {k: v for k, v in os.environ.items() if not k.startswith(("PYSPARK_GATEWAY", "SPARK_", "PYSPARK_SUBMIT", "PYSPARK_DRIVER_CONN"))}
    done = subprocess.run([sys.executable, "-m", "ngramspark.plans.runner"], input=json.dumps(given), cwd=root, env=keep | {"PYTHONPATH": root + os.pathsep + os.environ.get("PYTHONPATH", "")}, capture_output=True, text=True, check=False)
    lines = [x for x in done.stdout.splitlines() if x.startswith("RESULT ")]
    if lines:
        return json.loads(lines[-1].removeprefix("RESULT "))
    said = (done.stderr.strip().splitlines() or ["no output"])[-1][:300]
    return [{"method": method, "permille": k, "cpus": given["cpus"], "memory": memory, "reason": said} for k in permille]


if __name__ == "__main__":
    print("RESULT " + json.dumps(main(json.load(sys.stdin))))
