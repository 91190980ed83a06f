"""Barriers of a plan: what is computed once, kept where all executors reach it, and read again."""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """The folder that the session names for checkpoints. Only a session on one machine may go without: it gets a temporary one."""
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not folder:
        if not re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        folder = tempfile.mkdtemp(prefix="stage-")
        spark.sparkContext.setCheckpointDir(folder)
    return folder.rstrip("/")


def keep(df: DataFrame, mode: str = "files", part: str | None = None) -> DataFrame:
    """Ends a plan's lineage. ``files``: Parquet in the shared folder, deleted when the driver ends, in folders by the column ``part``; ``checkpoint``: a reliable checkpoint; ``none``: nothing is kept."""
    spark = df.sparkSession
    if mode == "none":
        return df
    if mode == "checkpoint":
        if spark.sparkContext.getCheckpointDir() is None:
            spark.sparkContext.setCheckpointDir(shared_folder(spark))
        return df.checkpoint(eager=True)
    path = written(df, part)
    out = spark.read.schema(df.schema).parquet(path).select(*df.columns)
    out.kept_at = path
    return out


def release(spark: SparkSession, *frames: DataFrame | None) -> None:
    """Deletes what ``keep`` wrote of frames that nobody reads any more. The driver's JVM collects garbage, upon which shuffle files of finished plans go too."""
    for path in (getattr(f, "kept_at", None) for f in frames):
        if path:
            where = spark._jvm.org.apache.hadoop.fs.Path(path)
            where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)
    spark._jvm.System.gc()


def written(df: DataFrame, part: str | None = None) -> str:
    """A folder of Parquet files with the rows, in the shared folder, deleted when the driver ends."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/{uuid.uuid4().hex}"
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(where)
    df.write.option("compression", "lz4_raw").parquet(path, partitionBy=part)
    return path


def keep_dealt(df: DataFrame) -> DataFrame:
    """A reliable checkpoint that remembers by which columns the rows are dealt, so that what groups by them (and more) needs no exchange. A plan that may still change tells nobody how its rows will lie, so this one job is planned as it stands."""
    conf, name = df.sparkSession.conf, "spark.sql.adaptive.enabled"
    was = conf.get(name)
    conf.set(name, "false")
    try:
        return keep(df.select("*"), "checkpoint")
    finally:
        conf.set(name, was)
