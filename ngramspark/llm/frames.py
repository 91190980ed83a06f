"""Small helpers on DataFrames: tables, names that don't clash, checkpoints."""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: A key with more than one in this many of all rows is hot; there are fewer than this many such keys.
SHARE = 1000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def fresh(df: DataFrame, base: str) -> str:
    """A column name that the frame doesn't have."""
    taken = {c.lower() for c in df.columns}
    while base.lower() in taken:
        base += "_"
    return base


def shared_folder(spark: SparkSession) -> str:
    """The folder that the session names for checkpoints. Only a session on one machine may go without: it gets a temporary one."""
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not folder:
        if not re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        folder = tempfile.mkdtemp(prefix="checkpoint-")
        spark.sparkContext.setCheckpointDir(folder)
    return folder.rstrip("/")


def cut(df: DataFrame) -> DataFrame:
    """Ends the lineage with a reliable checkpoint in the shared folder."""
    spark = df.sparkSession
    if spark.sparkContext.getCheckpointDir() is None:
        spark.sparkContext.setCheckpointDir(shared_folder(spark))
    return df.checkpoint(eager=True)


def join_keys(rows: DataFrame, one: DataFrame, keys: list[str], n: str) -> DataFrame:
    """Inner join with ``one``, a cut frame of a row for each key, whose ``n`` tells how many of ``rows`` have it. Hot keys are broadcast, ``SHARE`` rows at most, so that their rows stay where they are; the others are dealt by key."""
    total = one.agg(F.sum(n)).first()[0] or 0
    hot = F.col(n) * SHARE > total
    common = F.broadcast(one.filter(hot))
    rare = rows.join(F.broadcast(one.filter(hot).select(keys)), keys, "left_anti").join(one.filter(~hot), keys)
    return rows.join(common, keys).unionByName(rare)


def spool(df: DataFrame) -> DataFrame:
    """Like ``cut``, for large frames: written as compressed Parquet to the same folder and read back. The files go when the application ends."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/{uuid.uuid4().hex}"
    drop_at_end(spark, path)
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def drop(spark: SparkSession, path: str) -> None:
    """Deletes a folder, through the file system that its path names."""
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def drop_at_end(spark: SparkSession, path: str) -> None:
    """Has a folder deleted when the driver ends."""
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(where)
