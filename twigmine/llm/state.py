"""Cutting lineage in the folder that all machines share."""

from __future__ import annotations

import atexit
import contextlib
import shutil
import tempfile
from uuid import uuid4

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_folder(spark: SparkSession) -> str:
    """spark.checkpoint.dir of the session; where it is unset, a folder of this machine if all runs on this machine (tests)."""
    sc = spark.sparkContext
    at = spark.conf.get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if not at:
        if not sc.master.startswith("local[") and sc.master != "local":
            raise ValueError("spark.checkpoint.dir has to name a folder that all machines share")
        at = tempfile.mkdtemp(prefix="checkpoints-")
        atexit.register(shutil.rmtree, at, True)
    if not sc.getCheckpointDir():
        sc.setCheckpointDir(at)
    return at


def delete(spark: SparkSession, path: str) -> None:
    """Delete a folder in whatever store it lies."""
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


def own_folder(spark: SparkSession, kind: str) -> str:
    """The name of a fresh folder in the shared one; it goes when the program ends."""
    at = f"{shared_folder(spark).rstrip('/')}/{kind}-{uuid4().hex}"

    def last() -> None:
        with contextlib.suppress(Exception):  # the session may have ended
            delete(spark, at)

    atexit.register(last)
    return at


def settled(df: DataFrame) -> DataFrame:
    """df, computed once and kept in the shared folder."""
    shared_folder(df.sparkSession)
    return df.checkpoint(eager=True)


def written(df: DataFrame) -> DataFrame:
    """df, written to the shared folder and read again: unlike a checkpoint, the plan's size estimates start afresh."""
    at = own_folder(df.sparkSession, "step")
    df.write.parquet(at)
    return df.sparkSession.read.schema(df.schema).parquet(at)


#: Rows up to which a table may be broadcast.
SMALL_ROWS = 200_000


#: Keys with more than this share of all rows meet their rows by broadcast: there are fewer of them than its inverse.
HOT_SHARE = 0.001


def looked_up(rows: DataFrame, found: DataFrame, keys: list[str]) -> DataFrame:
    """rows left-joined with found(*keys, n, ...), a row a key, n the number of rows with it; no key is one task's load."""
    bound = HOT_SHARE * rows.count()
    hot = F.broadcast(found.filter(F.col("n") > bound))
    cold = rows.join(hot.select(*keys), keys, "left_anti").join(found.filter(F.col("n") <= bound), keys, "left")
    return rows.join(hot, keys).unionByName(cold)
