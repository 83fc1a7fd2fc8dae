"""Written and held intermediate tables."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor

from pyspark import StorageLevel, inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The folder in ``spark.checkpoint.dir``; in local mode without one, a temporary folder."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if not spark.sparkContext.master.startswith("local["):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        found = tempfile.mkdtemp(prefix="tensorgrid-")
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


def fresh_folder(spark: SparkSession, tag: str) -> str:
    """A new folder's name in the shared one."""
    return f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"


def materialise(df: DataFrame, tag: str, path: str | None = None) -> DataFrame:
    """Write once, read back: survives lost executors and cuts the lineage of loops."""
    spark = df.sparkSession
    path = path or f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._written = path
    return out


def discard(df: DataFrame | None) -> None:
    """Delete the files of a table that :func:`materialise` wrote; other tables are left alone."""
    path = getattr(df, "_written", None)
    if path:
        spark = df.sparkSession
        place = spark._jvm.org.apache.hadoop.fs.Path(path)
        place.getFileSystem(spark._jsc.hadoopConfiguration()).delete(place, True)


def hold(df: DataFrame) -> DataFrame:
    """Keep a table in the executors' memory and disk, and compute it now, so that its partitioning is known to later plans.

    A lost executor's part is computed again from what the table was read from.
    """
    df.persist(StorageLevel.MEMORY_AND_DISK)
    df.count()
    return df


def at_once(actions: list[Callable], most: int = 8) -> list:
    """The results of independent actions, whose jobs share the cluster: short ones need not wait for each other."""
    if len(actions) < 2:
        return [f() for f in actions]
    session = SparkSession.getActiveSession()
    own = inheritable_thread_target(session) if session else lambda f: f
    with ThreadPoolExecutor(min(most, len(actions))) as pool:
        return [f.result() for f in [pool.submit(own(f)) for f in actions]]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
