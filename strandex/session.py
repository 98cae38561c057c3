"""Session helpers: readers, shared scratch tables, local test sessions."""

from __future__ import annotations

import os
import re
import uuid

from pyspark.sql import DataFrame, SparkSession

#: Used only where the session names no shared folder (local tests).
LOCAL_SCRATCH = "/tmp/checkpoints"


def local_session(cores: int | str = "*", partitions: int = 8) -> SparkSession:
    """A session for tests and benches; clusters bring their own."""
    spark = (
        SparkSession.builder.master(f"local[{cores}]")
        .config("spark.sql.shuffle.partitions", str(partitions))
        .config("spark.sql.adaptive.enabled", "true")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.driver.memory", "8g")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables, read by Spark from any file system."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that the driver and all executors share; on a cluster the session has to name it."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named and not re.fullmatch(r"local(\[[^\]]*\])?", spark.sparkContext.master):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    return (named or LOCAL_SCRATCH).rstrip("/")


_PATHS: dict[str, list[str]] = {}


def scratch_path(spark: SparkSession, name: str) -> str:
    path = os.path.join(shared_dir(spark), f"strandex-{name}-{uuid.uuid4().hex}")
    _PATHS.setdefault(spark.sparkContext.applicationId, []).append(path)
    return path


def scratch_paths(spark: SparkSession) -> list[str]:
    return list(_PATHS.get(spark.sparkContext.applicationId, ()))


def clear_scratch(spark: SparkSession) -> None:
    """Delete what this application has written to the shared folder; call it once results are stored."""
    conf = spark._jsc.hadoopConfiguration()
    for p in _PATHS.pop(spark.sparkContext.applicationId, ()):
        path = spark._jvm.org.apache.hadoop.fs.Path(p)
        path.getFileSystem(conf).delete(path, True)


def cut(df: DataFrame, name: str = "cut") -> DataFrame:
    """Cut lineage: write df to the shared folder and read it back.

    Parquet keeps the copy small and column-pruned, and a lost executor costs no
    recomputation of what came before.
    """
    path = scratch_path(df.sparkSession, name)
    df.write.option("compression", "zstd").parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._scratch = path
    return out


def discard(*frames: DataFrame) -> None:
    """Delete the tables that cut() wrote for these frames, once nothing reads them any more."""
    for df in frames:
        path = getattr(df, "_scratch", None)
        if path is None:
            continue
        spark = df.sparkSession
        held = _PATHS.get(spark.sparkContext.applicationId, [])
        if path in held:
            held.remove(path)
            at = spark._jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


def release(spark: SparkSession) -> None:
    """Let Spark delete the shuffle files of finished steps now: its cleaner goes by what the driver's JVM has collected."""
    spark._jvm.System.gc()
