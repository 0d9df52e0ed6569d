"""Session helpers shared by every module: building a local session and cutting lineage."""

from __future__ import annotations

import gc
import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def build_session(cores: int | str = "*", shuffle_partitions: int = 8, memory: str = "6g") -> SparkSession:
    """A local session with the settings the engine is tested under (AQE, Arrow, UTC)."""
    return (
        SparkSession.builder.master(f"local[{cores}]")
        .appName("kcds")
        .config("spark.sql.shuffle.partitions", str(shuffle_partitions))
        .config("spark.sql.adaptive.enabled", "true")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.driver.memory", memory)
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )


def checkpoint_dir(spark: SparkSession) -> str:
    """The folder all executors share, as the cluster names it; a temporary one only in local mode where none is set."""
    sc = spark.sparkContext
    named = spark.conf.get("spark.checkpoint.dir", None)
    if sc.getCheckpointDir() is None:
        if not named and not re.fullmatch(r"local(\[.*\])?", sc.master):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        sc.setCheckpointDir(named or tempfile.mkdtemp(prefix="kcds-checkpoint-"))
    return named or sc.getCheckpointDir()


def durable(df: DataFrame) -> DataFrame:
    """Materialise df in the shared checkpoint folder and continue from there.

    Losing an executor afterwards costs nothing but a re-read, and iterative plans
    stay short.  Never a local checkpoint.
    """
    if df.__dict__.get("_held"):
        return df
    checkpoint_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def held(df: DataFrame) -> DataFrame:
    """df marked as read from the shared folder already, so that ``durable`` does not write it once more."""
    df._held = True
    return df


def stored(df: DataFrame, name: str) -> tuple[DataFrame, str]:
    """df written as Parquet under the shared checkpoint folder and read again, and where; for rows that are worth compressing."""
    path = f"{checkpoint_dir(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path), path


def discard(spark: SparkSession, path: str) -> None:
    """Delete a folder that this process wrote under the shared one and no longer reads."""
    jvm = spark._jvm
    at = jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


def release() -> None:
    """Let go of frames that are out of scope, so the context cleaner drops their shuffle files and checkpoints before the next round.

    Py4J tells the JVM of frames that Python let go of up to a second later, and the scheduler and the listeners
    hold on to the last job until another one has run; so the JVM is told at once, and a job of one row goes first.
    """
    from pyspark import SparkContext

    gc.collect()
    if SparkContext._active_spark_context is not None:
        waiting = getattr(SparkContext._gateway._gateway_client, "finalizer_deque", None)
        while waiting and isinstance(waiting[-1], tuple):
            try:
                client, target = waiting.pop()
            except IndexError:  # Py4J's own thread was quicker
                break
            client.garbage_collect_object(target, False)
        spark = SparkSession.getActiveSession()
        if spark is not None:
            spark.range(0, 1, 1, 1).collect()
        SparkContext._active_spark_context._jvm.System.gc()
