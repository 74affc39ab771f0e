"""Small helpers about the session a query is given."""

from __future__ import annotations

import gc
import os
import tempfile
import time

from pyspark.sql import DataFrame, SparkSession

ROOT = os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__))))


def workers_can_import(spark: SparkSession) -> None:
    """Python workers find this package when the driver found it by sys.path alone."""
    env = spark.sparkContext.environment
    if ROOT not in env.get("PYTHONPATH", "").split(os.pathsep):
        env["PYTHONPATH"] = os.pathsep.join(x for x in (ROOT, env.get("PYTHONPATH", "")) if x)


def shared_folder(spark: SparkSession) -> str:
    """The folder for intermediate tables: the session's ``spark.checkpoint.dir``.

    Where none is set a temporary one is made, if driver and executors are one process; a cluster must name one.
    """
    context = spark.sparkContext
    if context.getCheckpointDir() is None:
        folder = spark.conf.get("spark.checkpoint.dir", None)
        if folder is None and not (context.master == "local" or context.master.startswith("local[")):
            raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
        context.setCheckpointDir(folder or tempfile.mkdtemp(prefix="checkpoints-"))
    return context.getCheckpointDir()


def cut(df: DataFrame, release: bool = False) -> DataFrame:
    """Writes ``df`` to the shared folder and reads on from there.

    ``release``: shuffle files of frames that nothing holds any more go at once. Of ``df`` itself they go with the next call,
    as the caller holds it until this one returns.
    """
    shared_folder(df.sparkSession)
    done = df.checkpoint()
    if release:
        released(df.sparkSession)
    return done


def released(spark: SparkSession, rounds: int = 1) -> None:
    """Has the files of shuffles and checkpoints deleted that only frames nobody holds any more need.

    The scheduler holds on to the last job, so a small one takes its place. Frames of the driver's Python go first, then those
    they held in the JVM; files follow in the background.
    """
    for _ in range(rounds):
        spark.range(1).count()
        gc.collect()
        spark.sparkContext._jvm.System.gc()
        time.sleep(0.5)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
