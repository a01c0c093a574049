"""Tables in the folder that driver and executors share: checkpoints, stored cubes, drained streams."""

from __future__ import annotations

import gc
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir. Where that is unset, a temporary one on a local master; on a cluster an error.

    A machine's own temporary folder can't be read by the other machines of a cluster.
    """
    sc = spark.sparkContext
    told = sc.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    kept = sc._jsc.sc().getCheckpointDir()
    if told:
        if not kept.isDefined():
            sc.setCheckpointDir(told)
        return told
    if not kept.isDefined():
        if not sc.master.startswith("local") or sc.master.startswith("local-cluster"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="shared-"))
        kept = sc._jsc.sc().getCheckpointDir()
    return kept.get()


def scratch(spark: SparkSession, name: str) -> str:
    """A fresh path in the shared folder for a written table."""
    return f"{shared_dir(spark).rstrip('/')}/{name}-{uuid.uuid4().hex}"


def cut(df: DataFrame) -> DataFrame:
    """Checkpoint to the shared folder: lineage ends and a lost executor costs a reread only."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def written(df: DataFrame, name: str) -> DataFrame:
    """The frame written to a fresh table in the shared folder and read from there."""
    out = scratch(df.sparkSession, name)
    df.write.parquet(out)
    return df.sparkSession.read.parquet(out)


def release(spark: SparkSession) -> None:
    """Let Spark's cleaner drop shuffle files of plans that nothing refers to any more."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()
