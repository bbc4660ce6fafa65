"""Session for tests and benchmarks; library code always takes the session it is given."""

from __future__ import annotations

import os

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Rows of a side that may be broadcast; a larger side is joined by shuffle.
BROADCAST_ROWS = 1_000_000


def local_session(cores: int | str = 8, name: str = "colocate") -> SparkSession:
    return (
        SparkSession.builder.master(f"local[{cores}]")
        .appName(name)
        .config("spark.sql.shuffle.partitions", os.environ.get("COLOCATE_PARTITIONS", "8"))
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.driver.memory", "6g")
        .config("spark.driver.host", "127.0.0.1")
        .config("spark.sql.execution.arrow.pyspark.enabled", "true")
        .getOrCreate()
    )


def table(spark: SparkSession, sf_dir: str, name: str):
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def ensure_checkpoint_dir(spark: SparkSession) -> str:
    """The cluster's shared checkpoint folder; one of our own only where none is set (tests, local runs)."""
    set_by_cluster = spark.conf.get("spark.checkpoint.dir", None)
    if set_by_cluster:
        return set_by_cluster
    now = spark.sparkContext._jsc.sc().getCheckpointDir()
    if now.isDefined():
        return now.get()
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    import tempfile

    spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="colocate-checkpoint-"))
    return spark.sparkContext._jsc.sc().getCheckpointDir().get()


def cut_lineage(df):
    """Reliable checkpoint in the shared folder: survives lost executors, and later rounds restart from it."""
    ensure_checkpoint_dir(df.sparkSession)
    return df.checkpoint()


def sized(side: DataFrame) -> DataFrame:
    """Broadcast a (checkpointed) side that is counted and small, leave a larger one to a shuffle join."""
    return F.broadcast(side) if side.count() <= BROADCAST_ROWS else side


def ordered_parts(df: DataFrame, *keys: str | Column) -> DataFrame:
    """The rows in range partitions of the keys, whose number is the column ``part``.

    The dealing is fixed by a checkpoint: what is counted and what is numbered later agree, whatever tasks are run again.
    """
    return cut_lineage(df.repartitionByRange(*keys).withColumn("part", F.spark_partition_id()))
