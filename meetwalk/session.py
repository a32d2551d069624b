"""Session settings, and cutting lineage durably."""

from __future__ import annotations

import tempfile

from pyspark.sql import DataFrame, SparkSession


def session(master: str | None = None, shuffle_partitions: int | None = None) -> SparkSession:
    """A session with adaptive execution and UTC. On a cluster leave master and partitions unset:
    the launcher knows the first, and adaptive execution merges small partitions of a large number."""
    b = SparkSession.builder.appName("meetwalk").config("spark.sql.adaptive.enabled", "true").config("spark.sql.adaptive.skewJoin.enabled", "true").config("spark.sql.session.timeZone", "UTC")
    if master:
        b = b.master(master).config("spark.ui.enabled", "false").config("spark.driver.memory", "8g")
    if shuffle_partitions:
        b = b.config("spark.sql.shuffle.partitions", str(shuffle_partitions))
    return b.getOrCreate()


def checkpoint_folder(spark: SparkSession) -> str:
    """The folder that the driver and all executors share: the cluster's own (spark.checkpoint.dir).
    Where it is unset, a temporary one is made on a local master, as in tests, where all run on one
    machine; on a cluster that is refused, for a machine's own folder would be lost with it."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        folder = sc.getConf().get("spark.checkpoint.dir")
        if folder is None and not sc.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        sc.setCheckpointDir(folder or tempfile.mkdtemp(prefix="checkpoints-"))
    return sc.getCheckpointDir()


def durable(df: DataFrame) -> DataFrame:
    """df written to the shared checkpoint folder, with its lineage cut: a lost executor costs no
    more than the tasks it was running, and a second use reads what was written."""
    checkpoint_folder(df.sparkSession)
    return df.checkpoint(eager=True)
