"""Session settings that the level loop needs, and the checkpoint folder."""

from __future__ import annotations

from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import SparkSession

LOCAL_CHECKPOINTS = "/tmp/checkpoints/frontier"

#: A checkpointed frame keeps its known partitioning only without adaptive
#: execution, and joins on more columns than the partitioning's own count as
#: co-partitioned only without the second setting. Constraints of a checkpointed
#: frame live on in the next level's; inferring more of them only costs planning.
LOOP = {"spark.sql.adaptive.enabled": "false", "spark.sql.requireAllClusterKeysForCoPartition": "false", "spark.sql.constraintPropagation.enabled": "false"}


def ensure_checkpoints(spark: SparkSession) -> None:
    """The cluster's folder counts; a folder of this machine is set only where
    none is and the master is local. On a cluster that raises."""
    context = spark.sparkContext
    if context.getCheckpointDir():
        return
    shared = spark.conf.get("spark.checkpoint.dir", None)
    if not shared and not context.master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
    context.setCheckpointDir(shared or LOCAL_CHECKPOINTS)


@contextmanager
def loop_settings(spark: SparkSession) -> Iterator[None]:
    """``LOOP`` inside the block; what stood before afterwards, also on errors."""
    ensure_checkpoints(spark)
    before = {key: spark.conf.get(key, None) for key in LOOP}
    for key, value in LOOP.items():
        spark.conf.set(key, value)
    try:
        yield
    finally:
        for key, value in before.items():
            spark.conf.unset(key) if value is None else spark.conf.set(key, value)


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))
