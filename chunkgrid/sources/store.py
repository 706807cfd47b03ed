"""Stored tables: what a workload ingests is written once a session, bucketed by its key, and read by every query after that."""

from __future__ import annotations

import hashlib
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession


def work_root(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, else the one set for this session.

    With neither, a session in one process (local) gets one of its own; on a cluster it is an error.
    """
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        spark.sparkContext.setCheckpointDir("/tmp/checkpoints")
        root = spark.sparkContext.getCheckpointDir()
    return root.rstrip("/")


def checkpointing(spark: SparkSession) -> None:
    """DataFrame.checkpoint() needs its folder set; only where none is set is it set here."""
    if not spark.sparkContext.getCheckpointDir():
        spark.sparkContext.setCheckpointDir(work_root(spark))


def _finished(spark: SparkSession, path: str) -> bool:
    where = spark._jvm.org.apache.hadoop.fs.Path(f"{path}/_SUCCESS")
    return where.getFileSystem(spark._jsc.hadoopConfiguration()).exists(where)


def stored(spark: SparkSession, sf_dir: str, name: str, build: Callable[[], DataFrame], key: str = "chunk_id", buckets: int | None = None) -> DataFrame:
    """The table that build() makes from sf_dir, written on first use, bucketed and sorted by key.

    Joins of such tables on their key move nothing. buckets: by default as many as shuffle partitions.
    """
    count = buckets or int(spark.conf.get("spark.sql.shuffle.partitions"))
    label = f"cg_{name}_{hashlib.sha256(sf_dir.encode()).hexdigest()[:12]}_{count}"
    path = f"{work_root(spark)}/chunkgrid-{spark.sparkContext.applicationId}/store/{label}"
    if not (spark.catalog.tableExists(label) and _finished(spark, path)):
        spark.sql(f"drop table if exists {label}")
        build().repartition(count, key).write.mode("overwrite").format("parquet").option("path", path).bucketBy(count, key).sortBy(key).saveAsTable(label)
    return spark.table(label)
