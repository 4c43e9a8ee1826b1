"""Where an iterative plan cuts its lineage, and the cluster's shared folder."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def _folder(spark: SparkSession) -> str:
    """The cluster's folder for checkpoints. Only where none is set (a local session) a temporary one."""
    sc = spark.sparkContext
    current = sc._jsc.sc().getCheckpointDir()
    if not current.isDefined():
        folder = spark.conf.get("spark.checkpoint.dir", None)
        if folder is None and not sc.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        sc.setCheckpointDir(folder or tempfile.mkdtemp(prefix="kbforge-"))
        current = sc._jsc.sc().getCheckpointDir()
    return current.get().rstrip("/")


def shared_path(spark: SparkSession, name: str) -> str:
    """A new path in the cluster's shared folder."""
    return f"{_folder(spark)}/{name}-{uuid.uuid4().hex}"


def cut(df: DataFrame) -> DataFrame:
    """The same rows, written to the checkpoint folder that the cluster shares, with no lineage."""
    _folder(df.sparkSession)
    return df.checkpoint()
