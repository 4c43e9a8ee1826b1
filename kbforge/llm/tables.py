"""Tables cut from their lineage, in the folder that the cluster shares."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

WORD = r"[^\x20\x09-\x0D]+"


def shared_folder(spark: SparkSession) -> str:
    """The cluster's folder for checkpoints. Only where none is set (a local session) a temporary one."""
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not folder:
        current = spark.sparkContext._jsc.sc().getCheckpointDir()
        folder = current.get() if current.isDefined() else None
    if not folder:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        folder = tempfile.mkdtemp(prefix="kbforge-")
        spark.sparkContext.setCheckpointDir(folder)
    return folder.rstrip("/")


def written(df: DataFrame, spark: SparkSession | None = None) -> DataFrame:
    """The rows as a Parquet table in the shared folder: computed once, read by any executor, with no lineage."""
    spark = spark or df.sparkSession
    path = f"{shared_folder(spark)}/kbforge/{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def drop(df: DataFrame) -> None:
    """Deletes the files of a table made by written() that nothing reads any more."""
    spark = df.sparkSession
    jvm, conf = spark._jvm, spark._jsc.hadoopConfiguration()
    for folder in {x.rsplit("/", 1)[0] for x in df.inputFiles()}:
        if "/kbforge/" in folder:
            path = jvm.org.apache.hadoop.fs.Path(folder)
            path.getFileSystem(conf).delete(path, True)


def settled(df: DataFrame) -> DataFrame:
    """The rows, in an order that no repeated task changes: as they are from a scan of files, else written first."""
    level = df._jdf.queryExecution().toRdd().outputDeterministicLevel().toString()
    return df if level == "DETERMINATE" else written(df)


def word_count(text):
    """Number of words of a text column; null has none."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def bytes_of(df: DataFrame) -> int:
    """Catalyst's estimate of a table's size; for a Parquet scan, that of its files."""
    return int(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes().toString())


@contextmanager
def batch_rows(spark: SparkSession, rows: int) -> Iterator[None]:
    """While it holds, Arrow batches have so many rows at most: for rows that may be long."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(name)
    spark.conf.set(name, str(rows))
    try:
        yield
    finally:
        spark.conf.set(name, before)
