"""Helpers around a session that somebody else may have started."""

from __future__ import annotations

import os
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share, from ``spark.checkpoint.dir``.

    Only on one machine (master ``local``, as in tests) a folder is made where none is set;
    on a cluster a missing setting is an error, for executors would write where nobody can read.
    """
    path = spark.sparkContext.getConf().get("spark.checkpoint.dir", None)
    if path:
        return path
    known = spark.sparkContext._jsc.sc().getCheckpointDir()
    if known.isDefined():
        return known.get()
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    path = os.path.join(tempfile.gettempdir(), "pairdist-checkpoints")
    spark.sparkContext.setCheckpointDir(path)
    return path


#: Rows of an Arrow batch: with texts of some kB it is a few MB in the JVM's direct memory and in each worker.
BATCH_ROWS = 1000


def small_batches(spark: SparkSession) -> None:
    """Lowers the rows of an Arrow batch (a setting of running sessions) to ``BATCH_ROWS``, for tables of long texts."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(name)) <= BATCH_ROWS:
        spark.conf.set(name, BATCH_ROWS)


def materialise(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` as Parquet in the shared folder and read it back: cuts lineage, survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._written_at = path
    return out


def discard(*written: DataFrame) -> None:
    """Delete tables of ``materialise`` that no result still to be computed reads."""
    for df in written:
        path = df.sparkSession._jvm.org.apache.hadoop.fs.Path(df._written_at)
        path.getFileSystem(df.sparkSession._jsc.sc().hadoopConfiguration()).delete(path, True)


def spread_evenly(strings: DataFrame) -> DataFrame:
    """``strings`` in a stated number of tasks: a few MB of them, multiplied afterwards, would be merged into one."""
    return strings.repartition(int(strings.sparkSession.conf.get("spark.sql.shuffle.partitions")), "s")
