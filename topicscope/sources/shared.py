"""The folder that driver and executors share, and tables that are written there to be read again."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """The session's ``spark.checkpoint.dir``.

    Where none is set, a temporary folder serves a session whose executors are threads of this machine, as in tests; on a cluster it would be
    another folder on each machine, so there an error is raised.
    """
    known = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not known:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="checkpoints-"))
        known = spark.sparkContext.getCheckpointDir()
    return known


def kept(df: DataFrame, name: str) -> DataFrame:
    """Written to the shared folder and read again: a short plan that survives lost executors."""
    path = f"{shared_folder(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    jvm_path = df.sparkSession._jvm.org.apache.hadoop.fs.Path(path)
    jvm_path.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).deleteOnExit(jvm_path)  # kept as long as the driver
    return df.sparkSession.read.schema(df.schema).parquet(path)
