"""Working folders that all executors share."""

from __future__ import annotations

import os
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: spark.checkpoint.dir of the session. In local mode, where one machine is all, one of our own if that is unset."""
    sc = spark.sparkContext
    if not sc.getCheckpointDir():
        own = sc.getConf().get("spark.checkpoint.dir")
        if not own:
            if not sc.master.startswith("local"):
                raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
            own = os.path.join(os.environ.get("TMPDIR", "/tmp"), f"work-{sc.applicationId}")
        sc.setCheckpointDir(own)
    return sc.getCheckpointDir()


def scratch(spark: SparkSession, tag: str) -> str:
    """A new path under the shared folder."""
    return f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"


def drop_at_end(spark: SparkSession, path: str) -> None:
    """Delete an intermediate when the driver's JVM ends: plans made from it may be run until then."""
    there = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    there.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(there)


def stored(df: DataFrame, tag: str) -> DataFrame:
    """df as a table that outlives its executors: a barrier for the optimizer and a cut of the lineage."""
    path = scratch(df.sparkSession, tag)
    df.write.parquet(path)
    drop_at_end(df.sparkSession, path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
